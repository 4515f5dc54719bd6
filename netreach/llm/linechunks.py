"""Line dedup on content-defined chunks of lines. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, quoted, table, with_unique_prefix, without

WINDOW = 2  #: lines under the rolling hash
DIVISOR = 2  #: one line in so many is a hit, on average
MOST_LINES = 64  #: a chunk ends here at the latest
LEAST_LINES = 2  #: shorter chunks are not multi-line ...
LEAST_WORDS = 50  #: ... and stay unless they have so many words
BROADCAST_FIRSTS = 1_000_000  #: up to so many first occurrences, three numbers each, are broadcast; more are joined by shuffle


def _heavy(text: Column) -> Column:
    """Whether the text has LEAST_WORDS words; most lines are told by their length."""
    return (F.length(text) >= 2 * LEAST_WORDS - 1) & (F.size(F.split(F.trim(text), r"\s+")) >= LEAST_WORDS)


def with_chunks(df: DataFrame, text: Column, name: str, prefix: str) -> DataFrame:
    """df plus column name, array<struct<at int, n int, body string>>: the text's lines in chunks; joined with newlines they
    are the text. Null for a null text.

    A line is a hit when the hash rolled over the hashes of the last WINDOW lines is 0 modulo DIVISOR; a chunk ends after a hit
    that follows no hit. So chunks have two lines at least, but for those at a text's ends and beside long lines, and equal
    runs of lines are cut alike wherever they stand. Runs without such a line are cut after MOST_LINES. A line of LEAST_WORDS words is a chunk of its own, so that a long passage is
    cut out alike between any neighbours. Each step is a column of its own, for a lambda computes anew whatever it does not
    take from one.
    """
    lines, hashes, hits, heavy, starts, spans = (F.col(f"{prefix}_{x}") for x in ("lines", "hashes", "hits", "heavy", "starts", "spans"))

    def hit(i):
        terms = [F.coalesce(F.get(hashes, i - k), F.lit(0)) * 31**k for k in range(WINDOW)]
        return F.pmod(F.shiftright(F.xxhash64(sum(terms[1:], terms[0])), 7), F.lit(DIVISOR)) == 0

    def ends_before(i):
        edge = F.get(hits, i - 1) & ~F.coalesce(F.get(hits, i - 2), F.lit(False))
        return F.get(heavy, i - 1) | F.get(heavy, i) | edge

    def pieces(a, b):
        return F.transform(F.sequence(a, b - 1, F.lit(MOST_LINES)), lambda i: F.struct(i.alias("at"), F.least(F.lit(MOST_LINES), b - i).alias("n")))

    df = df.withColumn(f"{prefix}_lines", F.split(text, "\n", -1))
    df = df.withColumn(f"{prefix}_hashes", F.transform(lines, lambda x: F.xxhash64(x).bitwiseAND(0xFFFFFFFF)))
    df = df.withColumn(f"{prefix}_hits", F.transform(hashes, lambda _, i: hit(i)))
    df = df.withColumn(f"{prefix}_heavy", F.transform(lines, _heavy))
    df = df.withColumn(f"{prefix}_starts", F.filter(F.sequence(F.lit(0), F.size(lines) - 1), lambda i: (i == 0) | ends_before(i)))
    df = df.withColumn(f"{prefix}_spans", F.flatten(F.transform(starts, lambda a, k: pieces(a, F.coalesce(F.get(starts, k + 1), F.size(lines))))))
    body = lambda c: F.array_join(F.slice(lines, c["at"] + 1, c["n"]), "\n")
    df = df.withColumn(name, F.transform(spans, lambda c: F.struct(c["at"].alias("at"), c["n"].alias("n"), body(c).alias("body"))))
    return df.drop(*[f"{prefix}_{x}" for x in ("lines", "hashes", "hits", "heavy", "starts", "spans")])


def _weighty(chunk: Column) -> Column:
    """Chunks that may be removed: several lines, not all blank, or a line of many words."""
    several = (chunk["n"] >= LEAST_LINES) & (F.length(F.trim(F.translate(chunk["body"], "\n", " "))) > 0)
    return several | _heavy(chunk["body"])


def repeated_chunks(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, row, at, n, first): the occurrences to remove, i.e. all but the first (smallest id, null ids last, then position, then
    row, which is xxhash64 of the text) of each chunk that occurs again somewhere. first is the text of that occurrence, for a
    comparison byte by byte. Classes go by SHA-256 over the whole chunk, so chunks are made once and only those bytes are
    shuffled that belong to repeats."""
    # 19 digits of position below the id in a decimal, which a hash aggregate can take the minimum of
    rank = F.coalesce(quoted(id_col).cast("decimal(20,0)"), F.lit("9223372036854775808").cast("decimal(20,0)"))
    cut = with_chunks(df.select(quoted(id_col).alias("id"), F.xxhash64(quoted(text_col)).alias("row"), rank.alias("rank"), quoted(text_col).alias("text")), F.col("text"), "chunks", "w")
    cut = cut.select("id", "row", "rank", F.explode_outer(F.filter("chunks", _weighty)).alias("c")).filter("c is not null")  # outer: see decontaminate.matches
    order = (F.col("rank") * F.lit(10**10).cast("decimal(11,0)") + F.col("c.at")).cast("decimal(38,0)")
    cut = cut.select("id", "row", F.col("c.at").alias("at"), F.col("c.n").alias("n"), F.xxhash64("c.body").alias("h"), F.unhex(F.sha2("c.body", 256)).alias("key"), order.alias("place"))
    cut = checkpointed(cut)
    again = checkpointed(cut.groupBy("h").count().filter("count > 1").select("h"))
    candidates = checkpointed(cut.join(again, "h", "left_semi").drop("h"))
    first = candidates.groupBy("key").agg(F.count("*").alias("times"), F.min("place").alias("first")).filter("times > 1").drop("times")
    first = checkpointed(first.withColumn("c", F.monotonically_increasing_id()))
    met = checkpointed(candidates.join(first, "key").select("id", "row", "at", "n", "place", "first", "c"))
    lead = met.filter("place = first").groupBy("c").agg(F.min(F.struct("row", "id", "at", "n")).alias("lead"))
    lead = checkpointed(lead.select("c", "lead.*"))
    later = met.join(lead.select("c", F.col("row").alias("least")), "c").filter("place > first or row > least").select("id", "row", "at", "n", "c")
    return later.join(_bodies(df, lead, id_col, text_col), "c").drop("c")


def _bodies(df: DataFrame, spans: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(c, first): the lines that each of spans(c, id, row, at, n) names, read from df's texts. Only texts with a span are split."""
    wanted = spans.groupBy(F.col("id").alias("w_id"), F.col("row").alias("w_row")).agg(F.collect_list(F.struct("c", "at", "n")).alias("spans"))
    side = F.broadcast(wanted) if spans.count() <= BROADCAST_FIRSTS else wanted
    same = (F.xxhash64(quoted(text_col)) == F.col("w_row")) & quoted(id_col).eqNullSafe(F.col("w_id"))
    lines = df.select(quoted(id_col), quoted(text_col)).join(side, same).select("spans", F.split(quoted(text_col), "\n", -1).alias("lines"))
    body = F.transform("spans", lambda z: F.struct(z["c"].alias("c"), F.array_join(F.slice("lines", z["at"] + 1, z["n"]), "\n").alias("first")))
    return lines.select(F.explode_outer(body).alias("z")).select("z.*").filter("c is not null").dropDuplicates(["c"])


def with_runs(df: DataFrame, text: Column, name: str, prefix: str) -> DataFrame:
    """df plus column name, array<struct<k int, m int, at int, n int, h bigint, key string>>: the shortest runs of lines that
    have LEAST_WORDS words, one from every line on and one up to every line, less runs of one line.

    A repeated passage with so many words is covered whole by those inside it, from the ones that begin at its lines to the
    one that ends at its last line. Blank lines hold no words and do not count: k and m are place and length among the
    others, at and n among all lines. h is made of 64-bit hashes of the lines, key of their SHA-256.
    """
    lines, full, words, back, hashes, digests, ahead, behind = (F.col(f"{prefix}_{x}") for x in ("lines", "full", "words", "back", "hashes", "digests", "ahead", "behind"))
    one = 1 << 32

    def lengths(counts):
        # lines above bit 32, their words below it; LEAST_WORDS lines, none of them blank, are always enough
        def step(s, x):
            return F.when(s.bitwiseAND(one - 1) >= LEAST_WORDS, s).otherwise(s + x + one)

        def length(i):
            s = F.aggregate(F.slice(counts, i + 1, LEAST_WORDS), F.lit(0).cast("bigint"), step)
            return F.when(s.bitwiseAND(one - 1) >= LEAST_WORDS, F.shiftright(s, 32).cast("int")).otherwise(0)

        return F.transform(counts, lambda _, i: length(i))

    def run(k, m):
        at = F.get(full, k)["i"]
        return F.struct(k.alias("k"), m.alias("m"), at.alias("at"), (F.get(full, k + m - 1)["i"] - at + 1).alias("n"), F.xxhash64(F.slice(hashes, k + 1, m)).alias("h"), F.sha2(F.array_join(F.slice(digests, k + 1, m), ""), 256).alias("key"))

    df = df.withColumn(f"{prefix}_lines", F.split(text, "\n", -1))
    df = df.withColumn(f"{prefix}_full", F.filter(F.transform(lines, lambda x, i: F.struct(i.alias("i"), x.alias("x"), F.trim(F.regexp_replace(x, r"\s+", " ")).alias("t"))), lambda z: z["t"] != ""))
    df = df.withColumn(f"{prefix}_words", F.transform(full, lambda z: F.size(F.split(z["t"], " ")).cast("bigint")))
    df = df.withColumn(f"{prefix}_back", F.reverse(words))
    df = df.withColumn(f"{prefix}_hashes", F.transform(full, lambda z: F.xxhash64(z["x"])))
    df = df.withColumn(f"{prefix}_digests", F.transform(full, lambda z: F.sha2(z["x"], 256)))
    df = df.withColumn(f"{prefix}_ahead", lengths(words))
    df = df.withColumn(f"{prefix}_behind", F.reverse(lengths(back)))
    first = F.filter(F.transform(ahead, lambda m, k: F.struct(k.alias("k"), m.alias("m"))), lambda z: z["m"] > 1)
    last = F.filter(F.transform(behind, lambda m, j: F.struct((j - m + 1).alias("k"), m.alias("m"))), lambda z: (z["m"] > 1) & (F.get(ahead, z["k"]) != z["m"]))
    df = df.withColumn(f"{prefix}_spans", F.concat(first, last))
    df = df.withColumn(name, F.transform(f"{prefix}_spans", lambda z: run(z["k"], z["m"])))
    return df.drop(*[f"{prefix}_{x}" for x in ("lines", "full", "words", "back", "hashes", "digests", "ahead", "behind", "spans")])


def repeated_runs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, row, at, n): lines of the occurrences of runs of LEAST_WORDS words that are not the first, in the order of
    repeated_chunks, and do not overlap the first. Each line removed has a copy before it that is not, so none is lost."""
    rank = F.coalesce(quoted(id_col).cast("decimal(20,0)"), F.lit("9223372036854775808").cast("decimal(20,0)"))
    given = df.select(quoted(id_col).alias("id"), F.xxhash64(quoted(text_col)).alias("row"), rank.alias("rank"), quoted(text_col).alias("text"))
    runs = with_runs(given, F.col("text"), "runs", "w").select("id", "row", "rank", F.explode_outer("runs").alias("c")).filter("c is not null")
    place = (F.col("rank") * F.lit(10**10).cast("decimal(11,0)") + F.col("c.at")).cast("decimal(38,0)")
    runs = runs.select("id", "row", F.col("c.k").alias("k"), F.col("c.m").alias("m"), F.col("c.at").alias("at"), F.col("c.n").alias("n"), F.col("c.h").alias("h"), F.unhex("c.key").alias("key"), place.alias("place"))
    runs = checkpointed(runs)
    again = checkpointed(runs.groupBy("h").count().filter("count > 1").select("h"))
    candidates = checkpointed(runs.join(again, "h", "left_semi").drop("h"))
    first = candidates.groupBy("key").agg(F.count("*").alias("times"), F.min("place").alias("first")).filter("times > 1").drop("times")
    first = checkpointed(first.withColumn("c", F.monotonically_increasing_id()))
    met = checkpointed(candidates.join(first, "key").drop("key"))
    # (place, row) of the first occurrence; its end, in lines that are not blank, tells what overlaps it
    lead = met.filter("place = first").groupBy("c").agg(F.min(F.col("row")).alias("least"))
    ends = met.filter("place = first").groupBy("c", "row").agg(F.min("k").alias("k0")).withColumnsRenamed({"c": "c0", "row": "least"})
    lead = lead.join(ends, (F.col("c") == F.col("c0")) & (lead["least"] == ends["least"])).select("c", lead["least"], "k0")
    # equal ranks are told by places less than 10**10 apart
    near = "row = least and place - first < 10000000000 and k - k0 < m"
    return met.join(lead, "c").filter(f"(place > first and not ({near})) or (place = first and row > least)").select("id", "row", "at", "n")


def drop_repeated_chunks(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """df with the text cut to what is not a repeat of a chunk or long run elsewhere, plus removed_lines int.

    A chunk is a content-defined run of lines; its first occurrence in the corpus stays, and a repeat goes once its bytes have
    been compared with that occurrence's, within one document too. So do repeated runs of lines that have LEAST_WORDS words together, wherever their chunks are cut; blank lines
    between a run's lines go with it. Rows stay, with an empty text if all their lines go. Null texts stay null. Rows that repeat id and text
    are one occurrence and stay alike. Rows that share an id, null or not, but not the text are cut each by its own text, in the
    order of their hashes. Rows with a null id come last. Empty tables give empty results. A column removed_lines in df is replaced.
    """
    p = with_unique_prefix(df)
    given = df.select(quoted(id_col), quoted(text_col))
    gone = repeated_chunks(given, id_col, text_col).unionByName(repeated_runs(given, id_col, text_col), allowMissingColumns=True)
    gone = gone.groupBy("id", "row").agg(F.collect_set(F.struct("at", "n", "first")).alias(f"{p}_gone")).withColumnsRenamed({"id": f"{p}_id", "row": f"{p}_row"})
    body = without(df, *({"removed_lines"} - {id_col.lower(), text_col.lower()}))
    same = quoted(id_col).eqNullSafe(F.col(f"{p}_id")) & (F.xxhash64(quoted(text_col)) == F.col(f"{p}_row"))
    joined = body.join(gone, same, "left")
    removed, given, stay = (F.col(f"{p}_{x}") for x in ("gone", "given", "stay"))
    joined = joined.withColumn(f"{p}_given", F.when(removed.isNotNull(), F.split(quoted(text_col), "\n", -1)))
    # a chunk goes only if its bytes are those of its first occurrence; runs, without one, were told equal by SHA-256 of their lines
    equal = F.filter(removed, lambda c: c["first"].isNull() | (F.array_join(F.slice(given, c["at"] + 1, c["n"]), "\n") == c["first"]))
    cut = F.flatten(F.transform(equal, lambda c: F.sequence(c["at"], c["at"] + c["n"] - 1)))
    joined = joined.withColumn(f"{p}_stay", F.array_except(F.sequence(F.lit(0), F.size(given) - 1), cut))
    text = F.when(removed.isNull(), quoted(text_col)).otherwise(F.array_join(F.transform(stay, lambda i: F.get(given, i)), "\n"))
    lines = F.when(removed.isNull(), 0).otherwise(F.size(given) - F.size(stay))
    kept = [text.alias(c) if c == text_col else quoted(c) for c in body.columns]
    return joined.select(*kept, lines.alias("removed_lines"))


def op3_line_dedup(spark, sf_dir):
    return drop_repeated_chunks(table(spark, sf_dir, "documents")).select("doc_id", "removed_lines", F.md5(F.coalesce("text", F.lit(""))).alias("text_md5"))
