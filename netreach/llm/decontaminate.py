"""Benchmark decontamination on template windows. DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, quoted, table, with_unique_prefix

WINDOW = 5  #: words in a template window
SHARE = 0.6  #: share of an item's windows that a document must hold in one alignment
DRIFT = 4  #: how far, in words, windows of one passage may have moved against each other
BROADCAST_WINDOWS = 1_000_000  #: up to so many benchmark windows, or hashes of texts with hits, are broadcast; more are joined by shuffle

# Words of units and number words that become placeholders.
UNITS = "mm cm km kg mg ml kb mb gb tb hz khz mhz ghz inch inches foot feet mile miles meter meters metre metres gram grams kilogram kilograms liter liters litre litres second seconds minute minutes hour hours day days week weeks month months year years dollar dollars euro euros cent cents percent degree degrees"
NUMBERS = "two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty thirty forty fifty sixty seventy eighty ninety hundred thousand million"

EDGE = ".,;:!?\"'()[]{}<>*`-+$€£#"


def templates(df: DataFrame, text: Column, prefix: str, words: bool = True) -> DataFrame:
    """df plus {prefix}_t and {prefix}_f, hashes of what stands for each word of the text, less its edge marks, in a template.
    In the first this is <num>, <name> (a capital inside a sentence), <unit> or the word in lower case; in the second names are
    not told but stay words in lower case, which no capitals can change. words: also {prefix}_both, array<struct<w, t>>, the
    words and the kind of slot that each fills, null for none.

    Lambdas see one word and its neighbour only, never a whole array, so the work is linear in the text; each step is a
    column of its own, which Catalyst computes once.
    """
    raw, bare, kinds = (F.col(f"{prefix}_{x}") for x in ("raw", "bare", "kinds"))
    number, unit = (F.xxhash64(F.lit(x)) for x in ("<num>", "<unit>"))

    def ends(w, b):  # most words have no edge mark, and so no end of a sentence
        stop = F.rtrim(w, F.lit("\"')"))
        return (w != b) & (stop.endswith(".") | stop.endswith("!") | stop.endswith("?"))

    def kind(z):
        lower, word = z["l"], z["w"]
        digits = (lower >= "0") & (lower < ":") & lower.rlike("^[0-9][0-9.,:/%-]*$")
        special = F.when(lower.isin(UNITS.split()), F.lit("<unit>")).otherwise(F.lit("<num>"))
        name = (word != lower) & ~z["first"] & word.rlike(r"^\p{Lu}.")
        folded = F.when(digits, F.lit("<num>")).when(lower.isin(f"{NUMBERS} {UNITS}".split()), special).otherwise(lower)
        own = [word.alias("w")] if words else []
        return F.struct(name.alias("name"), F.xxhash64(folded).alias("f"), *own)

    is_name = lambda k: k["name"] & (k["f"] != number)
    df = df.withColumn(f"{prefix}_raw", F.split(F.replace(text, F.lit("\n"), F.lit(" . ")), r"\s+"))
    df = df.withColumn(f"{prefix}_bare", F.transform(raw, lambda w: F.trim(w, F.lit(EDGE))))
    before = F.slice(F.concat(F.array(F.lit(True)), F.zip_with(raw, bare, ends)), 1, F.size(raw))
    zipped = F.arrays_zip(bare.alias("w"), F.transform(bare, F.lower).alias("l"), before.alias("first"))
    df = df.withColumn(f"{prefix}_kinds", F.transform(F.filter(zipped, lambda z: z["w"] != ""), kind))
    df = df.withColumn(f"{prefix}_t", F.transform(kinds, lambda k: F.when(is_name(k), F.xxhash64(F.lit("<name>"))).otherwise(k["f"])))
    df = df.withColumn(f"{prefix}_f", F.transform(kinds, lambda k: k["f"]))
    if words:
        slot = lambda k: F.when(is_name(k), "<name>").when(k["f"] == number, "<num>").when(k["f"] == unit, "<unit>")
        df = df.withColumn(f"{prefix}_both", F.transform(kinds, lambda k: F.struct(k["w"].alias("w"), slot(k).alias("t"))))
    return df.drop(f"{prefix}_raw", f"{prefix}_bare", f"{prefix}_kinds")


def _runs(hashes: Column, width: int) -> Column:
    """Hashes of each `width` neighbours, by halves."""
    if width == 1:
        return hashes
    near, far = (width + 1) // 2, width // 2
    return F.zip_with(_runs(hashes, near), F.slice(_runs(hashes, far), near + 1, F.greatest(F.size(hashes) - F.lit(near), F.lit(0))), lambda x, y: F.xxhash64(x, y))


def windows(df: DataFrame, prefix: str, width: int = WINDOW) -> DataFrame:
    """df plus {prefix}_windows, array<struct<h, g>>: hashes of each window of `width` words, of the whole where there are
    fewer: h of the templates, g of the words in lower case with numbers and units alone replaced."""
    t, f = F.col(f"{prefix}_t"), F.col(f"{prefix}_f")
    count = F.greatest(F.size(f) - F.lit(width - 1), F.least(F.size(f), F.lit(1)))
    whole = lambda a: F.when(F.size(f) < width, F.array(F.xxhash64(a))).otherwise(_runs(a, width))
    return df.withColumn(f"{prefix}_windows", F.slice(F.arrays_zip(whole(t).alias("h"), whole(f).alias("g")), 1, count))


def _either(window: Column) -> Column:
    """A window's hashes, one a row; windows without names have but one."""
    return F.explode(F.when(window["h"] == window["g"], F.array(window["h"])).otherwise(F.array(window["h"], window["g"]))).alias("h")


def row_matches(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", width: int = WINDOW, share: float = SHARE) -> DataFrame:
    """(id, row, item, m struct): what matches says, for each text; row is xxhash64 of the text."""
    items = templates(benchmark.select(quoted(item_col).alias("item"), quoted(item_text).alias("text")).filter("item is not null and text is not null").dropDuplicates(), F.col("text"), "b").drop("text")
    items = windows(items, "b", width).filter(F.size("b_windows") > 0)
    items = checkpointed(items.withColumn("item_windows", F.size("b_windows")).withColumn("version", F.xxhash64("b_both")))
    wanted = checkpointed(items.select("item", "version", "item_windows", F.posexplode("b_windows").alias("b_at", "c")).select("item", "version", "item_windows", "b_at", _either(F.col("c"))))
    small = wanted.count() <= BROADCAST_WINDOWS
    side = F.broadcast if small else (lambda x: x)
    key = ["id", "row", "item", "version", "item_windows"]

    source = docs.select(quoted(id_col).alias("id"), quoted(text_col).alias("text")).filter("text is not null").withColumn("row", F.xxhash64("text"))
    told = windows(templates(source, F.col("text"), "d", words=False), "d", width)
    hits = told.select("id", "row", F.posexplode_outer("d_windows").alias("d_at", "c")).select("id", "row", "d_at", _either(F.col("c"))).join(side(wanted.select("h").distinct()), "h", "left_semi")
    # (an outer explode: for the inner one Catalyst would compute the windows once more, to filter by their number)
    hits = hits.join(side(wanted), "h").select(*key, "b_at", (F.col("d_at") - F.col("b_at")).alias("shift"))
    lines = hits.groupBy(*key, "shift").agg(F.collect_set("b_at").alias("found"))
    # a passage that gained or lost words lies on neighbouring diagonals, which share one of two overlapping bands
    bands = lines.withColumn("band", F.explode(F.expr(f"array(2 * cast(floor(shift / {2 * DRIFT}) as bigint), 2 * cast(floor((shift + {DRIFT}) / {2 * DRIFT}) as bigint) + 1)")))
    runs = bands.groupBy(*key, "band").agg(F.array_distinct(F.flatten(F.collect_list("found"))).alias("all"), F.max(F.struct(F.size("found").alias("n"), (-F.col("shift")).alias("back"), F.col("found").alias("found"))).alias("main"))
    runs = runs.filter(F.size("all") >= share * F.col("item_windows"))
    # both bands of a diagonal may be held, of which the fuller one counts
    runs = runs.groupBy(*key, (-F.col("main.back")).alias("shift")).agg(F.max(F.struct(F.size("all").alias("matched_windows"), F.col("main.found").alias("found"))).alias("r"))
    runs = checkpointed(runs.select(*key, "shift", "r.matched_windows", "r.found"))

    # slots: only documents that hold an item's windows are read again
    few = checkpointed(runs.select("row").distinct())
    chosen = F.broadcast(few) if few.count() <= BROADCAST_WINDOWS else few
    again = templates(source.join(chosen, "row", "left_semi").dropDuplicates(["id", "row"]), F.col("text"), "d").select(F.col("id").alias("d_id"), F.col("row").alias("d_row"), "d_both")
    joined = runs.join(again, (F.col("row") == F.col("d_row")) & F.col("id").eqNullSafe(F.col("d_id"))).join(side(items.select("item", "version", "b_both")), ["item", "version"])
    places = F.explode(F.array_distinct(F.flatten(F.transform("found", lambda b: F.sequence(b, b + width - 1)))))
    pair = joined.select(*key, "shift", "matched_windows", "b_both", "d_both", places.alias("b"))
    pair = pair.select(*key, "shift", "matched_windows", F.get("b_both", F.col("b")).alias("x"), F.get("d_both", (F.col("b") + F.col("shift")).cast("int")).alias("y"))
    # a name that the document's capitals do not tell was met as a word, so it holds the item's own value
    slot = F.when((F.col("x.t") == F.col("y.t")) | (F.lower("x.w") == F.lower("y.w")), F.col("x.t"))
    pair = pair.select(*key, "shift", "matched_windows", F.concat(slot, F.lower("x.w")).alias("theirs"), F.concat(slot, F.lower("y.w")).alias("ours")).distinct()
    counted = pair.groupBy(*key, "shift", "matched_windows").agg(F.count("theirs").alias("slots"), F.count_distinct("theirs").alias("left"), F.count_if(F.col("theirs") == F.col("ours")).alias("same_slots"))
    fine = counted.filter("slots = left").withColumn("verbatim", F.col("slots") == F.col("same_slots"))
    best = F.max(F.struct("matched_windows", "item_windows", "same_slots", "slots", "verbatim")).alias("m")
    return fine.groupBy("id", "row", "item").agg(best)


def matches(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", width: int = WINDOW, share: float = SHARE) -> DataFrame:
    """(id, item, matched_windows, item_windows, same_slots, slots, verbatim): benchmark items found in documents.

    Both texts become templates (numbers, units and names are placeholders), and windows of templates are joined on their
    hashes. Since capitals tell names, every window is looked up in lower case too, with its names as words, and is found if
    either agrees: so copies in other capitals are held. A document holds an item if at least `share` of the item's windows are found in it along one alignment, give or
    take DRIFT words, and the slots along the alignment's main diagonal are filled consistently: one value in the item always
    meets one value in the document; two values of the item may meet the same one. verbatim: all slots hold the item's own values. All windows of
    all documents are looked up. Null and empty texts hold nothing; items of fewer words than a window count as one window.
    Items without an id are left out. Repeated rows give one result; so do texts that share an id, null or not: that of the
    text that holds most of the item.
    """
    found = row_matches(docs, benchmark, id_col, text_col, item_col, item_text, width, share).groupBy("id", "item").agg(F.max("m").alias("m"))
    return found.select("id", "item", *[F.col(f"m.{c}").alias(c) for c in ("matched_windows", "item_windows", "same_slots", "slots", "verbatim")])


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs whose text holds no benchmark item, with all their columns. Rows that share an id, null or not, are
    judged each by its own text. Rows without id and text, which have nothing to lose, stay only if no row without id goes."""
    mark = with_unique_prefix(docs)
    held = checkpointed(row_matches(docs, benchmark, id_col, text_col).select(F.col("id").alias(f"{mark}_id"), F.col("row").alias(f"{mark}_row")).distinct())
    bare = held.filter(F.col(f"{mark}_id").isNull()).select(f"{mark}_id", F.xxhash64(F.lit(None).cast("string")).alias(f"{mark}_row")).distinct()
    same = quoted(id_col).eqNullSafe(F.col(f"{mark}_id")) & (F.xxhash64(quoted(text_col)) == F.col(f"{mark}_row"))
    return docs.join(held.unionByName(bare), same, "left_anti")


def op10_decontamination(spark, sf_dir):
    found = matches(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select(F.col("id").alias("doc_id"), F.col("item").alias("item_id"), "matched_windows", "item_windows", "same_slots", "slots", "verbatim")
