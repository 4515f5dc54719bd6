"""The corpus operators against brute force, and their defined results on odd rows."""

import base64
import hashlib
import math
import random
import re
import uuid
import zlib

import numpy as np
import pytest
import xxhash
from conftest import SF
from pyspark.sql import functions as F

from netreach.llm import common, decontaminate, embeddings, linechunks, packing, quality, registry, sharding, simhash, tokens, toxicity, warc

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
#: Nulls, empty and blank texts, ties, repeated rows, a long text.
ODD = [(1, "a b c d e"), (1, "a b c d e"), (2, None), (3, ""), (None, "a b c d e f"), (None, None), (4, " \n\n "), (5, "x" * 5000), (6, "word " * 3000), (7, "Ü é\u0000 \U0001f600\nl\nl")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, "doc_id bigint, text string").selectExpr("doc_id", "text", "'en' lang", "'s' source", "cast(length(text) as bigint) n_chars")


@pytest.fixture(scope="module")
def clashing(odd):
    """Columns named like the operators' own outputs and working columns."""
    names = "shard slot size id print component score n_links kept removed_lines h body at n _w_gone a b item chunks row fingerprint w_lines".split()
    return odd.withColumns({n: F.lit(7) for n in names} | {"dot.ted": F.lit(1)})


@pytest.fixture(scope="module")
def docs(spark):
    return common.table(spark, SF, "documents").toPandas()


def empty(spark, ddl):
    return spark.createDataFrame([], ddl)


# sharding


def test_shards(spark, docs):
    placed = registry.QUERIES["op2_sharding"](spark, SF).toPandas()
    both = placed.merge(docs, on="doc_id")
    assert len(placed) == len(docs) == len(both)
    assert (both["size"] == both["text"].map(lambda t: len(t.encode()) + 16)).all() and (both["text_crc32"] == both["text"].map(lambda t: zlib.crc32(t.encode()))).all()
    for _, own in placed.groupby("shard"):
        assert sorted(own["slot"]) == list(range(len(own)))


def test_splitters_are_tight_and_cut_hot_texts(spark):
    rows = [(i, "hot" if i % 3 == 0 else f"text {i}") for i in range(6000)]
    placed = sharding.histogram_shards(spark.createDataFrame(rows, "doc_id bigint, text string"), 40, tolerance=0.01, piece_bytes=600)
    sizes = placed.groupBy("shard").agg(F.sum("size").alias("s"), F.count("*").alias("n"), F.max("slot").alias("m")).collect()
    mean = sum(r["s"] for r in sizes) / 40
    assert len(sizes) == 40 and all(abs(r["s"] - mean) < 0.03 * mean + 40 and r["m"] == r["n"] - 1 for r in sizes)


def test_shards_of_odd_rows(spark, clashing, odd):
    placed = sharding.histogram_shards(clashing, 3)
    assert placed.count() == len(ODD) and set(odd.columns) < set(placed.columns) and placed.columns.count("shard") == 1
    assert sharding.histogram_shards(odd.limit(0), 3).count() == 0


# SimHash


def slow_fingerprint(text):
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")) if w]
    hashes = [xxhash.xxh64_intdigest(" ".join(words[i : i + 3]).encode(), 42) for i in range(max(1, len(words) - 2))] if words else []
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes)) if hashes else 0


def slow_components(prints, ids):
    root = list(range(len(ids)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(ids)):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= 3:
                root[top(i)] = top(j)
    groups = {}
    for i, x in enumerate(ids):
        groups.setdefault(top(i), []).append(x)
    return [min((x for x in groups[top(i)] if x is not None), default=None) for i in range(len(ids))]


def test_fingerprints(docs):
    for text in [*docs["text"].head(40), None, "", "one", "two words", "Ä ÉCLAT É", "a b c\x0bd"]:
        assert simhash.fingerprint(text) == slow_fingerprint(text)


def test_near_groups_equal_brute_force(spark):
    rng = random.Random(5)
    base = [rng.getrandbits(64) for _ in range(30)]
    prints = base + [b ^ sum(1 << i for i in rng.sample(range(64), k)) for b in base for k in (1, 2, 3, 4, 5)]
    dense = [base[0] ^ (m << 20) for m in range(200)]  # one large bucket, linked in a chain of small steps
    prints = list(dict.fromkeys(prints + dense))
    df = spark.createDataFrame([(p - (1 << 64) if p >> 63 else p,) for p in prints], "print bigint")
    found = {r["id"]: r["component"] for r in common.connected_components(simhash.links(df)).collect()}
    want = slow_components(prints, list(range(len(prints))))
    mine = [found.get(p - (1 << 64) if p >> 63 else p, p - (1 << 64) if p >> 63 else p) for p in prints]
    assert len({(a, b) for a, b in zip(want, mine)}) == len(set(want)) == len(set(mine))


@pytest.mark.parametrize("rows", [7, 10000])
def test_crowded_buckets_are_split(spark, rows):
    """Many fingerprints that share a half, in either half, with batches shorter than a bucket too."""
    rng = random.Random(6)
    signed = lambda p: p - (1 << 64) if p >> 63 else p
    prints = {h | rng.getrandbits(32) << at for h, at in ((rng.getrandbits(32), 32), (rng.getrandbits(32) << 32, 0)) for _ in range(120)}
    prints |= {p ^ sum(1 << i for i in rng.sample(range(64), k)) for p in sorted(prints)[::3] for k in (1, 2, 3, 4)}
    prints = sorted(prints)
    df = spark.createDataFrame([(signed(p),) for p in prints], "print bigint")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", rows)
    try:
        edges = [(r["a"], r["b"]) for r in simhash.links(df, most=60).collect()]
        found = {r["id"]: r["component"] for r in common.connected_components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert all(((a ^ b) & (1 << 64) - 1).bit_count() <= 3 for a, b in edges)
    want = slow_components(prints, list(range(len(prints))))
    mine = [found.get(signed(p), signed(p)) for p in prints]
    assert len(set(zip(want, mine))) == len(set(want)) == len(set(mine))
    index = simhash.variants(df).groupBy("key").count()
    assert index.filter("count > 60").count() > 2


def test_simhash_of_odd_rows(spark, odd, clashing):
    rows = simhash.near_groups(odd).collect()
    prints = [r["print"] & (1 << 64) - 1 for r in rows]
    want = slow_components(prints, [r["id"] for r in rows])
    assert [r["component"] for r in rows] == want and len(rows) == len(ODD)
    kept = simhash.deduplicate(clashing)
    assert kept.columns == clashing.columns and kept.filter("doc_id = 1").count() == 2 and kept.filter("doc_id in (3, 4)").count() == 0
    assert simhash.near_groups(odd.limit(0)).count() == 0


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (7, 7), (None, 3)], "a bigint, b bigint")
    found = {r["id"]: r["component"] for r in common.connected_components(edges).collect()}
    assert found == {i: 0 for i in range(61)} | {100: 100, 101: 100}


# line chunks


def slow_chunks(spark, text):
    df = linechunks.with_chunks(spark.createDataFrame([(text,)], "text string"), F.col("text"), "chunks", "p")
    return [(c["at"], c["n"], c["body"]) for c in df.first()["chunks"]]


def test_chunks_are_shift_resistant(spark):
    rng = random.Random(2)
    shared = [f"line {rng.random()}" for _ in range(60)]
    one, two = "\n".join(["x", *shared]), "\n".join(["y", "z z", "w", *shared])
    a, b = slow_chunks(spark, one), slow_chunks(spark, two)
    assert "\n".join(c[2] for c in a) == one and [c[0] for c in a] == [0, *np.cumsum([c[1] for c in a])[:-1]]
    assert len({c[2] for c in a} & {c[2] for c in b}) >= len(a) - 3
    assert max(n for _, n, _ in slow_chunks(spark, "\n" * 500)) <= linechunks.MOST_LINES


def test_line_dedup_equals_brute_force(spark, docs):
    rng = random.Random(4)
    pool = [f"shared line {i} of many words" for i in range(12)]
    rows = [(i, "\n".join(pool[(s := rng.randrange(6)) : s + 6] + [f"own {i}"])) for i in range(40)] + [(99, None), (98, " ".join(["w"] * 60)), (97, " ".join(["w"] * 60))]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["text"] for r in linechunks.drop_repeated_chunks(df).collect()}
    seen = set()
    for i, text in sorted(rows):
        if text is None:
            assert got[i] is None
            continue
        keep = []
        for _, n, body in slow_chunks(spark, text):
            weighty = (n >= 2 and body.strip()) or len(body.split()) >= 50
            if not (weighty and body in seen):
                keep.append(body)
            if weighty:
                seen.add(body)
        assert got[i] == "\n".join(keep)


def test_long_passages_go_whatever_their_neighbours(spark):
    rng = random.Random(5)
    passage = " ".join(f"w{i}" for i in range(55))
    own = [["\n".join(f"own {rng.random()}" for _ in range(rng.randrange(4))) for _ in "ab"] for _ in range(60)]
    rows = [(i, "\n".join(x for x in (a, passage, b) if x)) for i, (a, b) in enumerate(own)]
    got = {r["doc_id"]: r["text"] for r in linechunks.drop_repeated_chunks(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got[0] == rows[0][1]
    assert all(got[i] == "\n".join(x for x in own[i] if x) for i in range(1, 60))


def test_passages_of_short_lines_go_whatever_their_neighbours(spark):
    rng = random.Random(7)
    words = lambda n: " ".join(f"w{rng.randrange(10**9)}" for _ in range(n))
    passages = ["\n".join(words(n) for n in sizes) for sizes in ((4, 47), (20, 20, 20), (10, 45, 3), (49, 1, 49, 2), (1,) * 60)]
    for passage in passages:
        own = [(words(3), words(2)) for _ in range(40)]
        rows = [(i, "\n".join((a, passage, b))) for i, (a, b) in enumerate(own)]
        got = {r["doc_id"]: r["text"] for r in linechunks.drop_repeated_chunks(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
        assert got[0] == rows[0][1] and all(got[i] == "\n".join(own[i]) for i in range(1, 40))


def test_a_run_that_overlaps_its_first_copy_stays(spark):
    line = " ".join(f"w{i}" for i in range(30))
    rows = [(1, "\n".join([line] * 7)), (2, f"x\n{line}\n\n{line}\ny")]
    got = {r["doc_id"]: r["text"] for r in linechunks.drop_repeated_chunks(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got[1].count(line) >= 2 and got[2] == "x\ny"


def test_rows_that_share_an_id_are_cut_each_by_its_own_lines(spark):
    rng = random.Random(6)
    whole = lambda k: "\n".join(f"{k} {rng.random()}" for _ in range(2))
    shared = whole("shared")
    while len(slow_chunks(spark, shared + "\nend")) != 2 or len(slow_chunks(spark, shared)) != 1:
        shared = whole("shared")
    rows = [(1, shared), (None, shared), (None, whole("own")), (5, shared), (5, whole("fifth"))]
    got = linechunks.drop_repeated_chunks(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted((r["doc_id"] or 0, r["text"]) for r in got) == sorted((i or 0, "" if t == shared and i != 1 else t) for i, t in rows)
    twice = [(None, "\n".join([shared, "x"])), (None, "\n".join([shared, "y"]))]
    got = [r["text"] for r in linechunks.drop_repeated_chunks(spark.createDataFrame(twice, "doc_id bigint, text string")).collect()]
    assert sum(shared in t for t in got) == 1 and {t[-1] for t in got} == {"x", "y"}


def test_a_chunk_of_other_bytes_stays(spark, monkeypatch):
    lines = [f"{i} some words" for i in range(8)]
    df = spark.createDataFrame([(1, "\n".join(lines)), (2, "\n".join(lines))], "doc_id bigint, text string")
    assert {r["doc_id"]: r["text"] for r in linechunks.drop_repeated_chunks(df).collect()}[2] != "\n".join(lines)
    found = linechunks.repeated_chunks
    monkeypatch.setattr(linechunks, "repeated_chunks", lambda *a: found(*a).withColumn("first", F.concat("first", F.lit("x"))))
    assert all(r["text"] == "\n".join(lines) and r["removed_lines"] == 0 for r in linechunks.drop_repeated_chunks(df).collect())


def test_line_dedup_of_odd_rows(spark, clashing):
    out = linechunks.drop_repeated_chunks(clashing)
    assert out.count() == len(ODD) and set(out.columns) == set(clashing.columns)
    assert out.filter("doc_id = 2 and text is null").count() == 1
    assert linechunks.drop_repeated_chunks(clashing.limit(0)).count() == 0


# embeddings


def slow_links(rows, threshold=0.98):
    ok = [r for r in rows if r[2] is not None and r[1] is not None and all(x is not None and math.isfinite(x) for x in r[1]) and any(r[1])]
    links = {id(r): 0 for r in rows}
    root = {id(r): id(r) for r in rows}

    def top(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, r in enumerate(ok):
        for s in ok[:i]:
            if r[2] == s[2] and np.dot(r[1], s[1]) / np.linalg.norm(r[1]) / np.linalg.norm(s[1]) >= threshold:
                links[id(r)] += 1
                links[id(s)] += 1
                root[top(id(r))] = top(id(s))
    groups = {}
    for r in rows:
        groups.setdefault(top(id(r)), []).append(r[0])
    return sorted((r[0], links[id(r)], min(groups[top(id(r))])) for r in rows)


@pytest.mark.parametrize("leaf, limit", [(4000, 8192), (40, 8192), (20, 60), (40, 120)])
def test_near_vectors_equal_brute_force(spark, leaf, limit):
    rng = np.random.default_rng(1)
    base = rng.standard_normal((60, 16))
    vectors = [*base, *(b + rng.standard_normal(16) * s for b in base for s in (0.02, 0.1, 0.15)), *([base[0]] * 30), *(base[1] * 3 + rng.standard_normal((80, 16)) * 0.01)]
    rows = [(i, [float(np.float32(x)) for x in v], i % 2) for i, v in enumerate(vectors)]
    rows += [(900, None, 1), (901, [0.0] * 16, 1), (902, [float("nan")] + [1.0] * 15, 1), (903, [1.0] * 16, None), (904, [None] + [1.0] * 15, 0)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int").withColumn("kept", F.lit("old"))
    got = sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in embeddings.near_vectors(df, leaf=leaf, limit=limit).collect())
    assert got == slow_links(rows)
    assert embeddings.near_vectors(df.limit(0)).count() == 0


def test_vectors_of_every_length_are_indexed(spark):
    rows = [(0, [1.0, 1.0], 0), (1, [1.0, 1.01], 0), (2, [1.0, 1.0], 0), (3, [1.0, 0.0, 0.0], 0), (4, [0.0, 1.0, 0.0], 0), (5, [0.0, 0.99, 0.01], 0), (6, [1.0, 1.0], 1), (None, [2.0, 2.0], 1), (8, [5.0, 1.0], 1), (8, [5.0, 1.0], 1)]
    got = embeddings.near_vectors(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, label int")).collect()
    assert sorted((-1 if r["vec_id"] is None else r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in got) == [(-1, 1, 6, False), (0, 2, 0, True), (1, 2, 0, False), (2, 2, 0, False), (3, 0, 3, True), (4, 1, 4, True), (5, 1, 4, False), (6, 1, 6, True), (8, 1, 8, True), (8, 1, 8, True)]


def test_a_crowd_that_no_split_parts(spark):
    rng = np.random.default_rng(2)
    vectors = [*(np.ones(16) + rng.standard_normal((150, 16)) * 0.001), *rng.standard_normal((60, 16))]
    rows = [(i, [float(x) for x in v], 0) for i, v in enumerate(vectors)]
    got = embeddings.near_vectors(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>, label int"), leaf=16, limit=50).collect()
    assert sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in got) == slow_links(rows)


def test_recall_on_the_table(spark):
    df = common.table(spark, SF, "embeddings")
    rows = [(r["vec_id"], r["embedding"], r["label"]) for r in df.collect()]
    assert sorted((r["vec_id"], r["n_links"], r["component_id"]) for r in embeddings.near_vectors(df, leaf=32).collect()) == slow_links(rows)


# tokens and packing


def test_ids_equal_the_tokenizers_library(docs):
    from tokenizers import Tokenizer

    ours = tokens.Encoder(*tokens.vocabulary_paths())
    theirs = Tokenizer.from_file(tokens.vocabulary_paths()[0])
    rng = random.Random(1)
    odd = ["", " ", "\n\n \t x", "<|endoftext|> a", "don't WE'LL 12345 ñandú 日本語 \U0001f600‍", "x" * 4000, " " * 3000 + "y", "\r\n\x00", *("".join(rng.choices("aB 1.\n'é\t", k=60)) for _ in range(200))]
    for text in [*docs["text"], *odd]:
        assert ours.ids(text).tolist() == theirs.encode(text, add_special_tokens=False).ids


def check_packing(packed, lengths_of, most):
    for doc_id, own in packed.groupby("doc_id"):
        own = own.sort_values("piece")
        assert own["piece"].tolist() == list(range(len(own))) and own["start"].tolist() == [0, *own["length"].cumsum().tolist()[:-1]]
        assert own["length"].sum() == lengths_of[doc_id] and len(own) == -(-lengths_of[doc_id] // most) and (own["length"].iloc[1:] == most).all()
    for _, own in packed.sort_values("offset").groupby("sequence_id"):
        assert own["offset"].tolist() == [0, *own["length"].cumsum().tolist()[:-1]] and own["length"].sum() <= most


def test_packing(spark, docs):
    ids = tokens.Encoder(*tokens.vocabulary_paths()).ids
    packed = registry.QUERIES["op4_packing"](spark, SF).toPandas()
    check_packing(packed, {d: len(ids(t)) + 1 for d, t in zip(docs["doc_id"], docs["text"])}, 2048)
    assert packed["sequence_id"].nunique() <= 1.02 * -(-packed["length"].sum() // 2048) + 1
    whole = {d: np.append(ids(t), 0).astype("<u4") for d, t in zip(docs["doc_id"], docs["text"])}
    for r in packed.itertuples():
        assert r.ids_crc32 == zlib.crc32(whole[r.doc_id][r.start : r.start + r.length].tobytes())


def test_sequences_hold_the_ids(spark, odd):
    packed = packing.pack(packing.pieces(odd, 64), packing.Capacity(64, 8, 64**2))
    for r in packing.sequences(packed).collect():
        assert len(r["ids"]) <= 4 * 64 and len(r["doc_ids"]) == len(r["starts"]) <= 8
    assert packing.pack(packing.pieces(odd.limit(0))).count() == 0


@pytest.mark.parametrize("rule", ["norm", "dot"])
def test_best_fit_keeps_every_limit(rule):
    lengths = np.random.default_rng(3).integers(1, 400, 3000)
    cap = packing.Capacity(1000, 6, 300_000)
    bins, offsets = packing.best_fit(lengths, cap, rule)
    for b in range(bins.max() + 1):
        own = lengths[bins == b]
        assert own.sum() <= 1000 and len(own) <= 6 and (own**2).sum() <= 300_000
    assert bins.max() + 1 <= 1.25 * max(lengths.sum() / 1000, (lengths.astype(float) ** 2).sum() / 300_000) + 1
    with pytest.raises(ValueError):
        packing.best_fit(np.array([1001]), cap)


def test_context_sums_equal_brute_force(spark, docs):
    ids = tokens.Encoder(*tokens.vocabulary_paths()).ids
    lengths = sorted(len(ids(t)) for t in docs["text"])
    sums = common.checkpointed(registry.QUERIES["op9_token_counts"](spark, SF))
    for r in sums.collect():
        c = r["tokens"]
        assert (r["docs"], r["longer_docs"], r["longer_tokens"], r["truncated_total"]) == (lengths.count(c), sum(x >= c for x in lengths), sum(x for x in lengths if x >= c), sum(min(x, c) for x in lengths))
    for c in (0, 100, 1000, 10**6):
        assert tokens.truncated_total(sums, c) == sum(min(x, c) for x in lengths)
    assert tokens.quantile(sums, 0.5) == lengths[math.ceil(len(lengths) / 2) - 1]
    assert tokens.context_sums(empty(spark, "tokens bigint, docs bigint")).count() == 0


# WARC


def test_archive_round_trip(spark, tmp_path):
    rows = [(3, "http://a/", "<p>one"), (1, "http://b/ x\n", "<p>one"), (2, None, None), (5, "u", ""), (None, "n", "<p>one"), (4, "é", "ü" * 9000), (4, "é", "ü" * 9000)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("sha1", F.lit(1))
    folder = f"file://{tmp_path}/one"
    files = warc.write_archive(pages, folder, shard_bytes=4000, roll_bytes=300)
    assert len(files) > 2 and sum(f["records"] for f in files) == len(rows) and not (tmp_path / "one/_temporary").exists()
    back = warc.read_archive(spark, folder).collect()
    html = {(i, (h or "").encode()) for i, _, h in rows}
    want = {1: ("response", None), 3: ("revisit", 1), None: ("revisit", 1), 2: ("response", None), 5: ("revisit", 2), 4: ("response", None)}
    for r in back:
        assert (r["record_type"], r["refers_to"]) == want[r["page_id"]]
        own = next(h for i, h in html if i == r["page_id"])
        assert r["payload_bytes"] == len(own) and r["payload_digest"] == base64.b32encode(hashlib.sha1(own).digest()).decode()
        assert r["record_type"] == "revisit" or r["payload"] == own
    again = warc.write_archive(pages.repartition(5), f"file://{tmp_path}/two", shard_bytes=4000, roll_bytes=300)
    assert [f["sha1"] for f in files] == [f["sha1"] for f in again]
    part = tmp_path / "one" / files[-1]["name"]
    part.write_bytes(part.read_bytes()[:-7])
    with pytest.raises(Exception, match="ends within|whole"):
        warc.read_archive(spark, folder).collect()


def test_small_payloads_are_not_revisits(spark, tmp_path):
    pages = spark.createDataFrame([(1, "u", "ab"), (2, "u", "ab")], "page_id bigint, url string, html string")
    warc.write_archive(pages, f"file://{tmp_path}/x", least_revisit=3)
    assert {r["record_type"] for r in warc.read_archive(spark, f"file://{tmp_path}/x").collect()} == {"response"}
    warc.write_archive(pages.limit(0), f"file://{tmp_path}/{uuid.uuid4().hex}")


# quality and toxicity


def accuracy(df, labels, column):
    both = df.join(labels, "doc_id").filter("held_out").toPandas()
    return (both["predicted"] == both[column]).mean(), len(both)


def test_classifiers_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    labels = common.table(spark, sf, "labels")
    for name, column in (("op1_quality", "quality"), ("op5_toxicity", "toxic")):
        got, n = accuracy(registry.QUERIES[name](spark, sf), labels, column)
        assert n > 100 and got > 0.96, name


def test_classifiers_on_odd_rows(spark, odd, clashing):
    labels = common.table(spark, SF, "labels")
    docs = common.table(spark, SF, "documents")
    voters = quality.train(docs, labels)
    scored = quality.vote(odd, voters, ["doc_id"]).collect()
    assert len(scored) == len(ODD) and all(0 <= r["score"] <= 1 for r in scored)
    assert quality.vote(odd.limit(0), voters, ["doc_id"]).count() == 0
    assert quality.train(docs, labels.limit(0)) is None and quality.vote(odd, None, ["doc_id"]).filter("score = 0.5").count() == len(ODD)
    kept = quality.keep_good(clashing, labels)
    assert "dot.ted" in kept.columns and kept.count() <= len(ODD)
    model = toxicity.train(docs, labels)
    graded = toxicity.grades(odd, model).collect()
    assert len(graded) == len(ODD) and all(0 <= r["expected_severity"] <= toxicity.GRADES for r in graded)
    assert toxicity.grades(odd, toxicity.train(docs, labels.limit(0))).filter("predicted = 1").count() == 0


def test_thresholds_are_ordered_and_weights_shared():
    texts = ["clean words here"] * 40 + ["vile"] * 20 + ["vile nasty"] * 20 + ["vile nasty awful vile"] * 20
    model = toxicity.fit(texts, [False] * 40 + [True] * 60)
    assert (np.diff(model.thresholds) > 0).all()
    levels = [model.level(t) for t in ("clean words here", "vile", "vile nasty", "vile nasty awful vile")]
    assert levels == sorted(levels)


def test_held_out_rule(spark):
    got = spark.range(200).select("id", quality.held_out(F.col("id")).alias("h")).collect()
    assert all(r["h"] == (zlib.crc32(str(r["id"]).encode()) % 3 == 1) for r in got)


# decontamination


def test_benchmark_items_are_found(spark, docs):
    items = common.table(spark, SF, "benchmark").toPandas()
    want = {(d, i) for i, t in zip(items["item_id"], items["text"]) for d in docs["doc_id"][docs["text"].str.contains(t, regex=False)]}
    got = {(r["doc_id"], r["item_id"]) for r in registry.QUERIES["op10_decontamination"](spark, SF).collect()}
    assert want and got == want


def test_reparameterised_questions(spark):
    question = "A farmer called Alice Brown sells 12 crates to Bob and then 12 crates to Carol Gray for 7 dollars each, how much does Alice earn"
    same = question.replace("Alice", "Maria").replace("Brown", "Stone").replace("12", "35").replace("7", "9").replace("dollars", "euros")
    torn = question.replace("12 crates to Bob", "35 crates to Bob")  # one value became two
    rows = [(1, f"intro text. {question}. more"), (2, f"other words\n{same} and so on"), (3, torn), (4, "A farmer sells crates"), (5, None), (6, "")]
    got = decontaminate.matches(spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame([(0, question), (1, None), (None, question)], "item_id bigint, text string"))
    assert {(r["id"], r["verbatim"]) for r in got.collect()} == {(1, True), (2, False)}


def slow_words(text):
    """(word, template, lower-case template, slot) of each word."""
    raw = re.split(r"\s+", text.replace("\n", " . "), flags=re.ASCII)
    units, numbers = decontaminate.UNITS.split(), decontaminate.NUMBERS.split()
    out, first = [], True
    for w in raw:
        b = w.strip(decontaminate.EDGE)
        low = b.lower()
        f = "<num>" if re.fullmatch(r"[0-9][0-9.,:/%-]*", low) or (low in numbers and low not in units) else "<unit>" if low in units else low
        name = b != low and not first and len(b) > 1 and b[0].isupper() and f != "<num>"
        first = w != b and w.rstrip("\"')").endswith((".", "!", "?"))
        if b:
            out.append((b, "<name>" if name else f, f, "<name>" if name else f if f in ("<num>", "<unit>") else None))
    return out


def slow_windows(words, width):
    spans = [words[k : k + width] for k in range(len(words) - width + 1)] if len(words) >= width else [words] if words else []
    return [{tuple(w[1] for w in s), tuple(w[2] for w in s)} for s in spans]


def slow_match(doc, item, width=decontaminate.WINDOW, share=decontaminate.SHARE, drift=decontaminate.DRIFT):
    """The best of an item's matches in one text, by comparing all windows of one with all of the other."""
    ours, theirs = slow_words(doc), slow_words(item)
    held, wanted = slow_windows(ours, width), slow_windows(theirs, width)
    diagonals, bands, fine = {}, {}, []
    for d, x in enumerate(held):
        for b, y in enumerate(wanted):
            if x & y:
                diagonals.setdefault(d - b, set()).add(b)
    for s in diagonals:
        for band in (2 * (s // (2 * drift)), 2 * ((s + drift) // (2 * drift)) + 1):
            bands.setdefault(band, []).append(s)
    for shifts in bands.values():
        n = len(set().union(*(diagonals[s] for s in shifts)))
        main = max(shifts, key=lambda s: (len(diagonals[s]), -s))
        if n < share * len(wanted):
            continue
        pairs = set()
        for at in {k for b in diagonals[main] for k in range(b, b + width)}:
            if at < len(theirs) and 0 <= at + main < len(ours):
                x, y = theirs[at], ours[at + main]
                if x[3] and (x[3] == y[3] or x[0].lower() == y[0].lower()):
                    pairs.add((x[3] + x[0].lower(), x[3] + y[0].lower()))
        if len(pairs) == len({p[0] for p in pairs}):
            same = sum(p[0] == p[1] for p in pairs)
            fine.append((n, len(wanted), same, len(pairs), same == len(pairs)))
    return max(fine, default=None)


def test_decontamination_equals_brute_force(spark):
    rng = random.Random(11)
    pool = "the a train boat Anna Berlin Omar Paris leaves from at noon with 3 4 12 seven apples kg miles hours. How many are left? It costs euros, and (every) day she walks to town".split()
    say = lambda n: " ".join(rng.choice(pool) for _ in range(n))
    items = [(k, say(rng.choice([2, 4, 5, 9, 14, 25]))) for k in range(24)] + [(0, say(9)), (30, ""), (31, None), (None, say(8))]
    swap = {"3": "5", "4": "5", "12": "40", "Anna": "Ruth", "Berlin": "Oslo", "Omar": "Ruth"}

    def copied(text):
        words = text.split()
        how = rng.randrange(7)
        if how == 1:
            words = [swap.get(w, w) for w in words]
        elif how == 2:
            words = [w.upper() for w in words]
        elif how == 3:
            words = [w.lower() for w in words]
        elif how == 4:
            words.insert(rng.randrange(len(words)), "really")
        elif how == 5:
            words = [rng.choice(pool) if rng.random() < 0.1 else w for w in words]
        elif how == 6:
            words = words[: max(1, 2 * len(words) // 3)]
        return "\n".join((say(rng.randrange(12)), " ".join(words), say(rng.randrange(12))))

    texts = [copied(rng.choice([t for _, t in items if t])) for _ in range(150)] + [say(200) for _ in range(10)] + ["", None]
    docs, bench = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string"), spark.createDataFrame(items, "item_id bigint, text string")
    got = {(r["id"], r["item"]): tuple(r)[2:] for r in decontaminate.matches(docs, bench).collect()}
    want = {}
    for d, text in enumerate(texts):
        for k, item in items:
            if text is not None and item and k is not None and (m := slow_match(text, item)):
                want[d, k] = max(m, want.get((d, k), m))
    assert len(want) > 60 and got == want


def test_rows_that_share_an_id_go_by_their_own_text(spark):
    rng = random.Random(8)
    words = lambda: " ".join(rng.choice("abcdefgh") + str(rng.randrange(999)) + "x" for _ in range(40))
    one, two, three, item = (words() for _ in range(4))
    rows = [(1, one), (None, one), (None, two), (5, three), (5, one), (None, item), (7, item), (7, two + " end")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    bench = spark.createDataFrame([(0, item)], "item_id bigint, text string")
    left = lambda kept: sorted((i or 0, t) for i, t in kept.collect())
    assert left(decontaminate.drop_contaminated(df, bench)) == sorted((i or 0, t) for i, t in rows if t != item)
    gone = {(None, one), (5, one), (None, item)}
    near = (simhash.fingerprint(two) ^ simhash.fingerprint(two + " end")).bit_count() <= 3
    assert left(simhash.deduplicate(df)) == sorted((i or 0, t) for i, t in rows if (i, t) not in gone and not (near and (i, t) == (None, two)))


def test_values_may_coincide(spark):
    question = "A basket holds 3 apples and 5 pears and costs 9 dollars, how many more pears than apples does the basket hold"
    rows = [(1, question.replace("3", "4").replace("5", "4")), (2, question)]
    got = decontaminate.matches(spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame([(0, question)], "item_id bigint, text string")).collect()
    assert {(r["id"], r["verbatim"]) for r in got} == {(1, False), (2, True)}


def test_copies_in_other_capitals(spark):
    question = "A farmer called Alice Brown sells 12 crates to Bob and then 12 crates to Carol Gray for 7 dollars each, how much does Alice earn"
    rows = [(1, f"INTRO. {question.upper()}. MORE"), (2, f"intro. {question.title()}. More"), (3, f"intro {question.lower()} more"), (4, question.upper().replace("12 CRATES TO BOB", "35 CRATES TO BOB"))]
    got = decontaminate.matches(spark.createDataFrame(rows, "doc_id bigint, text string"), spark.createDataFrame([(0, question)], "item_id bigint, text string")).collect()
    assert {(r["id"], r["verbatim"]) for r in got} == {(1, True), (2, True), (3, True)} and all(r["matched_windows"] == r["item_windows"] for r in got)


def test_decontamination_of_odd_rows(spark, clashing):
    bench = spark.createDataFrame([(1, "a b c d e"), (2, None), (3, "")], "item_id bigint, text string").withColumn("h", F.lit(1))
    kept = decontaminate.drop_contaminated(clashing, bench)
    assert kept.columns == clashing.columns and kept.filter("doc_id = 1 or doc_id is null").count() == 0
    assert kept.count() == len([1 for i, _ in ODD if i not in (1, None)])
    assert decontaminate.drop_contaminated(clashing, bench.limit(0)).count() == len(ODD)
    assert decontaminate.drop_contaminated(clashing.limit(0), bench).count() == 0


# pipeline


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = common.table(spark, SF, "documents")
    names = docs.columns
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "near_dedup", "decontamination", "packing"]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = common.checkpointed(stage(spark, docs, SF))
        assert out.columns == names and out.dtypes == docs.dtypes
        assert out.count() <= docs.count() and out.join(docs, "doc_id", "left_anti").count() == 0
        docs = out
    assert corpus_pipeline.run(spark, SF).select("doc_id").distinct().count() == docs.count()
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, common.table(spark, SF, "documents").limit(0), SF).count() == 0


# brute force, limits and odd rows


@pytest.mark.parametrize("name", ["op6_warc", "op7_embedding_dedup"])
def test_query_equals_sql(spark, duck, name):
    from util import rows, sql_rows

    assert rows(registry.QUERIES[name](spark, SF)) == sql_rows(duck, registry.ORACLES[name])


def test_votes_equal_naive_cosines(docs):
    texts = [*docs["text"].head(60), "", None]
    labels = [i % 3 == 0 for i in range(60)]
    voters = quality.fit(texts[:60], [float(x) for x in labels])
    got = voters.scores(texts)
    for text, score in zip(texts, got):
        z = (quality.terms([text])[0] * voters.weights) @ voters.axes
        cos = [float(np.dot(z, v) / max(np.linalg.norm(z), 1e-12)) for v in voters.vectors]
        best = sorted(range(60), key=lambda i: -cos[i])[: quality.NEIGHBOURS]
        votes = [max(cos[i], 1e-6) ** quality.SHARPNESS for i in best]
        assert score == pytest.approx(sum(v * labels[i] for v, i in zip(votes, best)) / sum(votes), abs=1e-6)


def test_a_voter_is_its_own_nearest_neighbour(docs):
    voters = quality.fit(list(docs["text"].head(50)), [0.0] * 50)
    near = voters.place(quality.terms(list(docs["text"].head(50)))) @ voters.vectors.T
    assert (near.max(1) <= near.diagonal() + 1e-9).all()


def test_toxic_documents_are_found_and_clean_ones_left_alone(spark):
    sf = "/root/testdata/sf0.1"
    both = registry.QUERIES["op5_toxicity"](spark, sf).join(common.table(spark, sf, "labels"), "doc_id").filter("held_out").toPandas()
    toxic = both["toxic"] == 1
    assert toxic.sum() > 50 and both["predicted"][toxic].mean() >= 0.85 and both["predicted"][~toxic].mean() <= 0.02


def test_regression_weights_are_at_a_maximum():
    """No small step of a threshold or of all weights makes the labels' grades likelier."""
    texts = ["calm words here"] * 60 + ["vile thing"] * 20 + ["vile nasty thing"] * 20 + ["vile nasty awful thing"] * 20
    model = toxicity.fit(texts, [False] * 60 + [True] * 60)
    levels = np.array([model.level(t) for t in texts])
    p = np.array([model.at_least(t) for t in texts])
    assert (np.diff(p, axis=1) <= 0).all()

    def toxic_likelihood(scale, shift):
        first = 1 / (1 + np.exp(-(levels * scale - (model.thresholds[0] + shift))))
        return np.log(np.where([False] * 60 + [True] * 60, first, 1 - first) + 1e-12).sum()

    assert toxic_likelihood(1, 0) > toxic_likelihood(0.5, 0) and toxic_likelihood(1, 0) > toxic_likelihood(1, 8) and toxic_likelihood(1, 0) > toxic_likelihood(1, -8)


def test_shards_equal_naive_boundaries(spark, docs):
    """Every shard's bytes, counted one by one, and every boundary against the bytes below it."""
    df = common.table(spark, SF, "documents")
    placed = sharding.histogram_shards(df, 8).withColumn("key", sharding.content_key(F.col("text"), F.col("doc_id"))).collect()
    total = sum(len((r["text"] or "").encode()) + 16 for r in placed)
    rows = sorted(placed, key=lambda r: (r["key"], r["doc_id"]))
    assert [r["shard"] for r in rows] == sorted(r["shard"] for r in rows)
    below, largest = 0, max(r["size"] for r in placed)
    for shard in range(8):
        assert abs(below - total * shard / 8) <= largest / 2 + 0.001 * total / 8 + 1
        own = [r for r in rows if r["shard"] == shard]
        assert [r["slot"] for r in own] == list(range(len(own)))
        below += sum(r["size"] for r in own)


def test_every_group_keeps_a_row(spark):
    rng = random.Random(11)
    words = lambda: " ".join(f"w{rng.randrange(10**6)}" for _ in range(30))
    a, b, c, d = words(), words(), words(), words()
    rows = [(0, b, 1), (1, a, 2), (1, b, 3), (5, a, 4), (None, b, 5), (None, c, 6), (None, c, 7), (None, d, 8), (None, None, 9), (None, "", 10), (9, None, 11)]
    kept = simhash.deduplicate(spark.createDataFrame(rows, "doc_id bigint, text string, n int")).collect()
    assert sorted((r["doc_id"], r["text"]) for r in kept if r["doc_id"] is not None) == [(0, b), (1, a), (9, None)]
    assert sorted(r["text"] for r in kept if r["doc_id"] is None) == sorted([c, d])
    bare = spark.createDataFrame([(None, c), (None, c), (None, None), (None, "")], "doc_id bigint, text string")
    assert simhash.deduplicate(bare).count() == 2


def test_texts_of_megabytes(spark):
    rng = random.Random(12)
    long = "\n".join(" ".join(f"w{rng.randrange(5000)}" for _ in range(12)) for _ in range(30_000))  # 2 MB
    rows = [(1, long), (2, long + " end"), (3, "y" * 3_000_000), (4, "short text"), (5, None)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = common.table(spark, SF, "labels")
    train = common.table(spark, SF, "documents")
    assert quality.vote(df, quality.train(train, labels), ["doc_id"]).count() == 5
    assert toxicity.grades(df, toxicity.train(train, labels)).count() == 5
    assert sharding.histogram_shards(df, 3).count() == 5
    cut = {r["doc_id"]: r["removed_lines"] for r in linechunks.drop_repeated_chunks(df).collect()}
    assert cut[1] < 3000 and cut[2] >= 29_000 and cut[4] == 0
    assert {r["doc_id"] for r in simhash.deduplicate(df.limit(5)).collect()} == {1, 3, 4, 5}
    item = " ".join(long.split()[1000:1060])
    assert {r["id"] for r in decontaminate.matches(df, spark.createDataFrame([(7, item)], "item_id bigint, text string")).collect()} == {1, 2}
    assert tokens.length_histogram(df).agg(F.sum("docs")).first()[0] == 5
    packed = packing.pack(packing.pieces(df, with_ids=False))
    assert packed.filter("doc_id = 5").first()["length"] == 1 and packed.groupBy("sequence_id").agg(F.sum("length").alias("n")).filter("n > 2048").count() == 0
