"""SimHash near-duplicates: deletion-variant signatures over two half fingerprints, joined on equality and verified."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import checkpointed, connected_components, quoted, table, with_unique_prefix

SEED = 42
BITS = 64
BROADCAST_GONE = 1_000_000  #: up to so many removed rows (16 bytes each) are broadcast; more are joined by shuffle
BUCKET = 4096  #: buckets of more distinct fingerprints are split by further bits
SMALL_RUN = 48  #: buckets up to this size are compared lag by lag, larger ones by search


def fingerprint(text: str | None, width: int = 3) -> int:
    """The 64-bit SimHash of word shingles: ASCII lower case, words between ASCII white space, repeats counted."""
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    line = b" ".join(words)
    size = np.fromiter(map(len, words), np.int64, len(words)) + 1
    ends = np.cumsum(size)
    starts = (ends - size).tolist()
    ends = (ends - 1).tolist()[min(width, len(words)) - 1 :]
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(line[a:b], SEED) for a, b in zip(starts, ends)], np.uint64)
    counts = np.zeros(BITS, np.int64)
    for at in range(0, len(hashes), 8192):
        counts += np.unpackbits(hashes[at : at + 8192].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    bits = np.packbits(2 * counts > len(hashes), bitorder="little")
    return int(bits.view(np.uint64)[0])


def _with_fingerprints(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        prints = np.array([fingerprint(t.as_py()) for t in batch.column(1)], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(prints, pa.int64())], ["id", "row", "print"])


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, row, print): one row per row of df; row is xxhash64 of the text, print the fingerprint as a signed bigint; whole
    texts; null and empty texts give 0."""
    given = df.select(quoted(id_col).cast("long").alias("id"), quoted(text_col).alias("text"), F.xxhash64(quoted(text_col)).alias("row"))
    return given.mapInArrow(_with_fingerprints, "id bigint, row bigint, print bigint")


def _search(prints: np.ndarray, reach: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges that join each fingerprint of one bucket to the first of its group."""
    left = np.ones(len(prints), bool)
    ends = ([], [])
    for first in range(len(prints)):
        if not left[first]:
            continue
        left[first] = False
        queue = deque([first])
        while queue:
            rest = np.flatnonzero(left)
            near = rest[np.bitwise_count(prints[rest] ^ prints[queue.popleft()]) <= reach]
            left[near] = False
            queue.extend(near.tolist())
            ends[0].extend(prints[near].tolist())
            ends[1].extend([prints[first]] * len(near))
    return np.array(ends[0], np.uint64), np.array(ends[1], np.uint64)


def _bucket_edges(keys: np.ndarray, prints: np.ndarray, reach: int, most: int | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Edges within runs of equal keys, and the keys of runs longer than most, which are not searched. With most, keys are
    signatures: of the variants that a pair shares, one answers for it: the wildcard at its differing bit, or at bit 0 when the
    segments are equal. Without, keys are of any kind and every pair is compared."""
    new = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    length = np.diff(np.r_[new, len(keys)])
    found = [(np.empty(0, np.uint64), np.empty(0, np.uint64))]
    crowded = np.zeros(len(new), bool) if most is None else length > most
    for at, n in zip(new[(length > SMALL_RUN) & ~crowded], length[(length > SMALL_RUN) & ~crowded]):
        run, variant = prints[at : at + n], int(keys[at]) >> 32
        if most is not None and variant % 32:
            bit = (run >> np.uint64(variant)) & np.uint64(1)
            if bit.min() == bit.max():
                continue
        found.append(_search(run, reach))
    hot = keys[new[crowded]]
    small = np.repeat(length <= SMALL_RUN, length) & np.repeat(length > 1, length)
    keys, prints = keys[small], prints[small]
    for lag in range(1, SMALL_RUN):
        same = np.flatnonzero(keys[lag:] == keys[:-lag]) if len(keys) > lag else []
        if not len(same):
            break
        a, b = prints[same], prints[same + lag]
        differ = a ^ b
        ok = np.bitwise_count(differ) <= reach
        if most is not None:
            variant = (keys[same] >> 32).astype(np.uint64)
            segment = (differ >> (variant & np.uint64(32))) & np.uint64(0xFFFFFFFF)
            ok &= (segment == np.uint64(1) << (variant & np.uint64(31))) | ((segment == 0) & (variant & np.uint64(31) == 0))
        found.append((a[ok], b[ok]))
    return np.concatenate([x for x, _ in found]), np.concatenate([y for _, y in found]), hot


def _edges_of(reach: int, most: int | None):
    """Rows (a, b, null) for edges and (null, null, key) for buckets of more than most, of which no more is held than tells so."""

    def edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def joined():
            return np.concatenate([k for k, _ in held]), np.concatenate([p for _, p in held])

        def out():
            a, b, hot = _bucket_edges(*joined(), reach, most)
            none = pa.nulls(len(hot), pa.int64())
            ends = [pa.concat_arrays([pa.array(x.view(np.int64)), none]) for x in (a, b)]
            return pa.RecordBatch.from_arrays([*ends, pa.concat_arrays([pa.nulls(len(a), pa.int64()), pa.array(hot, pa.int64())])], ["a", "b", "hot"])

        for batch in batches:
            if not batch.num_rows:
                continue
            keys, prints = batch.column(0).to_numpy(), batch.column(1).to_numpy().view(np.uint64)
            cut = int(np.searchsorted(keys, keys[-1]))
            if cut or (held and held[-1][0][-1] != keys[0]):
                held.append((keys[:cut], prints[:cut]))
                yield out()
                held = []
            held.append((keys[cut:], prints[cut:]))
            if most is not None and sum(len(k) for k, _ in held) > most:  # the run that is still open
                keys, prints = joined()
                held = [(keys[: most + 1], prints[: most + 1])]
        if held:
            yield out()

    return edges


def variants(prints: DataFrame) -> DataFrame:
    """(key, print): 64 signatures a fingerprint, each half with each of its 32 bits as a wildcard. At most three differing
    bits leave a half with one at most, so two fingerprints that link share a signature."""
    return (
        prints.select("print", F.explode(F.sequence(F.lit(0), F.lit(BITS - 1))).alias("v"))
        .withColumn("half", F.expr("shiftrightunsigned(print, v & 32) & 4294967295L"))
        .select(F.expr("shiftleft(cast(v as bigint), 32) | (half & ~shiftleft(1L, v & 31))").alias("key"), "print")
    )


def _searched(index: DataFrame, reach: int, most: int | None) -> DataFrame:
    """What _edges_of finds in the buckets of index(key, print), each of them whole in one task."""
    return index.repartition("key").sortWithinPartitions("key", "print").mapInArrow(_edges_of(reach, most), "a bigint, b bigint, hot bigint")


def links(prints: DataFrame, reach: int = 3, most: int = BUCKET) -> DataFrame:
    """Edges(a, b) between distinct fingerprints that span every group linked by reach or fewer differing bits.

    Each bucket of equal signatures is searched on its distinct fingerprints only, and gives as many edges as it has members
    (small ones: their verified pairs), never all pairs of a large group. Buckets of more than most are split over the cluster
    by the other half: its four bytes differ in three bits at most, so two fingerprints that link share one of them.
    """
    if not 0 <= reach <= 3:
        raise ValueError("two halves with one wildcard find up to three differing bits")
    index = variants(prints.select("print").distinct())
    found = checkpointed(_searched(index, reach, most))
    edges = found.filter("hot is null").select("a", "b")
    hot = found.filter("hot is not null").select(F.col("hot").alias("key")).distinct()
    if hot.isEmpty():
        return edges.distinct()
    crowd = checkpointed(index.join(hot, "key", "left_semi").withColumn("v", F.expr("cast(shiftright(key, 32) as int)")))
    # where the wildcard's bit is the same throughout, the bucket of the wildcard at bit 0 has all pairs too
    bit = F.expr("shiftrightunsigned(print, v) & 1")
    mixed = crowd.groupBy("key", "v").agg(F.min(bit).alias("least"), F.max(bit).alias("most")).filter("v % 32 = 0 or least < most").select("key")
    other = crowd.join(mixed, "key", "left_semi").select("key", "print", F.expr("shiftrightunsigned(print, 32 - (v & 32))").alias("other"), F.explode(F.sequence(F.lit(0), F.lit(3))).alias("s"))
    # a collision of hashes only adds comparisons
    finer = other.select(F.xxhash64("key", "s", F.expr("shiftrightunsigned(other, 8 * s) & 255")).alias("key"), "print")
    return edges.unionByName(_searched(finer, reach, None).select("a", "b")).distinct()


def _groups(df: DataFrame, reach: int, id_col: str, text_col: str) -> DataFrame:
    """(id, row, print, component, group): near_groups and a name for each group, which groups without an id have too."""
    marked = checkpointed(fingerprints(df, id_col, text_col))
    classes = checkpointed(marked.groupBy("print").agg(F.min("id").alias("least_id")))
    groups = connected_components(links(classes, reach)).select(F.col("id").alias("print"), F.col("component").alias("group"))
    classes = checkpointed(classes.join(groups, "print", "left").select("print", "least_id", F.coalesce("group", "print").alias("group")))
    least = classes.groupBy("group").agg(F.min("least_id").alias("component"))
    classes = checkpointed(classes.join(least, "group").select("print", "component", "group"))
    return marked.join(classes, "print").select("id", "row", "print", "component", "group")


def near_groups(df: DataFrame, reach: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, row, print, component): for each row of df the hash of its text, its fingerprint and the smallest id that links lead to, itself included.

    Null ids: such a row's component is the smallest id of its group, null if the group has no id. Repeated rows share a
    fingerprint and so a group. Empty and null texts have fingerprint 0 and link like any other. Empty table: empty result.
    """
    return _groups(df, reach, id_col, text_col).drop("group")


def deduplicate(df: DataFrame, reach: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """df with one document of each near-duplicate group: that of the smallest id (rows of the group that repeat this id stay
    together). Of a group without any id one row stays, of the text with the least hash. Rows that share an id, null or not, go
    each by its own text, so every group keeps a row."""
    mark = with_unique_prefix(df)
    groups = _groups(df.select(quoted(id_col), quoted(text_col)), reach, id_col, text_col)
    gone = groups.filter("id <> component or (id is null and component is not null)").select("id", "row").distinct()
    nameless = checkpointed(groups.filter("component is null").groupBy("group", "row").agg(F.count("*").alias("n")))
    some = not nameless.isEmpty()
    if some:
        first = nameless.groupBy("group").agg(F.min("row").alias("least"))
        gone = gone.unionByName(nameless.join(first, "group").filter("row <> least").select(F.lit(None).cast("long").alias("id"), "row"))
    gone = checkpointed(gone.select(F.col("id").alias(f"{mark}_id"), F.col("row").alias(f"{mark}_row")))
    side = F.broadcast(gone) if gone.count() <= BROADCAST_GONE else gone
    row = F.xxhash64(quoted(text_col))
    kept = df.join(side, quoted(id_col).eqNullSafe(F.col(f"{mark}_id")) & (row == F.col(f"{mark}_row")), "left_anti")
    if not some:
        return kept
    whole = F.any_value(F.struct(*[quoted(c) for c in df.columns])).alias(f"{mark}_one")  # equal texts without an id are copies
    copies = kept.filter(quoted(id_col).isNull()).groupBy(row.alias(f"{mark}_row")).agg(whole)
    return kept.filter(quoted(id_col).isNotNull()).unionAll(copies.select(*[F.col(f"{mark}_one")[c].alias(c) for c in df.columns]))


def op8_simhash(spark, sf_dir):
    groups = near_groups(table(spark, sf_dir, "documents"))
    return groups.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("print"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))
