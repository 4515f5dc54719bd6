"""Embedding near-duplicates: a forest of random-projection trees with spill, exact comparison within leaves, union."""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpointed, connected_components, quoted, table, with_unique_prefix, without

SAMPLE = 1024  #: vectors of a large leaf that its splits are fitted on, at most; every vector is indexed
LIMIT = 8192  #: vectors that one task holds; larger leaves are split in rounds over the cluster
LEAF = 256  #: vectors that are compared all with all
TREES = 4
LEVELS = 3  #: splits of a large leaf in one round
MOST_COPIES = 1.5  #: a split that would send more than half of its vectors to both sides is not made
SPILL = 0.75  #: half the overlap of a split, in standard deviations of the gap between a pair's projections at the threshold


def overlap(threshold: float, dim: int) -> float:
    """Half the width of the overlap. A pair at the threshold is sqrt(2 - 2 threshold) apart, and the gap between its
    projections on a random direction has that over sqrt(dim) as standard deviation. With 0.75 of it on either side of the cut a
    split parts about 1 pair in 200 at the threshold and fewer above it, so four trees of ten splits lose about 1 in 100,000."""
    return SPILL * math.sqrt(2 - 2 * threshold) / math.sqrt(dim)


def normal(dim: int, name: str) -> np.ndarray:
    """The random unit vector of a tree's node, the same in every task."""
    n = np.random.default_rng(zlib.crc32(name.encode())).standard_normal(dim)
    return n / np.linalg.norm(n)


def leaves(x: np.ndarray, tree: str, spill: float, leaf: int) -> list[np.ndarray]:
    """Rows of the unit vectors x in each leaf of a tree: nodes are cut at the median of a random projection, rows near the cut
    go to both sides, until a node has `leaf` rows or is a crowd that no cut parts."""
    made, todo = [], [(np.arange(len(x)), tree)]
    while todo:
        rows, name = todo.pop()
        if len(rows) > leaf:
            off = x[rows] @ normal(x.shape[1], name)
            off -= np.median(off)
            low, high = rows[off <= spill], rows[off >= -spill]
            if len(low) + len(high) <= MOST_COPIES * len(rows):
                todo += [(low, name + "0"), (high, name + "1")]
                continue
        made.append(rows)
    return made


def _unit(column: pa.Array) -> list[bytes]:
    """Each vector over its length, as bytes of doubles."""
    offsets, values = column.offsets.to_numpy(), column.values.to_numpy()
    out = []
    for a, b in zip(offsets, offsets[1:]):
        x = values[a:b] / np.abs(values[a:b]).max()  # squares neither overflow nor vanish
        out.append((x / np.linalg.norm(x)).tobytes())
    return out


def _units(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        yield pa.RecordBatch.from_arrays([b.column("grp"), b.column("rid"), b.column("times"), pa.array(_unit(b.column("vector")), pa.binary())], ["grp", "rid", "times", "unit"])


def _vectors(column) -> np.ndarray:
    raw = column.to_pylist()
    return np.frombuffer(b"".join(raw), np.float64).reshape(len(raw), -1)


def _fitter(threshold: float):
    def fit(part: pa.Table) -> pa.Table:
        """The cuts of the first LEVELS splits of a leaf, in heap order, at the medians of its sample; NaN: not split, all go low."""
        x, code = _vectors(part["unit"]), part["code"][0].as_py()
        spill, cuts, here = overlap(threshold, x.shape[1]), [], {"": np.arange(len(x))}
        for level in range(LEVELS):
            for k in range(1 << level):
                path = f"{k:b}".zfill(level) if level else ""
                rows = here[path]
                off = x[rows] @ normal(x.shape[1], code + path)
                off -= (cut := float(np.median(off)) if len(rows) else 0.0)
                low, high = rows[off <= spill], rows[off >= -spill]
                if len(low) + len(high) > MOST_COPIES * len(rows):
                    low, high, cut = rows, rows[:0], math.nan
                cuts.append(cut)
                here[path + "0"], here[path + "1"] = low, high
        return pa.table({"grp": part["grp"].slice(0, 1), "code": [code], "cuts": pa.array([cuts], pa.list_(pa.float64()))})

    return fit


PLACED = "grp long, rid long, times long, unit binary, code string"


def _descender(threshold: float):
    def descend(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of a leaf with cuts go to the leaves below it, on both sides where they are near a cut; others stay."""
        made: dict[str, np.ndarray] = {}
        for b in batches:
            take, codes = [], []
            for i, (code, unit, cuts) in enumerate(zip(b.column("code").to_pylist(), b.column("unit").to_pylist(), b.column("cuts").to_pylist())):
                paths = [""]
                if cuts is not None:
                    x = np.frombuffer(unit, np.float64)
                    spill = overlap(threshold, len(x))
                    for level in range(LEVELS):
                        below = []
                        for path in paths:
                            name = f"{len(x)} {code}{path}"
                            if name not in made:
                                if len(made) > 4096:
                                    made.clear()
                                made[name] = normal(len(x), code + path)
                            off = float(x @ made[name]) - cuts[(1 << level) - 1 + (int(path, 2) if path else 0)]
                            below += [path + "0"] * (not off > spill) + [path + "1"] * (off >= -spill)
                        paths = below
                take += [i] * len(paths)
                codes += [code + p for p in paths]
            rows = b.select(["grp", "rid", "times", "unit"]).take(pa.array(take, pa.int64()))
            yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(codes, pa.string())], ["grp", "rid", "times", "unit", "code"])

    return descend


def place(units: DataFrame, threshold: float, limit: int, trees: int) -> DataFrame:
    """units(grp, rid, times, unit) with code, the leaf, and solid: whether the leaf cannot be split. Groups of no more than
    `limit` vectors are one leaf. Larger ones are put under `trees` trees, whose leaves are split round by round, LEVELS at a
    time, until they hold no more than that: each round fits the cuts of all large leaves side by side, on SAMPLE vectors of
    each, and sends every vector down. Neither cuts nor vectors reach the driver. A leaf whose largest part stays above three
    quarters of it, a crowd of vectors nearer to each other than the overlap, is solid."""
    sizes = checkpointed(units.groupBy("grp").agg(F.count("*").alias("n")))
    if not sizes.filter(F.col("n") > limit).count():
        return units.select("*", F.lit("").alias("code"), F.lit(False).alias("solid"))
    roots = F.when(F.col("n") > limit, F.array(*[F.lit(f"t{t}:") for t in range(trees)])).otherwise(F.array(F.lit("")))
    placed = checkpointed(units.join(sizes, "grp").select("grp", "rid", "times", "unit", F.explode(roots).alias("code")))
    solid = None
    while True:
        sizes = placed.groupBy("grp", "code").agg(F.count("*").alias("n")).filter(F.col("n") > limit)
        if solid is not None:
            sizes = sizes.join(solid, ["grp", "code"], "left_anti")
        large = checkpointed(sizes)
        if large.isEmpty():
            break
        inside = placed.join(large.select("grp", "code"), ["grp", "code"], "left_semi")
        order = Window.partitionBy("grp", "code").orderBy(F.xxhash64("rid"), "rid")
        sample = inside.withColumn("k", F.row_number().over(order)).filter(F.col("k") <= SAMPLE).select("grp", "code", "unit")
        cuts = checkpointed(sample.groupBy("grp", "code").applyInArrow(_fitter(threshold), "grp long, code string, cuts array<double>"))
        below = checkpointed(placed.join(cuts, ["grp", "code"], "left").select("grp", "rid", "times", "unit", "code", "cuts").mapInArrow(_descender(threshold), PLACED))
        counts = below.groupBy("grp", "code").agg(F.count("*").alias("m")).withColumn("up", F.expr(f"substring(code, 1, length(code) - {LEVELS})"))
        stuck = large.join(counts.withColumnRenamed("code", "down").withColumnRenamed("up", "code"), ["grp", "code"]).filter(F.col("m") > 0.75 * F.col("n")).select("grp", F.col("down").alias("code"))
        solid = checkpointed(stuck if solid is None else stuck.unionByName(solid).distinct())
        placed = below
    flag = solid.withColumn("solid", F.lit(True)) if solid is not None else None
    return placed.join(flag, ["grp", "code"], "left").withColumn("solid", F.coalesce("solid", F.lit(False))) if flag is not None else placed.withColumn("solid", F.lit(False))


def _comparer(threshold: float, trees: int, leaf: int):
    def first_shared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The least code that the rows of a and b share; -1 and -2 fill up the rows."""
        best = np.full(len(a), np.iinfo(np.int64).max)
        for i in range(a.shape[1]):
            for j in range(b.shape[1]):
                best = np.where((a[:, i] == b[:, j]) & (a[:, i] != -1), np.minimum(best, a[:, i]), best)
        return best

    def compare(part: pa.Table) -> pa.Table:
        """Links within a leaf, or between two blocks of a solid one. A bit for each pair of rows says whether they link, so
        memory is bounded whatever the leaf holds."""
        rid, times, x = part["rid"].to_numpy(), part["times"].to_numpy(), _vectors(part["unit"])
        block, low, high = part["block"].to_numpy(), part["low"][0].as_py(), part["high"][0].as_py()
        near = np.zeros((len(x), len(x)), bool)
        if part["solid"][0].as_py():
            one, two = np.flatnonzero(block == low), np.flatnonzero(block == high)
            for at in range(0, len(one), 512):
                own = one[at : at + 512]
                near[np.ix_(own, two)] = x[own] @ x[two].T >= threshold
            near |= near.T
        else:
            spill = overlap(threshold, x.shape[1])
            for t in range(trees if len(x) > leaf else 1):
                for own in leaves(x, f"l{t}:", spill, leaf):
                    for at in range(0, len(own), 512):
                        near[np.ix_(own[at : at + 512], own)] |= x[own[at : at + 512]] @ x[own].T >= threshold
        np.fill_diagonal(near, False)
        root, seen = np.arange(len(x)), ~near.any(1)
        for first in range(len(x)):
            if not seen[first]:
                front = np.array([first])
                seen[first] = True
                while len(front):
                    root[front] = first
                    front = np.flatnonzero(near[front].any(0) & ~seen)
                    seen[front] = True
        lists = part["codes"].to_pylist()
        most = max(map(len, lists))
        if most > 1:  # of the leaves that a pair shares, the first counts it
            code = part["number"][0].as_py()
            left = np.array([c + [-1] * (most - len(c)) for c in lists])
            for at in range(0, len(x), 64):
                i, j = np.nonzero(near[at : at + 64])
                for k in range(0, len(i), 1 << 18):
                    a, b = i[k : k + (1 << 18)] + at, j[k : k + (1 << 18)]
                    theirs = first_shared(left[a], left[b]) != code
                    near[a[theirs], b[theirs]] = False
        has = np.flatnonzero(near.any(1) | (root != np.arange(len(x))))
        links = np.array([times[near[i]].sum() for i in has], np.int64)
        return pa.table({"rid": rid[has], "links": links, "root": rid[root[has]]})

    return compare


def near_vectors(df: DataFrame, threshold: float = 0.98, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", trees: int = TREES, leaf: int = LEAF, limit: int = LIMIT) -> DataFrame:
    """All of df's rows and columns, plus n_links bigint, component_id bigint and kept boolean.

    Vectors of one label and length link when their cosine in double precision is at least the threshold. Equal vectors of a
    label are taken as one class with a count first, so copies are never paired; the classes of each label and length go down
    trees of random splits, to both sides of a split within its overlap, and all pairs within a leaf are compared. A pair in
    several leaves counts once. Null label or vector, null or non-finite components, zero vectors: no links. Rows that repeat
    an id are vectors of their own. Null ids: never the smallest; component_id null if the group has none, kept false then.
    Empty table: empty result. Columns of df with the new names are replaced.
    """
    p = with_unique_prefix(df)
    v = quoted(vector_col)
    fine = quoted(label_col).isNotNull() & v.isNotNull() & ~F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists(v, lambda x: x != 0)
    base = without(df, *({"n_links", "component_id", "kept"} - {id_col.lower(), vector_col.lower(), label_col.lower()}))
    named = base.select(quoted(id_col).cast("long").alias("id"), F.when(fine, quoted(label_col).cast("string")).alias("label"), F.when(fine, v.cast("array<double>")).alias("vector")).filter("vector is not null")
    classes = named.groupBy("label", "vector").agg(F.min("id").alias("least_id"), F.count("*").alias("times"))
    classes = checkpointed(classes.withColumn("rid", F.monotonically_increasing_id()))
    kinds = classes.groupBy("label", F.size("vector").alias("dim")).agg(F.min("rid").alias("grp"))
    units = classes.join(kinds.withColumnRenamed("label", "l"), (F.col("label") == F.col("l")) & (F.size("vector") == F.col("dim"))).select("grp", "rid", "times", "vector")
    units = checkpointed(units.mapInArrow(_units, "grp long, rid long, times long, unit binary"))
    placed = place(units, threshold, limit, trees).withColumn("number", F.xxhash64("code"))
    if not placed.filter("code <> ''").isEmpty():
        placed = placed.join(placed.groupBy("rid").agg(F.collect_set("number").alias("codes")), "rid")
        blocks = placed.filter("solid").groupBy("grp", "code").agg(F.ceil(F.count("*") / (limit // 2)).cast("int").alias("blocks"))
        placed = placed.join(blocks, ["grp", "code"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1)))
    else:
        placed = placed.withColumns({"codes": F.array("number"), "blocks": F.lit(1)})
    placed = placed.withColumn("block", F.pmod(F.xxhash64("rid"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    placed = placed.withColumn("low", F.least("block", "other")).withColumn("high", F.greatest("block", "other"))
    found = checkpointed(placed.groupBy("grp", "code", "low", "high").applyInArrow(_comparer(threshold, trees, leaf), "rid long, links long, root long"))
    groups = connected_components(found.select(F.col("rid").alias("a"), F.col("root").alias("b")))
    links = found.groupBy("rid").agg(F.sum("links").alias("links"))
    known = checkpointed(classes.select("rid", "least_id").join(groups.withColumnRenamed("id", "rid"), "rid").select("rid", "least_id", "component"))
    least = known.groupBy("component").agg(F.min("least_id").alias("component_id"))
    result = known.join(least, "component").join(links, "rid").select("rid", "links", "component_id")
    mates = classes.join(result, "rid", "left").select(F.col("label").alias(f"{p}_l"), F.col("vector").alias(f"{p}_v"), (F.coalesce("links", F.lit(0)) + F.col("times") - 1).alias(f"{p}_n"), F.coalesce("component_id", "least_id").alias(f"{p}_c"))
    mates = checkpointed(mates.filter(f"{p}_n > 0"))
    joined = base.join(mates, (quoted(label_col).cast("string") == F.col(f"{p}_l")) & (v.cast("array<double>") == F.col(f"{p}_v")), "left")
    component = F.when(F.col(f"{p}_n").isNull(), quoted(id_col).cast("long")).otherwise(F.col(f"{p}_c"))
    kept = F.coalesce(quoted(id_col).cast("long") == component, F.lit(False))
    return joined.select(*[quoted(c) for c in base.columns], F.coalesce(F.col(f"{p}_n"), F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), kept.alias("kept"))


def op7_embedding_dedup(spark, sf_dir):
    return near_vectors(table(spark, sf_dir, "embeddings")).select("vec_id", "n_links", "component_id", "kept")


#: The same by brute force over all pairs of a label.
ORACLE = """
WITH RECURSIVE
fine AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL
  AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM fine a JOIN fine b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_cosine_similarity(a.v, b.v) >= 0.98),
reached(vec_id, least) USING KEY (vec_id) AS (
  SELECT DISTINCT a, a FROM links
  UNION
  SELECT l.b, min(r.least) FROM reached r JOIN links l ON l.a = r.vec_id JOIN recurring.reached o ON o.vec_id = l.b WHERE r.least < o.least GROUP BY 1)
SELECT vec_id, coalesce(n, 0) AS n_links, coalesce(least, vec_id) AS component_id, vec_id = coalesce(least, vec_id) AS kept
FROM embeddings LEFT JOIN (SELECT a AS vec_id, count(*) AS n FROM links GROUP BY 1) USING (vec_id) LEFT JOIN reached USING (vec_id)"""
