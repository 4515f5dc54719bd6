"""Sharding by histogram sort: exact byte counts below candidate boundaries, refined until the splitters are tight, then one exchange."""

from __future__ import annotations

import math
from bisect import bisect_left

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import checkpointed, quoted, table, with_unique_prefix, without

HALF = 31  #: bits of the key that come from the text, and as many from the id
FIRST_BITS, NEXT_BITS = 14, 10


def content_key(text: Column, tie: Column) -> Column:
    """A sort key of 62 bits: equal texts lie together, and the id spreads a group of equal texts over the rest."""
    low = (1 << HALF) - 1
    return F.shiftleft(F.xxhash64(text).bitwiseAND(low), HALF).bitwiseOR(F.xxhash64(tie).bitwiseAND(low))


def splitters(keys: DataFrame, parts: int, tolerance: float) -> list[int]:
    """parts-1 ascending boundaries over keys(key bigint of 62 bits, size bigint): part i holds boundary[i-1] <= key < boundary[i].

    Round by round, count the exact bytes below every candidate boundary. The first round's candidates cut the whole key
    space evenly; later ones cut only those cells that hold a target and are heavier than the tolerance (a share of the mean
    part) and not of a single key. The driver gets at most parts x 2**NEXT_BITS counts a round, whatever the data size.
    """
    total = keys.agg(F.sum("size")).first()[0] or 0
    if not total or parts < 2:
        return [1 << (2 * HALF)] * (parts - 1)
    targets = [total * j / parts for j in range(1, parts)]
    found: dict[int, int] = {}
    open_cells: dict[int, list[tuple[int, int]]] = {0: [(j, 0) for j in range(parts - 1)]}  # cell -> (target, bytes below the cell)
    bits = 0
    while open_cells:
        step = min(NEXT_BITS if bits else FIRST_BITS, 2 * HALF - bits)
        cell = F.shiftright(F.col("key"), 2 * HALF - bits)
        finer = F.shiftright(F.col("key"), 2 * HALF - bits - step)
        within = keys.filter(cell.isin(list(open_cells))) if bits else keys
        rows = within.groupBy(finer.alias("cell")).agg(F.sum("size").alias("size"), F.count("*").alias("n")).collect()
        by_cell: dict[int, list] = {}
        for r in sorted(rows, key=lambda r: r["cell"]):
            by_cell.setdefault(r["cell"] >> step, []).append(r)
        bits += step
        still: dict[int, list[tuple[int, int]]] = {}
        for old, wanted in open_cells.items():
            below = [0]
            for r in by_cell[old]:
                below.append(below[-1] + r["size"])
            for j, base in wanted:
                k = max(0, min(bisect_left(below, targets[j] - base) - 1, len(by_cell[old]) - 1))
                hit = by_cell[old][k]
                lower, upper = base + below[k], base + below[k + 1]
                if hit["n"] > 1 and upper - lower > tolerance * total / parts and bits < 2 * HALF:
                    still.setdefault(hit["cell"], []).append((j, lower))
                else:
                    nearer = hit["cell"] + (targets[j] - lower > upper - targets[j])
                    found[j] = nearer << (2 * HALF - bits)
        open_cells = still
    return [found[j] for j in range(parts - 1)]


def part_of(key: Column, bounds: list[int], base: int = 0) -> Column:
    """How many of the ascending bounds are <= key, as a balanced tree of comparisons."""
    if not bounds:
        return F.lit(base)
    mid = len(bounds) // 2
    return F.when(key < F.lit(bounds[mid]), part_of(key, bounds[:mid], base)).otherwise(part_of(key, bounds[mid + 1 :], base + mid + 1))


def histogram_shards(df: DataFrame, shards: int, id_col: str = "doc_id", text_col: str = "text", overhead: int = 16, tolerance: float = 0.001, piece_bytes: int = 1 << 28, most_pieces: int = 400) -> DataFrame:
    """All of df's columns and rows, plus shard int (0..shards-1), slot bigint (gapless from 0 in each shard) and size bigint.

    size is the UTF-8 length of the text plus overhead. Shards get nearly equal bytes: each boundary misses its target by the
    tolerance (a share of the mean shard) or by half of a row at most. Rows are in the order of content_key, then id, then
    text. A large group of equal texts is cut by id; rows that repeat id and text tie and stay in one shard. Null text: no
    bytes. Null ids: treated as one more id. Empty table: empty result. Columns of df named shard, slot or size are replaced.
    Slots come from windows over pieces of shards, not whole shards, and df crosses the network once. Pieces hold piece_bytes,
    but are most_pieces over all shards at most, as the driver holds counts for each: beyond 107 GB with the defaults pieces
    grow with the data (sorting spills to disk), so give more pieces there.
    """
    p = with_unique_prefix(df)
    size = (F.coalesce(F.octet_length(quoted(text_col)), F.lit(0)) + overhead).cast("long")
    key = content_key(quoted(text_col), quoted(id_col))
    keys = checkpointed(df.select(key.alias("key"), size.alias("size")))
    total = keys.agg(F.sum("size")).first()[0] or 0
    per_shard = max(1, min(most_pieces // shards, math.ceil(total / shards / piece_bytes)))
    bounds = splitters(keys, shards * per_shard, tolerance)
    counts = {r[0]: r[1] for r in keys.groupBy(part_of(F.col("key"), bounds).alias("piece")).count().collect()}
    starts = []
    for piece in range(shards * per_shard):
        starts.append(0 if piece % per_shard == 0 else starts[-1] + counts.get(piece - 1, 0))
    order = Window.partitionBy(f"{p}_piece").orderBy(F.col(f"{p}_key"), quoted(id_col), quoted(text_col))
    placed = without(df, *({"shard", "slot", "size"} - {id_col.lower(), text_col.lower()}))
    kept = [quoted(c) for c in placed.columns]
    placed = placed.withColumn(f"{p}_key", key).withColumn(f"{p}_piece", part_of(F.col(f"{p}_key"), bounds)).withColumn(f"{p}_rank", F.row_number().over(order))
    start = F.element_at(F.array(*[F.lit(int(s)).cast("long") for s in starts]), F.col(f"{p}_piece") + 1)
    return placed.select(*kept, F.expr(f"cast({p}_piece div {per_shard} as int)").alias("shard"), (start + F.col(f"{p}_rank") - 1).alias("slot"), size.alias("size"))


def op2_sharding(spark, sf_dir):
    placed = histogram_shards(table(spark, sf_dir, "documents"), 40)
    crc = F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    return placed.select("doc_id", "size", crc.alias("text_crc32"), F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
