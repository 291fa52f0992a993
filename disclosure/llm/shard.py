"""Sharding by histogram sort: exact byte counts below probe keys, refined, then one exchange."""

from __future__ import annotations

from bisect import bisect_right

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from disclosure.llm.common import materialise, picked, table

KEY_BITS = 62
#: Probes of the first round; later rounds split only the cells that hold a splitter.
FIRST_PROBES = 4096
FANOUT = 256
#: A first-round cell is kept below about this many rows, since slots are counted cell by cell.
ROWS_PER_CELL = 100_000
MOST_PROBES = 65_536
#: Rows of more than one part in so many of a shard are dealt before the others.
LARGE = 50


def histogram_shards(docs: DataFrame, n_shards: int = 16, id_col: str = "doc_id", text_col: str = "text", tolerance: float = 0.0) -> DataFrame:
    """Put every row into one of `n_shards` shards of nearly equal bytes.

    The order is that of a 62-bit hash of id and row, so copies of one text or id spread out and no
    key is heavy. Each round sums bytes and rows below candidate boundaries, in one aggregate over
    all partitions; only cells with a wanted splitter inside are probed more finely, until a boundary
    lies within `tolerance` (a share of a shard's bytes) of each, or the cell holds one row. Rows over LARGE of a shard are split first; the splitters of the others are
    then placed so as to even out what the large ones left, so a shard is off by a small row at
    most while the small rows suffice. Rows are exchanged once, by cell, and numbered in each cell;
    the counts below a cell give the shard-wide slot. What the driver sees is bounded by the number
    of probes. Null text counts no bytes (size 1, checksum of the empty text); null ids and
    repeated rows are ordinary rows; an empty table gives an empty result. Long texts count whole;
    columns other than the two are not read, whatever their names.
    """
    text = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    slim = picked(docs, id=id_col, text=text_col).select(
        F.col("id"),
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(text).alias("crc"),
    ).withColumn("key", F.shiftrightunsigned(F.xxhash64("id", F.monotonically_increasing_id()), 64 - KEY_BITS))
    slim = materialise(slim, "shard-keys")
    total = slim.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    slack = int(total / n_shards * tolerance)
    large = F.col("size") > max(1, total // (n_shards * LARGE))
    rows = {r["c"]: (r["b"], r["n"]) for r in slim.groupBy(large.alias("c")).agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect()}

    plan, base, bytes_ = [], [0] * n_shards, [0] * n_shards
    cell = F.lit(0).cast("long")
    for kind in (True, False):
        held, count = rows.get(kind, (0, 0))
        if kind:
            targets = [held * s // n_shards for s in range(1, n_shards)]
        else:
            targets = []
            for s in range(1, n_shards):
                want = total * s // n_shards - sum(bytes_[:s])
                targets.append(min(held, max(want, targets[-1] if targets else 0)))
        own, cells = _probe(slim.where(large == kind), count, targets, slack)
        cell = F.when(large == kind, own).otherwise(cell)
        starts, cuts = splitters(cells, targets)
        placed = list(base), list(bytes_)
        for i, s in enumerate(starts):
            shard = bisect_right(cuts, i)
            plan.append((kind, s, shard, placed[0][shard]))
            placed[0][shard] += cells[s][1]
            placed[1][shard] += cells[s][0]
        base, bytes_ = placed
    known = docs.sparkSession.createDataFrame(plan, "large boolean, cell long, shard int, before long")  # bounded by the probes
    joined = slim.withColumn("large", large).withColumn("cell", cell).join(F.broadcast(known), ["large", "cell"])
    order = Window.partitionBy("large", "cell").orderBy("key", "id", "crc", "size")
    return joined.select(
        F.col("id").alias(id_col), "size", F.col("crc").alias("text_crc32"), F.lit("bytes").alias("law"), "shard",
        (F.col("before") + F.row_number().over(order) - 1).alias("slot"), F.lit(None).cast("int").alias("grown_shard"),
    )


def splitters(cells: dict[int, tuple[int, int]], targets: list[int]) -> tuple[list[int], list[int]]:
    """Cells in order, and the number of the cell with which each further shard begins: the edge nearest to its target."""
    starts, edges = sorted(cells), [0]
    for s in starts:
        edges.append(edges[-1] + cells[s][0])
    return starts, [_nearest(edges, t) for t in targets]


def _probe(slim: DataFrame, rows: int, targets: list[int], slack: int = 0) -> tuple[Column, dict[int, tuple[int, int]]]:
    """The probe cell of each row, and bytes and rows of every cell, refined around the wanted positions."""
    first = FIRST_PROBES
    while first < min(MOST_PROBES, rows // ROWS_PER_CELL):
        first *= 2
    width = (1 << KEY_BITS) // first
    cell = _start(width)
    read = lambda df, c: {r["s"]: (r["b"], r["n"]) for r in df.groupBy(c.alias("s")).agg(F.sum("size").alias("b"), F.count("*").alias("n")).collect()}
    cells = read(slim, cell) if rows else {}
    while width > 1 and (wide := sorted(s for s in _holding(cells, targets, slack) if cells[s][1] > 1)):
        width = max(1, width // FANOUT)
        inside, finer = cell.isin(wide), _start(width)
        seen = read(slim.where(inside), finer)
        cell = F.when(inside, finer).otherwise(cell)
        for s in wide:
            del cells[s]
        cells.update(seen)
    return cell, cells


def _start(width: int):
    """Start of the probe cell of this width (a power of two) that holds the key."""
    return F.expr(f"key - pmod(key, {width}L)")


def _holding(cells: dict[int, tuple[int, int]], targets: list[int], slack: int = 0) -> set[int]:
    """Cells that have a wanted byte position inside, farther than `slack` from both ends."""
    out, at, below = set(), 0, 0
    for s in sorted(cells):
        end = below + cells[s][0]
        while at < len(targets) and targets[at] < end:
            if min(targets[at] - below, end - targets[at]) > slack:
                out.add(s)
            at += 1
        below = end
    return out


def _nearest(edges: list[int], target: int) -> int:
    """Index of the edge nearest to the wanted byte position."""
    i = bisect_right(edges, target)
    return i - 1 if i == len(edges) or target - edges[i - 1] <= edges[i] - target else i


def op3_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All `documents` in 16 shards of nearly equal bytes."""
    return histogram_shards(table(spark, sf_dir, "documents"), 16)


SQL: dict[str, str] = {}
