"""Sharding by histogram sort, with DataFrame functions only.

The rows are ordered by (hash of the text, hash of the id, id). Exact byte counts below candidate boundaries of
that order come from one aggregate over all partitions; cells that hold too many bytes get finer boundaries in the
next round, until every cell fits the tolerance or cannot be divided. The shard splitters are cell boundaries, and
one exchange by cell gives each row its slot. Equal texts are neighbours in the order, so a splitter passes through
a group of copies only where no boundary beside the group is within the tolerance.

Nulls: a null text counts as empty (0 bytes), a null id is a value of its own. Rows that are equal in text and id
stay in one cell and get different slots. An empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise

#: Bits of the first round and of each later one; usable bits of a hash.
FIRST_BITS, MORE_BITS, HASH_BITS = 12, 6, 60


@dataclass(frozen=True)
class Cell:
    """Rows whose text hash starts with ``v1`` (``d1`` bits) and whose id hash starts with ``v2`` (``d2`` bits)."""

    d1: int
    v1: int
    d2: int
    v2: int
    n_bytes: int = field(compare=False)
    n_rows: int = field(compare=False)
    same_text: bool = field(compare=False)
    single: bool = field(compare=False)

    def order(self) -> tuple[int, int]:
        return self.v1 << (64 - self.d1), (self.v2 << (64 - self.d2)) if self.d2 else 0

    def finer(self) -> tuple[int, int] | None:
        """The bits of the next round's cells, or None if nothing is left to divide."""
        if self.single or self.n_rows <= 1:
            return None
        if self.d2 == 0 and not self.same_text and self.d1 + MORE_BITS <= HASH_BITS:
            return self.d1 + MORE_BITS, 0
        return (self.d1, self.d2 + MORE_BITS) if self.d2 + MORE_BITS <= HASH_BITS else None


def _prefix(key: str, bits: int) -> Column:
    return F.shiftrightunsigned(F.col(key), 64 - bits) if bits else F.lit(0).cast("long")


def _counted(keyed: DataFrame, d1: int, d2: int) -> list[Cell]:
    rows = (
        keyed.groupBy(_prefix("_k1", d1).alias("v1"), _prefix("_k2", d2).alias("v2"))
        .agg(
            F.sum("size").alias("b"), F.count(F.lit(1)).alias("n"),
            F.min("_k1").alias("lo1"), F.max("_k1").alias("hi1"), F.min("_k2").alias("lo2"), F.max("_k2").alias("hi2"),
        )
        .collect()
    )  # at most 2**FIRST_BITS rows, later 2**MORE_BITS for each cell over the tolerance
    return [Cell(d1, r.v1, d2, r.v2, r.b, r.n, r.lo1 == r.hi1, r.lo1 == r.hi1 and r.lo2 == r.hi2) for r in rows]


def _cell_table(spark, cells: list[tuple]) -> DataFrame:
    return spark.createDataFrame(cells, "_c1 long, _c2 long, _cell int, _first long, shard int")


def cells_of(keyed: DataFrame, n_shards: int, parts: int, max_cell_bytes: int) -> list[Cell]:
    """Leaf cells in order. A leaf holds at most 1/(n_shards*parts) of all bytes and ``max_cell_bytes``, or one key."""
    spark = keyed.sparkSession
    done: list[Cell] = []
    open_cells = _counted(keyed, FIRST_BITS, 0)
    most = min(max_cell_bytes, max(1, sum(c.n_bytes for c in open_cells) // (n_shards * parts)))
    while open_cells:
        wide: dict[tuple[int, int], list[Cell]] = {}
        for c in open_cells:
            step = c.finer() if c.n_bytes > most else None
            if step is None:
                done.append(c)
            else:
                wide.setdefault((c.d1, c.d2, *step), []).append(c)
        open_cells = []
        for (d1, d2, f1, f2), group in sorted(wide.items()):
            chosen = F.broadcast(spark.createDataFrame([(c.v1, c.v2) for c in group], "_c1 long, _c2 long"))
            inside = keyed.join(chosen, (_prefix("_k1", d1) == F.col("_c1")) & (_prefix("_k2", d2) == F.col("_c2")), "left_semi")
            open_cells += _counted(inside, f1, f2)
    return sorted(done, key=Cell.order)


def splitters(cells: list[Cell], n_shards: int, slack: float) -> list[int]:
    """For each shard but the last, the number of cells before its end.

    The boundary nearest to the ideal one wins; one that keeps a group of equal texts whole is preferred if it is
    within ``slack`` of a shard's bytes.
    """
    total = sum(c.n_bytes for c in cells)
    below, run = [0], 0
    for c in cells:
        run += c.n_bytes
        below.append(run)
    whole = [True, *((a.d1, a.v1) != (b.d1, b.v1) for a, b in zip(cells, cells[1:])), True][: len(cells) + 1]
    ends, at = [], 0
    for j in range(1, n_shards):
        ideal = total * j / n_shards
        while at < len(cells) and below[at + 1] <= ideal:
            at += 1
        best = min((i for i in (at, at + 1) if i <= len(cells)), key=lambda i: abs(below[i] - ideal))
        near, i = [], at
        while i >= 0 and ideal - below[i] <= slack * total / n_shards:
            near, i = [*near, i], i - 1
        i = at + 1
        while i <= len(cells) and below[i] - ideal <= slack * total / n_shards:
            near, i = [*near, i], i + 1
        near = [i for i in near if whole[i]]
        ends.append(max(min(near, key=lambda i: abs(below[i] - ideal)) if near else best, ends[-1] if ends else 0))
    return ends


def histogram_shards(
    docs: DataFrame, n_shards: int = 16, *, text: str = "text", doc_id: str = "doc_id", parts: int = 128,
    slack: float = 0.01, max_cell_bytes: int = 256 << 20, hot_rows: int = 4_000_000,
) -> DataFrame:
    """All columns of ``docs`` with size, text_crc32, shard and slot; shards hold nearly equal bytes.

    The driver holds one count for each cell: about ``n_shards * parts`` of them, or one for each ``max_cell_bytes``
    of text if these are more. A cell of more than ``hot_rows`` rows, which can only be divided if its rows differ in
    text or id, gets its slots in two steps, by many tasks. Columns of ``docs`` with one of the new names are replaced.
    """
    spark = docs.sparkSession
    docs = docs.drop(*(c for c in ("size", "text_crc32", "shard", "slot", "_k1", "_k2", "_c1", "_c2", "_cell", "_first", "_at", "_part", "_rank", "_before") if c in docs.columns))
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    keyed = (
        docs.withColumn("size", F.octet_length(body).cast("long") + 1)
        .withColumn("text_crc32", F.crc32(body.cast("binary")))
        .withColumn("_k1", F.xxhash64(body))
        .withColumn("_k2", F.xxhash64(F.col(doc_id), F.lit("id")))
    )
    cells = cells_of(keyed.select("size", "_k1", "_k2"), n_shards, parts, max_cell_bytes)
    ends = splitters(cells, n_shards, slack)
    tables: dict[tuple[int, int], list[tuple]] = {}
    shard, before = 0, 0
    for i, c in enumerate(cells):
        while shard < len(ends) and i >= ends[shard]:
            shard, before = shard + 1, 0
        tables.setdefault((c.d1, c.d2), []).append((c.v1, c.v2, i, before, shard))
        before += c.n_rows
    tables.setdefault((FIRST_BITS, 0), [])
    placed, found = keyed, ("_cell", "_first", "shard")
    for k, ((d1, d2), rows) in enumerate(sorted(tables.items())):
        side = _cell_table(spark, rows).select(F.col("_c1").alias(f"_a{k}"), F.col("_c2").alias(f"_b{k}"), F.struct(*found).alias(f"_at{k}"))
        placed = placed.join(F.broadcast(side), (_prefix("_k1", d1) == F.col(f"_a{k}")) & (_prefix("_k2", d2) == F.col(f"_b{k}")), "left")
    placed = placed.withColumn("_at", F.coalesce(*(F.col(f"_at{k}") for k in range(len(tables)))))
    placed = placed.select(*docs.columns, "size", "text_crc32", "_k1", "_k2", *(F.col(f"_at.{c}").alias(c) for c in found))
    inside = Window.partitionBy("_cell").orderBy("_k1", "_k2", doc_id)
    hot = [i for i, c in enumerate(cells) if c.n_rows > hot_rows]
    if not hot:
        slotted = placed.withColumn("slot", F.col("_first") + F.row_number().over(inside) - 1)
        return slotted.select(*docs.columns, "size", "text_crc32", "shard", "slot")
    # the rows of a hot cell share text and id: any order will do, so each written part of them is numbered by itself
    rest = placed.where(~F.col("_cell").isin(hot)).withColumn("slot", F.col("_first") + F.row_number().over(inside) - 1)
    many = materialise(placed.where(F.col("_cell").isin(hot)).withColumn("_part", F.spark_partition_id()), "hot")
    sizes = many.groupBy("_cell", "_part").agg(F.count(F.lit(1)).alias("_n"))
    before = F.sum("_n").over(Window.partitionBy("_cell").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    starts = sizes.withColumn("_before", F.coalesce(before, F.lit(0))).drop("_n")
    of_part = F.row_number().over(Window.partitionBy("_cell", "_part").orderBy("_k1", "_k2", doc_id))
    many = many.withColumn("_rank", of_part).join(starts, ["_cell", "_part"]).withColumn("slot", F.col("_first") + F.col("_before") + F.col("_rank") - 1)
    out = [*docs.columns, "size", "text_crc32", "shard", "slot"]
    return rest.select(*out).unionByName(many.select(*out))
