"""Hierarchical weighted hash tree (operator 10), with DataFrame functions only.

A row descends region, rack and shard: at each level every child draws ``-ln(u) / weight`` from a hash of the row's key
and the child's name, and the smallest draw wins, so a child gets rows in proportion to its weight. A change of weights
moves rows only into (or out of) the subtree where it happens. Growth adds a shard as a region of its own, whose draw is
new while all others stay: rows move only into the added shard.

The law that holds is ``key``: doc_id and the shard count decide. Null keys hash as one key; repeated keys and equal rows
share a shard and get different slots. Slots are gapless ranks, from counts of (shard, cell) pairs and a rank inside each cell;
a cell is a hash of the whole row. Ties of two draws go to the earlier child. Texts aren't read here but for the size and
checksum that the query adds, over whole texts (null: none). An empty table gives no rows. Columns named shard, slot or
grown_shard are replaced, all others kept whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.llm.common import table

SHARDS, CELLS_PER_PARTITION = 8, 4


@dataclass(frozen=True)
class Node:
    """A region, rack (with children) or shard (with its number)."""

    name: str
    weight: float
    children: tuple["Node", ...] = ()
    shard: int | None = None


def tree(shards: int, base: int = SHARDS) -> Node:
    """``base`` shards in regions of two racks of two; each shard beyond them is a region of its own."""

    def leaf(i: int) -> Node:
        return Node(f"shard-{i}", 1.0, (), i)

    def group(name: str, kids: list[Node]) -> Node:
        return Node(name, sum(k.weight for k in kids), tuple(kids))

    first = min(shards, base)
    racks = [group(f"rack-{a}", [leaf(i) for i in range(a, min(a + 2, first))]) for a in range(0, first, 2)]
    regions = [group(f"region-{k}", racks[k : k + 2]) for k in range(0, len(racks), 2)]
    grown = [group(f"region-of-{i}", [group(f"rack-of-{i}", [leaf(i)])]) for i in range(base, shards)]
    return group("root", regions + grown)


def descend(node: Node, key: Column) -> Column:
    """The shard that ``key`` reaches below ``node``."""
    if node.shard is not None:
        return F.lit(node.shard)
    if len(node.children) == 1:
        return descend(node.children[0], key)
    draws = []
    for child in node.children:
        u = (F.shiftrightunsigned(F.xxhash64(F.lit(child.name), key), 11) + F.lit(1)) / F.lit(float(1 << 53))
        draws.append(-F.log(u) / F.lit(child.weight))
    least = reduce(F.least, draws)
    choice = None
    for child, draw in zip(node.children, draws):
        hit = draw == least
        choice = F.when(hit, descend(child, key)) if choice is None else choice.when(hit, descend(child, key))
    return choice


def assign(df: DataFrame, key: str, shards: int = SHARDS) -> DataFrame:
    """Adds ``shard``, ``grown_shard`` (with one more shard) and the gapless ``slot`` to every row."""
    spark = df.sparkSession
    df = df.drop("shard", "slot", "grown_shard")
    taken = {c.lower() for c in df.columns}
    cell, rank, start = (next(n for n in (base + "_" * k for k in range(len(taken) + 1)) if n not in taken) for base in ("_cell", "_rank", "_start"))
    cells = int(spark.conf.get("spark.sql.shuffle.partitions")) * CELLS_PER_PARTITION
    k = F.coalesce(F.col(key).cast("string"), F.lit(""))
    placed = df.withColumn("shard", descend(tree(shards), k).cast("int")).withColumn("grown_shard", descend(tree(shards + 1, shards), k).cast("int"))
    placed = placed.withColumn(cell, F.pmod(F.xxhash64(k, *[c for c in df.columns if c != key]), F.lit(cells)).cast("int"))
    counts = placed.groupBy("shard", cell).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy("shard").orderBy(cell).rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("shard", cell, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias(start))
    inside = Window.partitionBy("shard", cell).orderBy(*df.columns)
    ranked = placed.withColumn(rank, F.row_number().over(inside))
    return ranked.join(starts, ["shard", cell]).withColumn("slot", F.col(start) + F.col(rank) - 1).drop(cell, start, rank)


def op10_hash_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    return assign(rows, "doc_id").select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", F.col("slot").cast("long"), "grown_shard")
