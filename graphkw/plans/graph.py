"""Labelled data graphs as two tables, and what lies within a bounded number of edges."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.functions.text import tokens
from graphkw.session import materialise
from graphkw.sources import table
from graphkw.sources.specs import GRAPHS, LINES, Part, node_key, resources


@dataclass(frozen=True)
class Graph:
    """``nodes(node_id, kind, tbl, attr, label)`` with kind R (resource) or A (value), ``edges(src, dst, kind, label)``."""

    nodes: DataFrame
    edges: DataFrame

    def values(self) -> DataFrame:
        return self.nodes.where("kind = 'A'")


def build(spark: SparkSession, parts: tuple[Part, ...], sf_dir: str, *, value_scope: str = "tuple", label_resources: bool = False) -> Graph:
    """Resources, their text attributes as value nodes, attribute edges, and references as relation edges.

    ``value_scope='tuple'``: a value node for each row and column, hence a leaf; ``'global'``: equal values of a column share
    a node. Null or token-free texts give no value node. ``label_resources`` makes table names match keywords too.
    """
    nodes, edges = [], []
    for p in parts:
        rows = resources(spark, sf_dir, p.kind)
        own = node_key(p.kind, *[F.col(k) for k in p.keys])
        label = F.lit(p.kind) if label_resources else F.lit(None).cast("string")
        nodes.append(rows.select(own.alias("node_id"), F.lit("R").alias("kind"), F.lit(p.kind).alias("tbl"), F.lit(None).cast("string").alias("attr"), label.alias("label")))
        if p.texts:
            pairs = F.array(*[F.struct(F.lit(c).alias("attr"), F.col(c).cast("string").alias("label")) for c in p.texts])
            values = rows.select(own.alias("owner"), F.explode(pairs).alias("v")).select("owner", "v.*").where(F.size(tokens(F.col("label"))) > 0)
            value_id = F.concat_ws(".", "owner", "attr") if value_scope == "tuple" else F.concat_ws(":", F.lit("value"), F.lit(p.kind), "attr", "label")
            values = values.withColumn("node_id", value_id)
            kept = values if value_scope == "tuple" else values.dropDuplicates(["node_id"])
            nodes.append(kept.select("node_id", F.lit("A").alias("kind"), F.lit(p.kind).alias("tbl"), "attr", "label"))
            edges.append(values.select(F.col("owner").alias("src"), F.col("node_id").alias("dst"), F.lit("A").alias("kind"), F.col("attr").alias("label")))
        for column, target in p.refs:
            there = node_key(target, F.col(column))
            edges.append(rows.where(F.col(column).isNotNull()).select(own.alias("src"), there.alias("dst"), F.lit("R").alias("kind"), F.lit(column).alias("label")))
    union = lambda dfs: dfs[0] if len(dfs) == 1 else union([dfs[0].unionByName(dfs[1]), *dfs[2:]])
    return Graph(union(nodes), union(edges))


def of(spark: SparkSession, sf_dir: str, name: str, **options) -> Graph:
    """One of the known graphs over the given tables."""
    return build(spark, GRAPHS[name], sf_dir, **options)


def dangling(graph: Graph) -> DataFrame:
    """Relation edges whose end is no node."""
    return graph.edges.where("kind = 'R'").join(graph.nodes.select(F.col("node_id").alias("dst")), "dst", "left_anti")


def undirected(edges: DataFrame) -> DataFrame:
    """(a, b), each edge both ways, once."""
    return edges.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(edges.select("dst", "src")).distinct()


def labels(graph: Graph) -> DataFrame:
    """(node_id, tbl, labels) of each resource: its value labels in order."""
    pairs = graph.edges.where("kind = 'A'").join(graph.values().select(F.col("node_id").alias("dst"), F.col("label").alias("text")), "dst")
    return pairs.groupBy(F.col("src").alias("node_id")).agg(F.array_join(F.array_sort(F.collect_list("text")), " | ").alias("labels"))


def hubs(edges: DataFrame, top: int) -> DataFrame:
    """The nodes with most neighbours."""
    degree = undirected(edges).groupBy("a").agg(F.count(F.lit(1)).alias("degree"))
    return degree.orderBy(F.desc("degree"), "a").limit(top)


def reach(graph: Graph, d: int, *, strategy: str = "matrix", values_only: bool = False) -> DataFrame:
    """(a, b, hops) for different nodes within ``d`` edges, each pair both ways.

    ``matrix`` joins the pairs found so far with the one-edge table, once for each further edge; ``square`` joins pairs with
    pairs and so doubles the radius; ``resource`` (value nodes must be leaves) closes relations to ``d - 2`` edges only and
    hangs the values on. Pairs are hash-joined and kept once, with the fewest edges, after every join.
    """
    if strategy == "resource":
        return _reach_through_resources(graph, d, values_only)
    one = undirected(graph.edges).where("a <> b").withColumn("hops", F.lit(1))
    least = lambda df: df.groupBy("a", "b").agg(F.min("hops").alias("hops"))
    found = one
    if strategy == "matrix":
        step = one.select(F.col("a").alias("mid"), F.col("b").alias("far"))
        for _ in range(d - 1):
            longer = found.join(step, found["b"] == step["mid"]).where("a <> far").select("a", F.col("far").alias("b"), (F.col("hops") + 1).alias("hops"))
            found = materialise(least(found.unionByName(longer)))
    elif strategy == "square":
        radius = 1
        while radius < d:
            right = found.select(F.col("a").alias("mid"), F.col("b").alias("far"), F.col("hops").alias("more"))
            longer = found.join(right, found["b"] == right["mid"]).where("a <> far").select("a", F.col("far").alias("b"), (F.col("hops") + F.col("more")).alias("hops"))
            found = materialise(least(found.unionByName(longer).where(F.col("hops") <= d)))
            radius *= 2
    else:
        raise ValueError(strategy)
    if values_only:
        v = graph.values().select("node_id")
        found = found.join(v.withColumnRenamed("node_id", "a"), "a", "left_semi").join(v.withColumnRenamed("node_id", "b"), "b", "left_semi")
    return found


def _reach_through_resources(graph: Graph, d: int, values_only: bool) -> DataFrame:
    relations = Graph(graph.nodes.where("kind = 'R'"), graph.edges.where("kind = 'R'"))
    inner = reach(relations, d if not values_only else max(d - 2, 1)) if d >= 1 else None
    loops = relations.nodes.select(F.col("node_id").alias("a"), F.col("node_id").alias("b"), F.lit(0).alias("hops")).distinct()
    owners = graph.edges.where("kind = 'A'").select(F.col("src").alias("owner"), F.col("dst").alias("value"))
    inner = inner.where(F.col("hops") <= d)
    around = loops.unionByName(inner)
    left, right = owners.select(F.col("owner").alias("a"), F.col("value").alias("x")), owners.select(F.col("owner").alias("b"), F.col("value").alias("y"))
    pairs = around.where(F.col("hops") <= d - 2).join(left, "a").join(right, "b").where("x <> y").select(F.col("x").alias("a"), F.col("y").alias("b"), (F.col("hops") + 2).alias("hops"))
    if values_only:
        return pairs
    half = around.where(F.col("hops") <= d - 1).join(left, "a").select(F.col("x").alias("a"), "b", (F.col("hops") + 1).alias("hops"))
    return inner.unionByName(half).unionByName(half.select(F.col("b").alias("a"), F.col("a").alias("b"), "hops")).unionByName(pairs)


def witness(occurrences: DataFrame, edges: DataFrame, d: int, ends: DataFrame | None = None) -> DataFrame:
    """(node_id, seg, sources): for each node and segment up to two different nodes within ``d`` edges that hold the segment.

    Two are enough to tell whether a node other than a given one holds it, and the smallest and the largest are two wherever
    there are several. The pairs of nodes themselves are never built: each round pushes a minimum and a maximum for a node and
    segment along the edges, which are combined before the shuffle, so a hub gathers nothing. With ``ends(node_id)`` only these
    nodes are asked for; no round then moves anything to a node from which the rounds left don't reach one of them.
    """
    now = occurrences.select("node_id", "seg").distinct().select("node_id", "seg", F.col("node_id").alias("low"), F.col("node_id").alias("high"))
    step = undirected(edges)
    within = []
    if ends is not None:
        step = materialise(step)
        within = [materialise(ends.select(F.col("node_id").alias("b")).distinct())]
        for _ in range(d - 1):
            within.append(materialise(within[-1].unionByName(step.join(within[-1], "b", "left_semi").select(F.col("a").alias("b"))).distinct()))
    for k in range(d):
        way, left = step, now
        if within:
            way, left = step.join(within[d - 1 - k], "b", "left_semi"), now.join(within[d - 1 - k].withColumnRenamed("b", "node_id"), "node_id", "left_semi")
        moved = now.join(way, now["node_id"] == way["a"]).select(F.col("b").alias("node_id"), "seg", "low", "high")
        now = materialise(left.unionByName(moved).groupBy("node_id", "seg").agg(F.min("low").alias("low"), F.max("high").alias("high")))
    return now.select("node_id", "seg", F.array_distinct(F.array("low", "high")).alias("sources"))


def linked_by_witness(occurrences: DataFrame, edges: DataFrame, d: int) -> DataFrame:
    """(node_id, seg) for value nodes that have another node with the segment within ``d`` edges."""
    seen = witness(occurrences, edges, d, occurrences.select("node_id"))
    return seen.where(F.exists("sources", lambda s: s != F.col("node_id"))).select("node_id", "seg")


def conversations_in_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(conv_id, turn, next_turn) by a window over each conversation."""
    order = Window.partitionBy("conv_id").orderBy("turn")
    return table(spark, sf_dir, "conversations").select("conv_id", "turn", F.lead("turn").over(order).alias("next_turn")).where("next_turn is not null")


__all__ = ["Graph", "LINES", "build", "of", "dangling", "undirected", "labels", "hubs", "reach", "witness", "linked_by_witness", "conversations_in_order"]
