"""Growing indexes: counts and connections of new tuples are added to what is stored, batch by batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.functions.text import tokens, windows
from graphkw.plans import graph as G
from graphkw.plans.index import linked


def count_segments(nodes: DataFrame, n: int = 2) -> DataFrame:
    """A streaming (or batch) count of segments over arriving labels (node_id, label)."""
    segs = nodes.select(F.explode(windows(tokens(F.col("label")), n + 1)).alias("seg"))
    return segs.groupBy("seg").agg(F.count(F.lit(1)).alias("cnt"))


def index_updates(nodes: DataFrame, path: str, checkpoint: str, n: int = 2):
    """A started query that writes each batch's partial segment counts below ``path``; ``merged`` adds them up.

    Partial counts are written under the batch's number, so a batch that runs again replaces itself and nothing counts twice.
    """

    def batch(df: DataFrame, number: int) -> None:
        count_segments(df, n).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return nodes.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def merged(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path).groupBy("seg").agg(F.sum("cnt").alias("cnt"))


def connect_delta(old: G.Graph, new: G.Graph, occ_old: DataFrame, occ_new: DataFrame, d: int, longest: int) -> DataFrame:
    """(node_id, p, p_len): links that new nodes and edges add. Only what lies within ``d`` edges of a new node is looked at.

    The touched part is found by walking ``d`` edges from the ends of new edges in the joined graph; links are then computed
    inside it and the ones already known are taken out.
    """
    edges = old.edges.unionByName(new.edges)
    both = G.undirected(edges)
    touched = new.edges.select(F.col("src").alias("x")).union(new.edges.select("dst")).distinct()
    for _ in range(d):
        step = touched.join(both, touched["x"] == both["a"]).select(F.col("b").alias("x"))
        touched = touched.union(step).distinct()
    part = edges.join(touched.withColumnRenamed("x", "src"), "src", "left_semi").join(touched.withColumnRenamed("x", "dst"), "dst", "left_semi")
    nodes = old.nodes.unionByName(new.nodes).join(touched.withColumnRenamed("x", "node_id"), "node_id", "left_semi")
    pairs = G.reach(G.Graph(nodes, part), d, values_only=True)
    now = linked(occ_old.unionByName(occ_new), pairs, longest)
    before_nodes = old.nodes.join(touched.withColumnRenamed("x", "node_id"), "node_id", "left_semi")
    before_edges = old.edges.join(touched.withColumnRenamed("x", "src"), "src", "left_semi").join(touched.withColumnRenamed("x", "dst"), "dst", "left_semi")
    before = linked(occ_old, G.reach(G.Graph(before_nodes, before_edges), d, values_only=True), longest)
    return now.join(before, ["node_id", "p", "p_len"], "left_anti")
