"""The worked example: a small graph of publications, a query of five keywords, and what its rewriters give."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.plans.graph import Graph

# fixed values: labels of each resource, relations, and the candidates (position, token, distance) of the query's keywords
LABELS = {"a1": {"type": "Article"}, "p1": {"name": "John McCarthy"}, "w1": {"name": "Turing Award"}, "p2": {"name": "John McCarty"}, "a2": {"title": "Database Tuning"}, "a3": {"title": "Index Tuning"}}
RELATIONS = [("a1", "p1"), ("a1", "w1"), ("p1", "w1"), ("p2", "a2")]
CANDIDATES = [(1, "article", 1.0), (2, "john", 0.0), (3, "mccarty", 0.0), (3, "mccarthy", 1.0), (4, "tuning", 0.0), (4, "turing", 1.0), (5, "award", 0.0)]
#: fixed values: rewrites and their scores with denominators over the next keyword's candidates
TEXT = [("article/john+mccarty/tuning/award", 0.08432888), ("article/john+mccarthy/tuning/award", 0.03102286), ("article/john+mccarty/turing+award", 0.02157590), ("article/john+mccarthy/turing+award", 0.00793733)]
CONNECTED = [("article/john+mccarthy/turing+award", 0.04762399)]


def graph(spark: SparkSession, labels: dict, relations: list) -> Graph:
    """labels: {resource: {attribute: label}}; relations: [(resource, resource)]."""
    nodes = [(r, "R", "t", None, None) for r in labels] + [(f"{r}.{a}", "A", "t", a, v) for r, x in labels.items() for a, v in x.items()]
    edges = [(r, f"{r}.{a}", "A", a) for r, x in labels.items() for a in x] + [(a, b, "R", "to") for a, b in relations]
    return Graph(spark.createDataFrame(nodes, "node_id string, kind string, tbl string, attr string, label string"), spark.createDataFrame(edges, "src string, dst string, kind string, label string"))


def publications(spark: SparkSession) -> Graph:
    return graph(spark, LABELS, RELATIONS)


def publication_candidates(spark: SparkSession) -> DataFrame:
    """The query of five keywords with its given candidates and distances."""
    counts = {"john": 2, "tuning": 2}
    df = spark.createDataFrame([(1, p, 5, t, counts.get(t, 1), d) for p, t, d in CANDIDATES], "query_id long, pos int, n int, token string, cnt long, dist double")
    w = Window.partitionBy("query_id", "pos")
    return df.withColumn("log_p", -F.col("dist") - F.log(F.sum(F.exp(-F.col("dist"))).over(w)))
