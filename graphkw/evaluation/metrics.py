"""Accuracy of rewrites and of answers, and statistics of data and queries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.operators.candidates import query_tokens
from graphkw.sources import table


def target_ranks(rewrites: DataFrame, targets: DataFrame) -> DataFrame:
    """(query_id, rank): where each query's target stands in its list; null if it doesn't."""
    hits = targets.select("query_id", "target").join(rewrites.select("query_id", F.col("rewrite").alias("target"), "rank"), ["query_id", "target"])
    first = hits.groupBy("query_id").agg(F.min("rank").alias("rank"))
    return targets.select("query_id").distinct().join(first, "query_id", "left")


def hit_at_k(rewrites: DataFrame, targets: DataFrame, k: int) -> DataFrame:
    """(k, hit): share of queries whose target is among their k best rewrites."""
    hit = F.avg(F.when(F.col("rank") <= k, 1.0).otherwise(0.0))
    return target_ranks(rewrites, targets).agg(F.lit(k).alias("k"), hit.alias("hit"))


def mrr(rewrites: DataFrame, targets: DataFrame) -> DataFrame:
    """(mrr): mean reciprocal rank of the target, 0 where it is absent."""
    return target_ranks(rewrites, targets).agg(F.avg(F.coalesce(1 / F.col("rank"), F.lit(0.0))).alias("mrr"))


def improvement(new: Column, old: Column) -> Column:
    return (new - old) / old


def node_sets(answers: DataFrame) -> DataFrame:
    """Answers with ``nodes``: their elements as a set."""
    return answers.withColumn("nodes", F.array_join(F.array_sort(F.array_distinct("elements")), ","))


def precision_at_k(answers: DataFrame, judged: DataFrame, k: int) -> DataFrame:
    """(query_id, precision) of the k first different answers; 0 for queries without answers is left to the caller's outer join."""
    top = node_sets(answers.where(F.col("rank") <= k)).select("query_id", "nodes").distinct()
    good = node_sets(judged).select("query_id", "nodes", F.lit(1).alias("good")).distinct()
    return top.join(good, ["query_id", "nodes"], "left").groupBy("query_id").agg((F.count("good") / F.count(F.lit(1))).alias("precision"))


def recall_at_k(answers: DataFrame, judged: DataFrame, k: int) -> DataFrame:
    """(query_id, recall) for each judged query: relevant answers among the k first over all relevant ones."""
    top = node_sets(answers.where(F.col("rank") <= k)).select("query_id", "nodes", F.lit(1).alias("hit")).distinct()
    good = node_sets(judged).select("query_id", "nodes").distinct()
    return good.join(top, ["query_id", "nodes"], "left").groupBy("query_id").agg((F.count("hit") / F.count(F.lit(1))).alias("recall"))


def mean_precision(answers: DataFrame, judged: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    found = queries.select("query_id").distinct().join(precision_at_k(answers, judged, k), "query_id", "left")
    return found.agg(F.lit(k).alias("k"), F.avg(F.coalesce("precision", F.lit(0.0))).alias("precision"))


def mean_recall(answers: DataFrame, judged: DataFrame, k: int) -> DataFrame:
    return recall_at_k(answers, judged, k).agg(F.lit(k).alias("k"), F.avg("recall").alias("recall"))


def valid_share(rewrites: DataFrame, valid: DataFrame) -> DataFrame:
    """(valid_share) of rewrites that are in ``valid``."""
    marked = rewrites.join(valid.select("query_id", "rank", F.lit(1.0).alias("v")), ["query_id", "rank"], "left")
    return marked.agg(F.avg(F.coalesce("v", F.lit(0.0))).alias("valid_share"))


def relevant_share(answers: DataFrame, judged: DataFrame, rewrites: DataFrame) -> DataFrame:
    """(relevant_share) of rewrites with at least one judged answer."""
    good = node_sets(judged).select("query_id", "nodes").distinct()
    hit = node_sets(answers).join(good, ["query_id", "nodes"], "left_semi").select("query_id", F.col("rw").alias("rank"), F.lit(1.0).alias("r")).distinct()
    return rewrites.select("query_id", "rank").join(hit, ["query_id", "rank"], "left").agg(F.avg(F.coalesce("r", F.lit(0.0))).alias("relevant_share"))


def query_stats(queries: DataFrame, judged: DataFrame | None = None) -> DataFrame:
    """Number of queries, keywords per query and, with judgments, relevant answers per query."""
    per = query_tokens(queries).groupBy("query_id").agg(F.count(F.lit(1)).alias("k"))
    out = per.agg(F.count(F.lit(1)).alias("queries"), F.min("k").alias("keywords_min"), F.max("k").alias("keywords_max"), F.avg("k").alias("keywords_mean"))
    if judged is not None:
        rel = judged.groupBy("query_id").agg(F.count(F.lit(1)).alias("r")).agg(F.min("r").alias("answers_min"), F.max("r").alias("answers_max"), F.avg("r").alias("answers_mean"))
        out = out.crossJoin(rel)
    return out


def dataset_stats(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    """(relation, tuples) of the tables of a graph."""
    out = None
    for n in names:
        one = table(spark, sf_dir, n).agg(F.lit(n).alias("relation"), F.count(F.lit(1)).alias("tuples"))
        out = one if out is None else out.unionByName(one)
    return out


def segment_reduction(queries: DataFrame, rewrites: DataFrame) -> DataFrame:
    """(keywords, segments): inputs of a search before and after rewriting, over queries with a rewrite."""
    best = rewrites.where("rank = 1")
    before = query_tokens(queries).join(best.select("query_id"), "query_id", "left_semi").agg(F.count(F.lit(1)).alias("keywords"))
    return before.crossJoin(best.agg(F.sum(F.size("segments")).alias("segments")))


def distinct_tokens(rows: DataFrame, exact: bool = True) -> DataFrame:
    return rows.agg((F.count_distinct("token") if exact else F.approx_count_distinct("token")).alias("tokens"))


def cumulative_hits(ranks: DataFrame, most: int = 10) -> DataFrame:
    """(rank, queries, within): targets at each rank and up to it."""
    at = ranks.where(F.col("rank") <= most).groupBy("rank").agg(F.count(F.lit(1)).alias("queries"))
    w = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)  # at most ``most`` rows
    return at.withColumn("within", F.sum("queries").over(w))


def overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """Answers that both sides have, as sets of nodes."""
    return node_sets(a).select("query_id", "nodes").intersect(node_sets(b).select("query_id", "nodes"))


def report(df: DataFrame, dims: list[str], value: str, how: str = "rollup") -> DataFrame:
    """Averages over a rollup, a cube, or each dimension alone (grouping sets)."""
    if how == "sets":
        return df.groupingSets([[F.col(d)] for d in dims], *[F.col(d) for d in dims]).agg(F.avg(value).alias(value))
    grouped = df.rollup(*dims) if how == "rollup" else df.cube(*dims)
    return grouped.agg(F.avg(value).alias(value))


def pivot(df: DataFrame, rows: str, column: str, value: str, names: list[str]) -> DataFrame:
    return df.groupBy(rows).pivot(column, names).agg(F.first(value))
