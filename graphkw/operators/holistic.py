"""The holistic baseline: heuristic segment scores, and dynamic programs over intervals or prefixes of a query.

A segment's score is its best tf-idf over all elements, lessened by the distance of its tokens from the keywords and raised
by its length; a rewrite's score is the sum over its segments.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.functions.text import segment, segments_of
from graphkw.operators.rewrite import candidates_of
from graphkw.params import RewriteParams
from graphkw.plans.index import Index
from graphkw.session import discard, materialise


def max_tfidf(occurrences: DataFrame, asked: DataFrame | None = None) -> DataFrame:
    """(seg, seg_len, weight): the largest tf-idf of each segment, or of those in ``asked(seg)``; elements are the labelled nodes."""
    elements = occurrences.agg(F.count_distinct("node_id").alias("elements"))
    if asked is not None:
        occurrences = occurrences.join(asked, "seg", "left_semi")
    per = occurrences.groupBy("seg", "seg_len").agg(F.max("n").alias("tf"), F.count(F.lit(1)).alias("df"))
    return per.crossJoin(F.broadcast(elements)).select("seg", "seg_len", (F.col("tf") * F.log(1 + F.col("elements") / F.col("df"))).alias("weight"))  # one row is broadcast


def choices(cands: DataFrame, p: RewriteParams) -> DataFrame:
    """(query_id, n, i, j, part, seg, seg_len, total): every choice of candidates for keywords i to j as one segment."""
    one = cands.select("query_id", "n", "pos", "token", "dist")
    now = one.select("query_id", "n", F.col("pos").alias("i"), F.col("pos").alias("j"), F.array("token").alias("ws"), F.col("dist").alias("total"))
    parts = []
    for length in range(1, p.max_segment + 1):
        if length > 1:
            following = one.select("query_id", F.col("pos").alias("j"), "token", F.col("dist").alias("more"))
            now = now.withColumn("j", F.col("j") + 1).join(following, ["query_id", "j"]).select("query_id", "n", "i", "j", F.concat("ws", F.array("token")).alias("ws"), (F.col("total") + F.col("more")).alias("total"))
        parts.append(now.select("query_id", "n", "i", "j", F.array_join("ws", "+").alias("part"), segment(F.col("ws")).alias("seg"), F.lit(length).alias("seg_len"), "total"))
    both = parts[0]
    for x in parts[1:]:
        both = both.unionByName(x)
    return both


def best_segments(chosen: DataFrame, weights: DataFrame, p: RewriteParams, gamma: float = 1.0) -> DataFrame:
    """(query_id, n, i, j, part, score): the k best single segments for keywords i to j, over all ``choices``."""
    score = F.col("weight") * F.exp(-F.lit(p.eta) * F.col("total")) * F.pow(F.col("seg_len").cast("double"), F.lit(gamma))
    return _keep(chosen.join(weights, ["seg", "seg_len"]).select("query_id", "n", "i", "j", "part", score.alias("score")), p.k)


def _keep(df: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id", "i", "j").orderBy(F.desc(F.round("score", 9)), "part")
    return df.withColumn("rk", F.row_number().over(order)).where(F.col("rk") <= k).drop("rk")


def top_k(queries: DataFrame, index: Index, p: RewriteParams = RewriteParams(), *, order: str = "bottom_up", early_return: bool = False, state_budget: int | None = None, cands: DataFrame | None = None, counter: list | None = None) -> DataFrame:
    """(query_id, rank, rewrite, segments, score). ``bottom_up`` solves all intervals, ``incremental`` all prefixes.

    ``early_return`` (prefixes only) leaves out splits whose bound, the best prefix plus the best segment, can't reach the
    k-th score that single segments and shorter splits already give. With ``state_budget`` queries whose states exceed it
    are left out as unfinished, the counted form of a time limit.
    """
    if cands is None:
        cands = candidates_of(queries, index, p)
    complete = cands.groupBy("query_id", "n").agg(F.count_distinct("pos").alias("got")).where("got = n").select("query_id")
    cands = cands.join(complete, "query_id", "left_semi")
    if state_budget is not None:
        cands = cands.join(within_budget(cands, p, state_budget), "query_id", "left_semi")
    longest = cands.agg(F.max("n")).first()[0] or 0
    chosen = materialise(choices(cands, p))
    weights = materialise(max_tfidf(index.occurrences, chosen.select("seg").distinct()))  # of the large table only what the batch asks for
    segs = materialise(best_segments(chosen, weights, p))
    discard(chosen, weights)
    if order == "bottom_up":
        found = segs.where("i = j")
        for width in range(2, longest + 1):
            left = found.select("query_id", "n", "i", F.col("j").alias("s"), F.col("part").alias("a"), F.col("score").alias("x"))
            right = found.select("query_id", (F.col("i") - 1).alias("s"), "j", F.col("part").alias("b"), F.col("score").alias("y"))
            split = left.join(right, ["query_id", "s"]).where(F.col("j") - F.col("i") + 1 == width)
            split = split.select("query_id", "n", "i", "j", F.concat_ws("/", "a", "b").alias("part"), (F.col("x") + F.col("y")).alias("score"))
            every = split.unionByName(segs.where(F.col("j") - F.col("i") + 1 == width))
            kept = materialise(_keep(every.groupBy("query_id", "n", "i", "j", "part").agg(F.max("score").alias("score")), p.k))
            if counter is not None:
                counter.append((width, every.count(), kept.count()))
            found = found.unionByName(kept)
        whole = found.where("i = 1 and j = n")
    else:
        found = segs.where("i = 1")
        top = segs.groupBy("query_id", "i", "j").agg(F.max("score").alias("best"))
        for end in range(2, longest + 1):
            here = segs.where((F.col("j") == end) & (F.col("i") > 1)).select("query_id", (F.col("i") - 1).alias("s"), F.col("part").alias("b"), F.col("score").alias("y"))
            left = found.where(F.col("j") < end).select("query_id", "n", F.col("j").alias("s"), F.col("part").alias("a"), F.col("score").alias("x"))
            own = found.where(F.col("j") == end)
            if early_return:
                ends = left.groupBy("query_id", "s").agg(F.max("x").alias("bx")).join(here.groupBy("query_id", "s").agg(F.max("y").alias("by")), ["query_id", "s"])
                best_split = ends.withColumn("r", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.col("bx") + F.col("by"))))).where("r = 1").select("query_id", "s")
                first = left.join(best_split, ["query_id", "s"], "left_semi").join(here, ["query_id", "s"]).select("query_id", (F.col("x") + F.col("y")).alias("v"))
                ranked = first.withColumn("r", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("v")))).where(F.col("r") == p.k).select("query_id", F.col("v").alias("floor"))
                open_ = ends.join(ranked, "query_id", "left").where(F.col("floor").isNull() | (F.round(F.col("bx") + F.col("by"), 9) >= F.round("floor", 9))).select("query_id", "s")
                left = left.join(open_, ["query_id", "s"], "left_semi")
            split = left.join(here, ["query_id", "s"]).select("query_id", "n", F.lit(1).alias("i"), F.lit(end).alias("j"), F.concat_ws("/", "a", "b").alias("part"), (F.col("x") + F.col("y")).alias("score"))
            every = split.unionByName(own)
            kept = materialise(_keep(every, p.k))
            if counter is not None:
                counter.append((end, every.count(), kept.count()))
            found = found.where(F.col("j") != end).unionByName(kept)
        whole = found.where("j = n")
    ranked = whole.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc(F.round("score", 9)), "part")))
    return ranked.where(F.col("rank") <= p.k).select("query_id", "rank", F.col("part").alias("rewrite"), segments_of(F.col("part")).alias("segments"), "score")


def within_budget(cands: DataFrame, p: RewriteParams, budget: int) -> DataFrame:
    """Queries whose count of segment choices and interval combinations stays in the budget."""
    sizes = cands.groupBy("query_id", "n", "pos").agg(F.count(F.lit(1)).alias("m"))
    worst = sizes.groupBy("query_id", "n").agg(F.max("m").alias("m"))
    states = F.col("n") * F.pow("m", F.least(F.col("n"), F.lit(p.max_segment))) + F.lit(p.k * p.k) * F.pow("n", F.lit(3)) / 6
    return worst.where(states <= budget).select("query_id")
