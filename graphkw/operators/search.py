"""Keyword search over the graph: elements of each segment, two engines that link them, ranking and the whole pipeline."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.functions.text import segment, tokens
from graphkw.operators import rewrite as R
from graphkw.params import RewriteParams
from graphkw.plans import graph as G
from graphkw.plans.index import Index
from graphkw.session import materialise


def label_contains(nodes: DataFrame, keyword: str) -> DataFrame:
    """Nodes whose label has the keyword as a token."""
    return nodes.where(F.array_contains(tokens(F.col("label")), keyword.lower()))


def label_contains_all(nodes: DataFrame, keywords: list[str], contiguous: bool = False) -> DataFrame:
    """Nodes whose label has all keywords, as neighbours in any order where asked."""
    words = tokens(F.col("label"))
    have = nodes
    for k in keywords:
        have = have.where(F.array_contains(words, k.lower()))
    if contiguous:
        n = len(keywords)
        wanted = " ".join(sorted(k.lower() for k in keywords))
        starts = F.sequence(F.lit(1), F.greatest(F.size(words) - n + 1, F.lit(1)))
        have = have.where(F.exists(starts, lambda i: segment(F.slice(words, i, n)) == wanted))
    return have


def match(rewrites: DataFrame, occurrences: DataFrame, *, limit: int = 300) -> DataFrame:
    """(query_id, rw, seg_no, seg, node_id, tfidf): the best elements of every segment of every rewrite, by tf-idf.

    Inverse document frequencies are those of the whole graph.
    """
    elements = occurrences.agg(F.count_distinct("node_id").alias("elements"))
    segs = rewrites.select("query_id", F.col("rank").alias("rw"), F.posexplode("segments").alias("seg_no", "seg"))
    wanted = occurrences.join(segs.select("seg").distinct(), "seg", "left_semi")
    df = wanted.groupBy("seg").agg(F.count(F.lit(1)).alias("df"))
    weighed = wanted.join(df, "seg").crossJoin(F.broadcast(elements)).select("seg", "node_id", (F.col("n") * F.log(1 + F.col("elements") / F.col("df"))).alias("tfidf"))  # one row is broadcast
    order = Window.partitionBy("seg").orderBy(F.desc(F.round("tfidf", 9)), "node_id")
    top = weighed.withColumn("r", F.row_number().over(order)).where(F.col("r") <= limit).drop("r")
    return segs.join(top, "seg").select("query_id", "rw", "seg_no", "seg", "node_id", "tfidf")


def match_all_tokens(postings: DataFrame, words: DataFrame) -> DataFrame:
    """(query_id, node_id): nodes with all tokens of each query, by counting hits of an inverted index (node_id, token)."""
    need = words.groupBy("query_id").agg(F.count_distinct("token").alias("need"))
    hits = words.select("query_id", "token").distinct().join(postings.select("node_id", "token").distinct(), "token").groupBy("query_id", "node_id").agg(F.count(F.lit(1)).alias("got"))
    return hits.join(need, "query_id").where("got = need").select("query_id", "node_id")


def _chain(matches: DataFrame, near: DataFrame, group: list[str]) -> DataFrame:
    """(group, elements, tfidf, length): one node for each segment, all pairs within reach; ``near(a, b, hops)`` has a = b at 0."""
    counted = matches.groupBy(*group).agg((F.max("seg_no") + 1).alias("n"))
    longest = counted.agg(F.max("n")).first()[0] or 0
    now = matches.where("seg_no = 0").select(*group, F.array("node_id").alias("elements"), F.col("node_id").alias("n0"), "tfidf", F.lit(0).cast("long").alias("length"))
    done = now.join(counted.where("n = 1").select(*group), group, "left_semi").select(*group, "elements", "tfidf", "length")
    for k in range(1, longest):
        nxt = matches.where(F.col("seg_no") == k).select(*group, F.col("node_id").alias("x"), F.col("tfidf").alias("more"))
        wide = now.join(near.select(F.col("a").alias("n0"), F.col("b").alias("x"), F.col("hops").alias("h0")), "n0").join(nxt, [*group, "x"])
        length = F.col("h0")
        for i in range(1, k):
            step = near.select(F.col("a").alias(f"n{i}"), F.col("b").alias("x"), F.col("hops").alias(f"h{i}"))
            wide = wide.join(step, [f"n{i}", "x"])
            length = length + F.col(f"h{i}")
        now = wide.select(*group, F.concat("elements", F.array("x")).alias("elements"), *[f"n{i}" for i in range(k)], F.col("x").alias(f"n{k}"), (F.col("tfidf") + F.col("more")).alias("tfidf"), (F.col("length") + length).alias("length"))
        now = materialise(now)
        ended = now.join(counted.where(F.col("n") == k + 1).select(*group), group, "left_semi")
        done = done.unionByName(ended.select(*group, "elements", "tfidf", "length"))
    return done


def path_join(matches: DataFrame, reach: DataFrame) -> DataFrame:
    """Answers from paths that were materialised up to d edges: joins of the match lists through the table of paths."""
    nodes = matches.select(F.col("node_id").alias("a")).distinct()
    near = reach.join(nodes, "a", "left_semi").join(nodes.withColumnRenamed("a", "b"), "b", "left_semi").select("a", "b", F.col("hops").cast("long").alias("hops"))
    near = materialise(near.unionByName(nodes.select("a", F.col("a").alias("b"), F.lit(0).cast("long").alias("hops"))))
    return _chain(matches, near, ["query_id", "rw"])


def expand(matches: DataFrame, edges: DataFrame, d: int) -> DataFrame:
    """Answers by exploring from all elements at once: two frontiers that meet in the middle give the distances."""
    both = G.undirected(edges)
    origins = matches.select(F.col("node_id").alias("origin")).distinct()
    front = origins.select("origin", F.col("origin").alias("at"), F.lit(0).cast("long").alias("hops"))
    radius = (d + 1) // 2
    for _ in range(radius):
        moved = front.join(both, front["at"] == both["a"]).select("origin", F.col("b").alias("at"), (F.col("hops") + 1).alias("hops"))
        front = materialise(front.unionByName(moved).groupBy("origin", "at").agg(F.min("hops").alias("hops")))
    other = front.where(F.col("hops") <= d - radius).select(F.col("origin").alias("b"), "at", F.col("hops").alias("back"))
    meet = front.select(F.col("origin").alias("a"), "at", "hops").join(other, "at").groupBy("a", "b").agg(F.min(F.col("hops") + F.col("back")).alias("hops"))
    near = meet.where(F.col("hops") <= d)
    near = materialise(near.unionByName(near.select(F.col("b").alias("a"), F.col("a").alias("b"), "hops")).groupBy("a", "b").agg(F.min("hops").alias("hops")))
    return _chain(matches, near, ["query_id", "rw"])


def rank(answers: DataFrame, k: int | None = None) -> DataFrame:
    """(query_id, rw, rank, elements, score): proximity and tf-idf, best first; ties by the elements."""
    scored = answers.withColumn("score", F.col("tfidf") / (1 + F.col("length")))
    order = Window.partitionBy("query_id", "rw").orderBy(F.desc(F.round("score", 9)), F.array_join("elements", ","))
    out = scored.withColumn("rank", F.row_number().over(order)).select("query_id", "rw", "rank", "elements", "score")
    return out if k is None else out.where(F.col("rank") <= k)


def answer_edges(answers: DataFrame, graph: G.Graph) -> DataFrame:
    """(query_id, rw, rank, a, b): the graph's edges between the elements of an answer and their owning resources and those's relations."""
    owners = graph.edges.where("kind = 'A'").select(F.col("dst").alias("node_id"), F.col("src").alias("owner"))
    held = answers.select("query_id", "rw", "rank", F.explode("elements").alias("node_id")).distinct().join(owners, "node_id")
    own = held.select("query_id", "rw", "rank", F.col("owner").alias("a"), F.col("node_id").alias("b"))
    x = held.select("query_id", "rw", "rank", F.col("owner").alias("a")).distinct()
    y = held.select("query_id", "rw", "rank", F.col("owner").alias("b")).distinct()
    rel = graph.edges.where("kind = 'R'").select(F.col("src").alias("a"), F.col("dst").alias("b"))
    return own.unionByName(x.join(y, ["query_id", "rw", "rank"]).join(rel, ["a", "b"]).select("query_id", "rw", "rank", "a", "b"))


def is_valid(rewrites: DataFrame, occurrences: DataFrame, reach: DataFrame) -> DataFrame:
    """Rewrites with at least one answer, judged over all elements and not just the best ones."""
    found = path_join(match(rewrites, occurrences, limit=2**31 - 1), reach)
    return rewrites.join(found.select("query_id", F.col("rw").alias("rank")).distinct(), ["query_id", "rank"], "left_semi")


def pipeline(queries: DataFrame, index: Index, graph: G.Graph, p: RewriteParams = RewriteParams(), *, rewriter: str = "connected", engine: str = "path_join", reach: DataFrame | None = None, fallback: str = "raw") -> DataFrame:
    """Ranked answers of each query's best rewrite. ``rewriter``: a mode of ``top_k``, holistic or raw."""
    from graphkw.operators import holistic

    if rewriter == "raw":
        best = R.identity(queries)
    else:
        best = holistic.top_k(queries, index, p.but(k=1)) if rewriter == "holistic" else R.optimal(queries, index, p, mode=rewriter)
        best = best.select("query_id", "rank", "rewrite", "segments")
        if fallback == "raw":
            best = best.unionByName(R.identity(queries.join(best, "query_id", "left_anti")).select("query_id", "rank", "rewrite", "segments"))
    matches = materialise(match(best, index.occurrences, limit=p.match_limit))
    if engine == "path_join":
        if reach is None:
            reach = G.reach(graph, p.d, strategy="resource", values_only=True)
        return rank(path_join(matches, reach))
    return rank(expand(matches, graph.edges, p.d))


def contains_all(column: Column, words: list[str]) -> Column:
    return F.forall(F.array(*[F.lit(w) for w in words]), lambda w: F.array_contains(tokens(column), w))
