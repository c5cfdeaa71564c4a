"""Cost: wall times, index sizes, states and elements processed, analytic predictions."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.evaluation import metrics, workloads
from graphkw.operators import holistic, search
from graphkw.operators import rewrite as R
from graphkw.params import RewriteParams
from graphkw.plans import graph as G
from graphkw.plans import index as I
from graphkw.session import materialise, shared_dir


def timed(action) -> tuple[float, object]:
    began = time.perf_counter()
    out = action()
    return time.perf_counter() - began, out


def run(df: DataFrame) -> None:
    """Compute all rows and throw them away."""
    df.write.format("noop").mode("overwrite").save()


def rewriter(name: str):
    """A rewriting function by name: a mode of ``top_k``, or holistic."""
    if name == "holistic":
        return lambda q, i, p, **o: holistic.top_k(q, i, p, **o)
    return lambda q, i, p, **o: R.top_k(q, i, p, mode=name, **o)


def time_rewriting(queries: DataFrame, index: I.Index, p: RewriteParams, names: list[str], ks: list[int]) -> list[dict]:
    """Mean seconds a query for each rewriter and k, candidates included."""
    n = queries.count()
    return [{"rewriter": name, "k": k, "seconds": timed(lambda name=name, k=k: run(rewriter(name)(queries, index, p.but(k=k))))[0] / n} for name in names for k in ks]


def time_pipeline(queries: DataFrame, index: I.Index, graph: G.Graph, p: RewriteParams, rewriter_name: str, engine: str, reach: DataFrame | None = None) -> dict:
    """Seconds of rewriting and of searching with its best rewrite."""
    a, best = (0.0, R.identity(queries)) if rewriter_name == "raw" else timed(lambda: materialise(rewriter(rewriter_name)(queries, index, p.but(k=1)).select("query_id", "rank", "rewrite", "segments")))

    def find():
        matches = materialise(search.match(best, index.occurrences, limit=p.match_limit))
        found = search.path_join(matches, reach) if engine == "path_join" else search.expand(matches, graph.edges, p.d)
        run(search.rank(found))

    return {"rewriter": rewriter_name, "engine": engine, "rewriting": a, "search": timed(find)[0]}


def speedup(slow: float, fast: float) -> float:
    return slow / fast if fast else math.inf


def index_time(graph: G.Graph, p: RewriteParams) -> dict:
    """Seconds for the path joins and for the rest of the connectivity-aware index, and for the text-only and holistic ones."""
    token, _ = timed(lambda: run(I.vocabulary(I.token_rows(graph.values()))))
    joins, pairs = timed(lambda: materialise(G.reach(graph, p.d, strategy="resource", values_only=True)))
    text, _ = timed(lambda: I.build(graph, p, model="text"))
    whole, index = timed(lambda: I.build(graph, p))
    heuristic, _ = timed(lambda: run(holistic.max_tfidf(index.occurrences)))
    return {"token": token, "path_joins": joins, "creation": max(whole - joins, 0.0), "text": text, "holistic": text + heuristic, "pairs": pairs, "built": index}


def index_size(spark: SparkSession, tables: dict[str, DataFrame]) -> DataFrame:
    """(table, rows, bytes) as stored Parquet."""
    rows = []
    for name, df in tables.items():
        path = getattr(df, "stored_at", None)  # what is stored already isn't written again
        if path is None:
            df.write.parquet(path := shared_dir(spark))
        jvm = spark.sparkContext._jvm
        p = jvm.org.apache.hadoop.fs.Path(path)
        size = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()
        rows.append((name, spark.read.schema(df.schema).parquet(path).count(), int(size)))
    return spark.createDataFrame(rows, "table string, rows long, bytes long")


def states(queries: DataFrame, index: I.Index, p: RewriteParams, name: str) -> DataFrame:
    """(step, generated, kept, pruned): partial rewrites of each step of a rewriter."""
    counter: list = []
    run(rewriter(name)(queries, index, p, counter=counter))
    spark = queries.sparkSession
    rows = [(s, g, k, 1 - k / g if g else 0.0) for s, g, k in counter]
    return spark.createDataFrame(rows, "step int, generated long, kept long, pruned double")


def match_sizes(rewrites: DataFrame, index: I.Index, limit: int = 300) -> DataFrame:
    """(query_id, elements): keyword elements that a search of each query's best rewrite processes."""
    return search.match(rewrites.where("rank = 1"), index.occurrences, limit=limit).groupBy("query_id").agg(F.count(F.lit(1)).alias("elements"))


def timeouts(queries: DataFrame, index: I.Index, p: RewriteParams, budget: int) -> DataFrame:
    """(query_id): queries that the holistic baseline leaves unfinished under a budget of states."""
    cands = R.candidates_of(queries, index, p)
    return cands.select("query_id").distinct().join(holistic.within_budget(cands, p, budget), "query_id", "left_anti")


def unfinished(queries: DataFrame, index: I.Index, p: RewriteParams, budget: int) -> DataFrame:
    """(query_id, keywords, holistic_done, connected_done): which queries both rewriters answer, the baseline under a budget of states."""
    words = R.query_tokens(queries).groupBy("query_id").agg(F.count(F.lit(1)).alias("keywords"))
    cands = R.candidates_of(queries, index, p)
    done = holistic.top_k(queries, index, p.but(k=1), state_budget=budget, cands=cands).select("query_id", F.lit(True).alias("holistic_done"))
    ours = R.top_k(queries, index, p.but(k=1), cands=cands).select("query_id", F.lit(True).alias("connected_done"))
    both = words.join(done, "query_id", "left").join(ours, "query_id", "left")
    return both.select("query_id", "keywords", F.coalesce("holistic_done", F.lit(False)).alias("holistic_done"), F.coalesce("connected_done", F.lit(False)).alias("connected_done"))


def stored(spark: SparkSession, index: I.Index) -> I.Index:
    """The index written and read back, as a rewriter finds it."""
    path = shared_dir(spark)
    I.save(index, path)
    return I.load(spark, path, text_only=index.transitions is None)


def rewriting_times(spark: SparkSession, sf_dir: str, graph: str, p: RewriteParams, names: tuple[str, ...], ks: tuple[int, ...], sets: tuple[str, ...]) -> DataFrame:
    """(graph, queries, rewriter, k, ms): mean milliseconds a query on a stored index, candidates included; each set runs once unmeasured first."""
    index = stored(spark, I.build(G.of(spark, sf_dir, graph), p))
    rows = []
    for v in sets:
        q = materialise(workloads.variant(workloads.clean(spark, sf_dir, graph), v))
        time_rewriting(q, index, p, list(names), [1])
        rows += [(graph, v, r["rewriter"], r["k"], 1000 * r["seconds"]) for r in time_rewriting(q, index, p, list(names), list(ks))]
    return spark.createDataFrame(rows, "graph string, queries string, rewriter string, k int, ms double")


def index_table(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...], p: RewriteParams) -> DataFrame:
    """(graph, index, rows, bytes, seconds) of the four indexes; connected has the path joins apart."""
    out = []
    for name in graphs:
        g = G.of(spark, sf_dir, name)
        t = index_time(g, p)
        ix = t["built"]
        weights = holistic.max_tfidf(ix.occurrences)
        tables = {"token": I.token_index(I.token_rows(g.values()), ix.lexicon), "text": ix.segments, "connected": ix.transitions, "holistic": weights}
        sizes = {r.table: r for r in index_size(spark, tables).collect()}  # four rows
        seconds = {"token": t["token"], "text": t["text"], "connected": t["path_joins"] + t["creation"], "holistic": t["holistic"]}
        out += [(name, n, sizes[n].rows, sizes[n].bytes, float(seconds[n]), float(t["path_joins"]) if n == "connected" else None) for n in tables]
    return spark.createDataFrame(out, "graph string, `index` string, rows long, bytes long, seconds double, path_joins double")


def search_times(spark: SparkSession, sf_dir: str, graph: str, p: RewriteParams, names: tuple[str, ...], engines: tuple[str, ...], sets: tuple[str, ...]) -> DataFrame:
    """(queries, rewriter, engine, rewriting, search): seconds for a whole query set."""
    g = G.of(spark, sf_dir, graph)
    index = stored(spark, I.build(g, p))
    reach = materialise(G.reach(g, p.d, strategy="resource", values_only=True))
    rows = []
    for v in sets:
        q = materialise(workloads.variant(workloads.clean(spark, sf_dir, graph), v))
        for n in names:
            for e in engines:
                t = time_pipeline(q, index, g, p, n, e, reach)
                rows.append((v, n, e, t["rewriting"], t["search"]))
    return spark.createDataFrame(rows, "queries string, rewriter string, engine string, rewriting double, search double")


def latency_quantiles(times: DataFrame, column: str = "seconds") -> DataFrame:
    return times.agg(*[F.percentile(column, q).alias(f"p{int(q * 100)}") for q in (0.5, 0.9, 0.99)])


def predict_index(graph: G.Graph, occ: DataFrame, reach: DataFrame, n: int) -> DataFrame:
    """Analytic bounds from measured quantities: value nodes, tokens per label, linked nodes per node; and the bound's rows."""
    per = occ.where("seg_len = 1").groupBy("node_id").agg(F.sum("n").alias("l"))
    size = per.agg(F.count(F.lit(1)).alias("n_a"), F.max("l").alias("l"))
    degree = reach.groupBy("a").agg(F.count(F.lit(1)).alias("deg")).agg(F.sum("deg").alias("n_c"), F.max("deg").alias("n_max"))
    bound = F.col("n_a") * F.col("l") * (1 + F.pow(F.col("n_max") * F.col("l"), F.lit(n)))
    return size.crossJoin(degree).withColumn("bound_rows", bound)


def growth(queries: DataFrame, index: I.Index, p: RewriteParams, ms: list[int], ks: list[int], name: str = "connected") -> DataFrame:
    """(m, k, generated, bound): extensions generated against the analytic k n m^(N+1)."""
    n = metrics.query_stats(queries).first()["keywords_max"]
    rows = []
    for m in ms:
        for k in ks:
            got = states(queries, index, p.but(m=m, k=k), name).agg(F.sum("generated")).first()[0] or 0
            rows.append((m, k, int(got), float(k * n * m ** (p.N + 1) * queries.count())))
    return queries.sparkSession.createDataFrame(rows, "m int, k int, generated long, bound double")
