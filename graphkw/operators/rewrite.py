"""Rewriting keyword queries: probability of every extension, top-k by context, and exhaustively.

A partial rewrite is a row; a step joins all partial rewrites of a batch of queries with the next keyword's candidates and
both actions, looks the counts up in the transition index, drops what has no probability, and keeps the k best rows of
each state. The loop runs over positions only; the number of queries and the size of the index are the engine's matter.
"""

from __future__ import annotations

import math
from collections import defaultdict
from dataclasses import replace
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.functions.text import extend_pattern, open_segment, previous_segments, segment, segments_of
from graphkw.operators.candidates import generate, query_tokens
from graphkw.operators.rewards import Reward, combined, of_mode
from graphkw.params import RewriteParams
from graphkw.plans.graph import Graph
from graphkw.plans.index import Index, build, connect, context
from graphkw.session import discard, materialise, ship

MODES = ("connected", "connected_plain", "text")
#: so many contexts of a batch may be broadcast to the tasks that read the index
BROADCAST_CONTEXTS = 300_000
_BEAM = ["query_id", "n", "pos", "pattern", "open_len", "rewrite", "log_pq", "log_ps", "log_r", "score"]


def start(cands: DataFrame, index: Index) -> DataFrame:
    """Rewrites of one token: its share of all token occurrences."""
    total = index.vocabulary.agg(F.sum("cnt").alias("total"))
    first = cands.where("pos = 1").crossJoin(F.broadcast(total))  # one row
    ps = F.log(F.col("cnt") / F.col("total"))
    return first.select("query_id", "n", F.lit(1).alias("pos"), F.col("token").alias("pattern"), F.lit(1).alias("open_len"), F.col("token").alias("rewrite"), F.col("log_p").alias("log_pq"), ps.alias("log_ps"), F.lit(0.0).alias("log_r"), (F.col("log_p") + ps).alias("score"))


def extend(beam: DataFrame, cands: DataFrame, pos: int, index: Index, p: RewriteParams, mode: str, rewards: tuple[Reward, ...] | None = None) -> DataFrame:
    """All extensions of the partial rewrites by candidates of keyword ``pos`` and both actions that have probability."""
    c = cands.where(F.col("pos") == pos).select("query_id", "token", "cnt", "log_p")
    wide = beam.where(F.col("n") >= pos).join(c, "query_id")
    wide = wide.withColumn("opened", open_segment(F.col("pattern")))
    of_state = Window.partitionBy("query_id", "rewrite")
    if mode == "text":
        joined = segment(F.concat(F.split("opened", " "), F.array("token")))
        wide = wide.withColumn("_seg", joined).join(index.segments.select(F.col("seg").alias("_seg"), F.col("cnt").alias("_together")), "_seg", "left")
        wide = wide.withColumns({"join_cnt": F.coalesce("_together", F.lit(0)), "cut_cnt": F.greatest(F.col("cnt") - F.coalesce("_together", F.lit(0)), F.lit(0))})
        if p.norm == "vocabulary":
            wide = wide.crossJoin(F.broadcast(index.vocabulary.agg(F.sum("cnt").alias("total"))))  # one row
        else:
            wide = wide.withColumn("total", F.sum("cnt").over(of_state))
    else:
        wide = wide.withColumn("ctx", context(previous_segments(F.col("pattern")), F.col("opened")))
        if p.norm == "vocabulary":
            wide = wide.join(index.transitions, ["ctx", "token"]).join(index.totals, "ctx")
        else:
            wide = wide.join(index.transitions, ["ctx", "token"]).withColumn("total", F.sum(F.col("join_cnt") + F.col("cut_cnt")).over(of_state))
    both = F.array(F.struct(F.lit("+").alias("action"), F.col("join_cnt").alias("c")), F.struct(F.lit("/").alias("action"), F.col("cut_cnt").alias("c")))
    steps = wide.withColumn("step", F.explode(both)).where("step.c > 0")
    open_len = F.when(F.col("step.action") == "+", F.col("open_len") + 1).otherwise(F.lit(1))
    reward = combined(of_mode(mode) if rewards is None else rewards, open_len, F.col("step.action"), p)
    out = steps.select(
        "query_id", "n", F.lit(pos).alias("pos"),
        extend_pattern(F.col("pattern"), F.col("step.action"), F.col("token"), p.N).alias("pattern"),
        open_len.alias("open_len"),
        F.concat("rewrite", "step.action", "token").alias("rewrite"),
        (F.col("log_pq") + F.col("log_p")).alias("log_pq"),
        (F.col("log_ps") + F.log(F.col("step.c") / F.col("total"))).alias("log_ps"),
        (F.col("log_r") + reward).alias("log_r"),
    )
    return out.withColumn("score", F.col("log_pq") + F.col("log_ps") + F.col("log_r"))


def best(df: DataFrame, keys: list[str], k: int) -> DataFrame:
    """The k rows of the highest scores for each key; ties by the rewrite's text."""
    order = Window.partitionBy(*keys).orderBy(F.desc(F.round("score", 9)), "rewrite")
    return df.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def candidates_of(queries: DataFrame, index: Index, p: RewriteParams, blocking: str = "deletions") -> DataFrame:
    return materialise(generate(query_tokens(queries), index.vocabulary, index.lexicon, p, blocking=blocking))


def contexts(cands: DataFrame, p: RewriteParams) -> DataFrame:
    """(query_id, ctx, token): every context that a query's candidates can make, with each candidate that may come next.

    At most m^(N+1) 2^(N-1) for each keyword: a context is made of the last N keywords' candidates and the actions between them.
    """
    one = cands.select("query_id", "pos", "token")
    now, kept = one.withColumnRenamed("token", "pattern"), []
    for k in range(1, p.N + 1):
        if k > 1:
            following = one.select("query_id", (F.col("pos") - 1).alias("pos"), "token")
            wide = now.join(following, ["query_id", "pos"]).withColumn("action", F.explode(F.array(F.lit("+"), F.lit("/"))))
            now = wide.select("query_id", (F.col("pos") + 1).alias("pos"), F.concat("pattern", "action", "token").alias("pattern"))
        kept.append(now if k == p.N else now.where(F.col("pos") == k))
    ends = reduce(DataFrame.unionByName, kept)
    ctx = context(previous_segments(F.col("pattern")), open_segment(F.col("pattern")))
    following = one.select("query_id", (F.col("pos") - 1).alias("pos"), "token")
    return ends.select("query_id", "pos", ctx.alias("ctx")).distinct().join(following, ["query_id", "pos"]).select("query_id", "ctx", "token").distinct()


def scope(cands: DataFrame, p: RewriteParams) -> DataFrame:
    """(prev): the linked segments, single ones and sets, that a workload's candidates can ask for, for ``index.build``."""
    ctx = contexts(cands, p).select("ctx").distinct()
    parts = F.filter(F.concat(F.split(F.regexp_extract("ctx", "^(.*)>", 1), r"\|"), F.array(F.regexp_extract("ctx", ">(.*)$", 1))), lambda x: x != "")
    closed = F.filter(F.split(F.regexp_extract("ctx", "^(.*)>", 1), r"\|"), lambda x: x != "")
    sets = ctx.select(F.explode(F.array(parts, closed)).alias("ps"))
    return sets.select(F.array_join(F.array_sort(F.array_distinct("ps")), "|").alias("prev")).where("prev <> ''").distinct()


def for_workload(graph: Graph, workloads: list[DataFrame], p: RewriteParams = RewriteParams(), most: int | None = None, found: list | None = None) -> Index:
    """The connected index of a graph for these sets of queries, by the counts that their candidates (``most`` a keyword) can ask for.

    ``found`` gets the candidates of each set, for ``top_k``.
    """
    text, asked = build(graph, p, model="text"), p if most is None else p.but(m=most)
    cands = [candidates_of(queries, text, asked) for queries in workloads]
    if found is not None:
        found.extend(cands)
    sets = [scope(c, asked) for c in cands]
    return connect(text, graph, p, scope=materialise(reduce(DataFrame.unionByName, sets).distinct()))


def needed(cands: DataFrame, index: Index, p: RewriteParams, mode: str) -> DataFrame:
    """(query_id, ctx, token, join_cnt, cut_cnt, total): the counts that a batch of queries can ask for, as a written table.

    The large index is read once, against the small table of what may be asked. In text mode ctx is a segment and join_cnt its count.
    """
    asked = materialise(contexts(cands, p))
    if mode == "text":
        seg = segment(F.concat(F.split(F.regexp_extract("ctx", ">(.*)$", 1), " "), F.array("token")))
        named = asked.select("query_id", seg.alias("seg")).distinct()
        found = index.segments.join(named, "seg").select("query_id", F.col("seg").alias("ctx"), F.lit("").alias("token"), F.col("cnt").alias("join_cnt"), F.lit(0).cast("long").alias("cut_cnt"), F.lit(0).cast("long").alias("total"))
    else:
        trans, totals, few = index.transitions, index.totals, materialise(asked.select("ctx").distinct())
        if few.count() <= BROADCAST_CONTEXTS:  # then the large tables are read without a shuffle
            trans, totals = (t.join(F.broadcast(few), "ctx", "left_semi") for t in (trans, totals))
        found = trans.join(asked, ["ctx", "token"]).join(totals, "ctx").select("query_id", "ctx", "token", "join_cnt", "cut_cnt", "total")
    out = materialise(found)
    discard(asked)
    return out


def sliced(index: Index, counts: DataFrame, mode: str) -> Index:
    """The index with only the ``needed`` counts."""
    if mode == "text":
        return replace(index, segments=counts.select(F.col("ctx").alias("seg"), F.col("join_cnt").alias("cnt")).distinct())
    return replace(index, transitions=counts.select("ctx", "token", "join_cnt", "cut_cnt").distinct(), totals=counts.select("ctx", "total").distinct())


def top_k(queries: DataFrame, index: Index, p: RewriteParams = RewriteParams(), *, mode: str = "connected", executor: str = "relational", cands: DataFrame | None = None, counter: list | None = None, rewards: tuple[Reward, ...] | None = None) -> DataFrame:
    """(query_id, rank, rewrite, segments, log_pq, log_ps, log_r, score): the k best rewrites of each query.

    ``mode``: connected, connected_plain (no rewards) or text; ``rewards`` replaces the mode's rewards. Both executors first take
    from the index what the batch can ask for; ``executor='grouped'`` then runs the steps of each query in one task.
    ``counter`` gets (position, extensions, kept) per step. Queries with a keyword without candidates, or whose extensions all
    vanish, have no rows.
    """
    if mode not in MODES:
        raise ValueError(mode)
    rewards = of_mode(mode) if rewards is None else rewards
    if cands is None:
        cands = candidates_of(queries, index, p)
    counts = needed(cands, index, p, mode)
    keyed = p.state_key == "open" and any(r.needs_length(p) for r in rewards)
    if executor == "grouped":
        return _grouped(cands, counts, index, p, mode, rewards, keyed)
    index = sliced(index, counts, mode)
    longest = cands.agg(F.max("n")).first()[0] or 0
    keys = ["query_id", "pattern"] + (["open_len"] if keyed else [])
    beam = best(start(cands, index), keys, p.k).select(*_BEAM)
    done = beam.where("n = 1")
    for pos in range(2, longest + 1):
        wide, seen = extend(beam, cands, pos, index, p, mode, rewards), None
        if counter is not None:
            seen = Observation()
            wide = wide.observe(seen, F.count(F.lit(1)).alias("n"))
        beam = materialise(best(wide, keys, p.k).select(*_BEAM))
        if counter is not None:
            counter.append((pos, seen.get["n"], beam.count()))
        done = done.unionByName(beam.where(F.col("n") == pos))
    return finish(done, p.k)


def finish(done: DataFrame, k: int) -> DataFrame:
    return best(done, ["query_id"], k).select("query_id", "rank", "rewrite", segments_of(F.col("rewrite")).alias("segments"), "log_pq", "log_ps", "log_r", "score")


def exhaustive(queries: DataFrame, index: Index, p: RewriteParams = RewriteParams(), *, mode: str = "connected", limit: int = 2_000_000, cands: DataFrame | None = None, rewards: tuple[Reward, ...] | None = None) -> DataFrame:
    """As ``top_k``, over all rewrites and without any pruning but that of zero probability; refuses more than ``limit`` of them."""
    if cands is None:
        cands = candidates_of(queries, index, p)
    sizes = cands.groupBy("query_id", "pos").count().groupBy("query_id").agg(F.sum(F.log2("count")).alias("bits"), F.count(F.lit(1)).alias("n"))
    worst = sizes.agg(F.max(F.col("bits") + F.col("n") - 1)).first()[0]
    if worst is not None and worst > math.log2(limit):
        raise ValueError(f"2^{worst:.0f} rewrites of one query are too many")
    longest = cands.agg(F.max("n")).first()[0] or 0
    beam = start(cands, index)
    done = beam.where("n = 1")
    for pos in range(2, longest + 1):
        beam = materialise(extend(beam, cands, pos, index, p, mode, rewards).select(*_BEAM))
        done = done.unionByName(beam.where(F.col("n") == pos))
    return finish(done, p.k)


def optimal(queries: DataFrame, index: Index, p: RewriteParams = RewriteParams(), **options) -> DataFrame:
    """The best rewrite of each query."""
    return top_k(queries, index, p.but(k=1), **options)


def identity(queries: DataFrame) -> DataFrame:
    """No rewriting: every keyword is a segment."""
    words = query_tokens(queries).groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("pos", "q"))).alias("w"))
    text = F.array_join(F.transform("w", lambda x: x["q"]), "/")
    return words.select("query_id", F.lit(1).alias("rank"), text.alias("rewrite"), segments_of(text).alias("segments"), *[F.lit(0.0).alias(c) for c in ("log_pq", "log_ps", "log_r", "score")])


def with_fallback(rewrites: DataFrame, queries: DataFrame) -> DataFrame:
    """Rewrites, and the query as it is where there is none."""
    rest = identity(queries).join(rewrites.select("query_id").distinct(), "query_id", "left_anti")
    return rewrites.unionByName(rest)


def _grouped(cands: DataFrame, counts: DataFrame, index: Index, p: RewriteParams, mode: str, rewards: tuple[Reward, ...], keyed: bool) -> DataFrame:
    """The loop inside one task a query: candidates are cogrouped with the counts that the query may need."""
    ship(cands.sparkSession)
    total = index.vocabulary.agg(F.sum("cnt")).first()[0] or 0

    def seg(ws):
        return " ".join(sorted(ws))

    def solve(c: pd.DataFrame, t: pd.DataFrame) -> pd.DataFrame:
        table = {(x.ctx, x.token): (x.join_cnt, x.cut_cnt, x.total) for x in t.itertuples()}
        rows = []
        if len(c):
            n, qid = int(c["n"].iloc[0]), int(c["query_id"].iloc[0])
            at = {pos: list(g.itertuples()) for pos, g in c.groupby("pos")}
            beam = [(x.token, 1, x.token, x.log_p, math.log(x.cnt / total), 0.0) for x in at.get(1, [])]
            for pos in range(2, n + 1):
                states = defaultdict(list)
                for pattern, length, text, pq, ps, r in beam:
                    parts = [seg(s.split("+")) for s in pattern.split("/")]
                    opened, ctx = parts[-1], "|".join(sorted(set(parts[:-1]))) + ">" + parts[-1]
                    found = []
                    for x in at.get(pos, []):
                        if mode == "text":
                            together = table.get((seg([*opened.split(" "), x.token]), ""), (0, 0, 0))[0]
                            found.append((x, together, max(x.cnt - together, 0), total))
                        elif (ctx, x.token) in table:
                            found.append((x, *table[(ctx, x.token)]))
                    whole = None
                    if p.norm == "candidates":
                        whole = sum(x.cnt for x in at.get(pos, [])) if mode == "text" else sum(j + k for _, j, k, _ in found)
                    for x, join, cut, all_ in found:
                        for action, count in (("+", join), ("/", cut)):
                            if count > 0:
                                new_len = length + 1 if action == "+" else 1
                                longer = pattern + action + x.token
                                if longer.count("+") + longer.count("/") + 1 > p.N:
                                    longer = longer[min(i for i in (longer.find("+"), longer.find("/")) if i >= 0) + 1 :]
                                reward = sum(w.value(new_len, action, p) for w in rewards)
                                row = (longer, new_len, text + action + x.token, pq + x.log_p, ps + math.log(count / (whole or all_)), r + reward)
                                key = (longer, new_len) if keyed else longer
                                states[key].append(row)
                order = lambda b: (-round(b[3] + b[4] + b[5], 9), b[2])
                beam = [b for rows_ in states.values() for b in sorted(rows_, key=order)[: p.k]]
            rows = [(qid, n, n, b[0], b[1], b[2], b[3], b[4], b[5], b[3] + b[4] + b[5]) for b in beam]
        return pd.DataFrame(rows, columns=_BEAM)

    schema = "query_id long, n int, pos int, pattern string, open_len int, rewrite string, log_pq double, log_ps double, log_r double, score double"
    counts = counts.select(*[F.col(c).alias(c) for c in counts.columns])
    done = cands.select(*[F.col(c).alias(c) for c in cands.columns]).groupBy("query_id").cogroup(counts.groupBy("query_id")).applyInPandas(solve, schema)
    return finish(done, p.k)


def ngram_mle(rows: DataFrame, n: int) -> DataFrame:
    """(history, token, cnt, prob) of the plain ordered n-gram model over token rows (node_id, pos, token)."""
    order = Window.partitionBy("node_id").orderBy("pos")
    history = F.concat_ws(" ", *[F.lag("token", k).over(order) for k in range(n - 1, 0, -1)])
    grams = rows.select("node_id", "pos", "token", history.alias("history")).where(F.col("pos") >= n - 1)
    counts = grams.groupBy("history", "token").agg(F.count(F.lit(1)).alias("cnt"))
    return counts.withColumn("prob", F.col("cnt") / F.sum("cnt").over(Window.partitionBy("history")))
