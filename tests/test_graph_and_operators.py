import datetime as dt

import pytest
from pyspark.sql import functions as F

from graphkw.evaluation import metrics, workloads
from graphkw.functions import sql as S
from graphkw.functions import text as X
from graphkw.operators import candidates as C
from graphkw.operators import relational as RL
from graphkw.operators import rewrite as R
from graphkw.operators import search
from graphkw.params import RewriteParams
from graphkw.plans import graph as G
from graphkw.plans import index as I
from tests.toys import graph, publications


def segs(spark, *labels):
    df = spark.createDataFrame([(str(i), x) for i, x in enumerate(labels)], "node_id string, label string")
    return {(r.seg): r.cnt for r in I.segment_counts(I.occurrences(df, 2)).collect()}


def test_segment_counts_of_odd_labels(spark):
    got = segs(spark, "a t a", "john mccarthy", "mccarthy john", None, "", "ß Ñ é", "--")
    assert got["a"] == 2 and got["t"] == 1 and got["a t"] == 2 and got["a a t"] == 1
    assert got["john mccarthy"] == 2 and got["ß ñ"] == 1 or got["ñ ß"] == 1
    df = spark.createDataFrame([("1", "x y z")], "node_id string, label string")
    assert "x z" not in {r.seg for r in I.occurrences(df, 2).collect()}
    assert "x z" in {r.seg for r in I.occurrences(df, 2, window="wide").collect()}


def test_wide_windows_are_all_choices_of_places(spark):
    from collections import Counter
    from itertools import combinations

    words = "a b a c d b".split()
    for longest in (1, 2, 3, 4):
        want = Counter(" ".join(sorted(words[p] for p in places)) for k in range(1, longest + 1) for places in combinations(range(len(words)), k) if places[-1] - places[0] < longest)
        df = spark.createDataFrame([("1", " ".join(words)), ("2", None), ("3", "")], "node_id string, label string")
        assert {r.seg: r.n for r in I.occurrences(df, longest - 1, window="wide").collect()} == dict(want)
        tight = Counter(" ".join(sorted(words[i : i + k])) for k in range(1, longest + 1) for i in range(len(words) - k + 1))
        assert {r.seg: r.n for r in I.occurrences(df, longest - 1).collect()} == dict(tight)


def test_unlinked_tokens_against_all_pairs(spark):
    g = publications(spark)
    occ = I.occurrences(g.values(), 2)
    counts = I.segment_counts(occ)
    conns = I.connections(occ, I.linked(occ, G.reach(g, 3, values_only=True), 2), 2)
    linked = {(r.prev, r.seg) for r in conns.collect()}
    words = [r.seg for r in counts.where("seg_len = 1").collect()]
    got = {r.prev: r.tokens for r in I.unlinked(counts, conns).collect()}
    assert got == {a: sum((a, b) not in linked for b in words) for a in words}
    some = spark.createDataFrame([("john",), ("nothing",)], "seg string")
    assert sorted(r.seg for r in I.invalid_pairs(counts, conns, some).collect()) == sorted(b for b in words if ("john", b) not in linked)


def test_witnesses_are_least_and_greatest(spark):
    labels = {"hub": {"l": "h"}} | {f"s{i}": {"l": "x" if i % 2 else "y"} for i in range(9)}
    g = graph(spark, labels, [("hub", f"s{i}") for i in range(9)])
    occ = I.occurrences(g.values(), 1)
    found = {(r.node_id, r.seg): sorted(r.sources) for r in G.witness(occ, g.edges, 3).collect()}
    assert found[("hub.l", "x")] == ["s1.l", "s7.l"] and found[("hub.l", "h")] == ["hub.l"]


def test_rewards_multiply(spark):
    from graphkw.operators import rewards as W

    ix, q = I.build(publications(spark)), spark.createDataFrame([(1, "john mccarthy turing award")], "query_id long, text string")
    for rewards in ((), (W.LENGTH,), (W.LENGTH, W.compactness(0.7)), (W.compactness(0.7),)):
        rows = [sorted((r.rewrite, round(r.score, 9), round(r.log_r, 9)) for r in f.collect()) for f in (R.top_k(q, ix, rewards=rewards), R.top_k(q, ix, rewards=rewards, executor="grouped"), R.exhaustive(q, ix, rewards=rewards))]
        assert rows[0] == rows[1] == rows[2] and rows[0]
        for text, _, log_r in rows[0]:
            lengths = [k for s in text.split("/") for k in range(1, s.count("+") + 2)][1:]
            want = (0.33 * sum(lengths) if W.LENGTH in rewards else 0) - (0.7 * text.count("/") if len(rewards) and rewards[-1].name == "compactness" else 0)
            assert abs(log_r - want) < 1e-9


def test_index_of_longer_contexts(spark):
    q = spark.createDataFrame([(1, "article john mccarthy turing award")], "query_id long, text string")
    for n, d in ((1, 3), (3, 3), (2, 2), (2, 4)):
        p = RewriteParams(N=n, d=d)
        ix = I.build(publications(spark), p)
        for mode in ("text", "connected"):
            rows = [sorted((r.rewrite, round(r.score, 9)) for r in f.collect()) for f in (R.top_k(q, ix, p, mode=mode), R.top_k(q, ix, p, mode=mode, executor="grouped"), R.exhaustive(q, ix, p, mode=mode))]
            assert rows[0] == rows[1] == rows[2]


def test_an_index_for_a_workload_gives_the_same_rewrites(spark):
    q = spark.createDataFrame([(1, "article john mccarthy turing award"), (2, "tuning"), (3, "john award article")], "query_id long, text string")
    for n in (2, 3):
        p = RewriteParams(N=n)
        ix = I.build(publications(spark), p)
        cands = R.candidates_of(q, ix, p)
        small = I.build(publications(spark), p, scope=R.scope(cands, p))
        rows = [sorted((r.query_id, r.rewrite, round(r.score, 9)) for r in R.top_k(None, x, p, cands=cands).collect()) for x in (ix, small)]
        assert rows[0] == rows[1] and rows[0]
        assert small.transitions.count() <= ix.transitions.count()


def test_large_vocabularies_are_not_compared_pair_by_pair(spark, monkeypatch):
    monkeypatch.setattr(C, "BROADCAST_TOKENS", 2)
    words, vocab = spark.createDataFrame([("ab",)], "q string"), spark.createDataFrame([(c,) for c in "abc"], "token string")
    with pytest.raises(ValueError):
        C.edit_pairs(words, vocab, RewriteParams(), "none")


def test_surface(spark, tmp_path):
    from graphkw import session, sources
    from graphkw.sources import specs

    ix = I.build(publications(spark))
    session.register(spark, {"segments": ix.segments}, "kwt_")
    assert spark.sql("select count(*) from kwt_segments").first()[0] == ix.segments.count()
    I.save_bucketed(ix.segments, "gkw_bucketed_segments", "seg", 3)
    assert spark.table("gkw_bucketed_segments").count() == ix.segments.count()
    spark.sql("drop table gkw_bucketed_segments")
    q = spark.createDataFrame([(1, "john award"), (2, "turing")], "query_id long, text string")
    for fmt in ("csv", "json", "orc", "parquet"):
        q.write.format(fmt).option("header", "true").save(str(tmp_path / fmt))
        assert sorted(map(tuple, sources.read_queries(spark, str(tmp_path / fmt), fmt, "query_id long, text string").collect())) == [(1, "john award"), (2, "turing")]
    found = R.top_k(q, ix, RewriteParams(k=3))
    S.register_rewriter(spark, found)
    assert [r.rank for r in spark.sql("select * from kw_rewrite(2, 1)").collect()] == [1]
    best = {r.query_id: [x.rewrite for x in r.rows] for r in RL.best_rows(found, ["query_id"], [F.desc("score"), F.col("rewrite")], ["rewrite"], 2).collect()}
    assert best[2] == ["turing", "tuning"] and len(best[1]) <= 2
    part = specs.inferred("orders", spark.createDataFrame([], "o_orderkey long, o_custkey long, o_status string, n int"))
    assert part.keys == ("o_orderkey",) and part.texts == ("o_status",) and [c for c, _ in part.refs] == ["o_custkey"]
    assert [r.a for r in RL.having(spark.range(5).selectExpr("id % 2 as a"), ["a"], F.count(F.lit(1)).alias("n"), F.col("n") > 2).collect()] == [0]
    assert metrics.overlap(*[spark.createDataFrame([(1, ["b", "a"]), (1, ["c"])][:k], "query_id long, elements array<string>") for k in (1, 2)]).count() == 1
    assert metrics.valid_share(found, found.where("query_id = 2")).first().valid_share < 1
    times = spark.createDataFrame([(float(i),) for i in range(101)], "seconds double")
    from graphkw.evaluation import cost

    assert tuple(cost.latency_quantiles(times).first()) == (50.0, 90.0, 99.0) and cost.speedup(4, 2) == 2


def test_connections_by_pairs_and_cliques(spark):
    g = publications(spark)
    occ, reach = I.occurrences(g.values(), 2), G.reach(publications(spark), 3, values_only=True)
    held = [(r.node_id, r.seg, r.seg_len, r.n) for r in occ.collect()]
    near = {(r.a, r.b) for r in reach.collect()}
    want = {}
    for a, s, k, n in held:
        for b, t, m, w in held:
            if (a, b) in near and k + m <= 3:
                want[(t, s)] = want.get((t, s), 0) + n * w
    assert {(r.prev, r.seg): r.cnt for r in I.connections(occ, None, 2, count="pairs", reach=reach).collect()} == want
    linked = I.linked(occ, reach, 2)
    star = {(r.prev, r.seg): r.cnt for r in I.connections(occ, linked, 2).collect()}
    clique = {(r.prev, r.seg): r.cnt for r in I.connections(occ, linked, 2, shape="clique").collect()}
    assert clique == {k: v for k, v in star.items() if "|" not in k[0] or tuple(k[0].split("|")) in star}


def test_connections_need_another_node(spark):
    g = graph(spark, {"r": {"a": "x y"}, "s": {"a": "x", "b": "y"}}, [])

    def conn(d):
        occ = I.occurrences(g.values(), 2)
        return {(c.prev, c.seg): c.cnt for c in I.connections(occ, I.linked(occ, G.reach(g, d, values_only=True), 2), 2).collect()}

    assert conn(2)[("x", "y")] == 1 and ("x", "y") not in conn(1)


def test_reach_strategies_agree_on_a_chain_with_a_cycle(spark):
    g = graph(spark, {c: {"l": c} for c in "abcde"}, [("a", "b"), ("b", "c"), ("c", "d"), ("d", "e"), ("a", "c")])
    for d in (1, 2, 3, 4):
        rows = [sorted((r.a, r.b, r.hops) for r in G.reach(g, d, strategy=s).collect()) for s in ("matrix", "square", "resource")]
        assert rows[0] == rows[1] == rows[2]
    assert {(r.a, r.b): r.hops for r in G.reach(g, 4).collect()}[("a", "e")] == 3


def test_value_scope_and_resource_labels(spark):
    assert G.dangling(publications(spark)).count() == 0
    assert G.hubs(publications(spark).edges, 1).first()["degree"] == 3


@pytest.mark.parametrize("combine,want", [("min", 1.0), ("sum", 3.0), ("weighted", 1.5)])
def test_distances_combine(spark, combine, want):
    p = RewriteParams(combine=combine)
    assert spark.range(1).select(C.distance(F.lit(2.0), F.lit(1.0), p).alias("d")).first().d == want


def test_unknown_and_empty_queries_fall_back(spark):
    ix = I.build(publications(spark))
    q = spark.createDataFrame([(1, "qqqqqqqq"), (2, ""), (3, None), (4, "award"), (5, "john john")], "query_id long, text string")
    got = R.top_k(q, ix)
    assert {r.query_id for r in got.collect()} <= {4, 5}
    best = R.with_fallback(got.where("rank = 1"), q)
    assert {r.query_id: r.rewrite for r in best.collect()}[1] == "qqqqqqqq"
    assert R.top_k(q.limit(0), ix).count() == 0


def test_engines_agree_and_valid_is_found(spark):
    g = publications(spark)
    ix = I.build(g)
    rw = spark.createDataFrame([(1, 1, "article/john+mccarthy/turing+award"), (2, 1, "article/john+mccarty")], "query_id long, rank int, rewrite string").withColumn("segments", X.segments_of(F.col("rewrite")))
    m = search.match(rw, ix.occurrences)
    reach = G.reach(g, 3, values_only=True)
    a = sorted((r.query_id, tuple(r.elements), r.length) for r in search.path_join(m, reach).collect())
    assert a == sorted((r.query_id, tuple(r.elements), r.length) for r in search.expand(m, g.edges, 3).collect()) and len(a) == 1
    assert [r.query_id for r in search.is_valid(rw, ix.occurrences, reach).collect()] == [1]
    assert [r.query_id for r in I.pairwise_valid(rw, ix.occurrences, reach).collect()] == [1]
    assert search.answer_edges(search.rank(search.path_join(m, reach)), g).count() >= 5


def test_index_round_trip(spark, tmp_path):
    ix = I.build(publications(spark))
    I.save(ix, str(tmp_path / "ix"))
    again = I.load(spark, str(tmp_path / "ix"))
    for name in ("vocabulary", "segments", "transitions", "totals"):
        assert sorted(map(tuple, getattr(ix, name).collect())) == sorted(map(tuple, getattr(again, name).collect()))


def test_measures(spark):
    targets = spark.createDataFrame([(i, f"t{i}") for i in (1, 2, 3, 4)], "query_id long, target string")
    rw = spark.createDataFrame([(1, 1, "t1"), (2, 1, "x"), (2, 2, "t2"), (4, 4, "t4"), (4, 1, "y")], "query_id long, rank int, rewrite string")
    assert metrics.mrr(rw, targets).first().mrr == 0.4375
    assert [metrics.hit_at_k(rw, targets, k).first().hit for k in (1, 2, 4)] == [0.25, 0.5, 0.75]
    found = spark.createDataFrame([(1, 1, ["r1"]), (1, 2, ["r2"]), (1, 3, ["x1"])], "query_id long, rank int, elements array<string>")
    judged = spark.createDataFrame([(1, [f"r{i}"]) for i in (1, 2, 3, 4)], "query_id long, elements array<string>")
    assert abs(metrics.precision_at_k(found, judged, 3).first().precision - 2 / 3) < 1e-12 and metrics.recall_at_k(found, judged, 3).first().recall == 0.5


def test_asof_and_salt(spark):
    t = lambda m: dt.datetime(2024, 1, 1, 0, m)
    left = spark.createDataFrame([("a", t(5)), ("a", t(1)), ("b", t(9))], "k string, ts timestamp")
    right = spark.createDataFrame([("a", t(2), 1), ("a", t(5), 2)], "k string, ts timestamp, v int")
    assert sorted((r.k, r.ts.minute, r.v) for r in RL.asof(left, right, "ts", ["k"], "v").collect() if r.v) == [("a", 5, 2)]
    assert sorted((r.ts.minute, r.v) for r in RL.asof(left, right, "ts", ["k"], "v", "forward").collect() if r.v) == [(1, 1), (5, 2)]
    big = spark.range(100).selectExpr("id % 2 as k", "id as v")
    small = spark.createDataFrame([(0, "x"), (1, "y")], "k long, n string")
    assert RL.salted_join(big, small, "k", 4, spark.createDataFrame([(0,)], "k long")).groupBy("n").count().count() == 2


def test_sql_functions(spark):
    S.register_functions(spark)
    row = spark.sql("select kw_tokens('Brand#13 X') t, kw_segments('b a c', 2) s, kw_damerau('ab', 'ba') d").first()
    assert row.t == ["brand", "13", "x"] and row.s == ["b", "a", "c", "a b", "a c"] and row.d == 1


def test_random_edits_leave_short_words(spark):
    q = spark.createDataFrame([(1, "abcd widget", "x")], "query_id long, text string, target string")
    text = workloads.rand(q).first().text.split()
    assert text[0] == "abcd" and S.transposing_distance(text[1], "widget") == 1
