"""Indexes that are formed without what hubs link, against those from all connection counts."""

from graphkw.evaluation import workloads
from graphkw.operators import candidates as C
from graphkw.operators import holistic
from graphkw.operators import rewrite as R
from graphkw.params import RewriteParams
from graphkw.plans import graph as G
from graphkw.plans import index as I
from graphkw.session import materialise

P, SF = RewriteParams(), "/root/testdata/sf0.001"


def rows(df, *columns):
    return sorted(map(tuple, df.select(*columns).collect()))


def test_transitions_and_totals_without_connection_counts(spark):
    g = G.of(spark, SF, "geo")
    occ = I.occurrences(g.values(), 2)
    near = I.linked(occ, G.reach(g, 3, strategy="resource", values_only=True), 2)
    segments = I.segment_counts(occ)
    want = I.transitions(segments, I.connections(occ, near, 2), 2)
    assert rows(I.direct_transitions(segments, occ, near, 2), "ctx", "token", "join_cnt", "cut_cnt") == rows(want, "ctx", "token", "join_cnt", "cut_cnt")
    assert rows(I.direct_totals(segments, occ, near, 2), "ctx", "total") == rows(I.context_totals(want), "ctx", "total")


def test_clique_sets_are_linked_two_by_two(spark):
    near = spark.createDataFrame([(n, p, 1) for n in ("x", "y") for p in "abcd" if (n, p) != ("y", "c")], "node_id string, p string, p_len int")
    pairs = spark.createDataFrame([("a", "b"), ("a", "c"), ("b", "c"), ("c", "d")], "p string, q string")
    got = [sorted(map(tuple, t.select("node_id", "prev").collect())) for t in I.linked_sets(near, 3, pairs)]
    assert got[1] == [("x", "a|b"), ("x", "a|c"), ("x", "b|c"), ("x", "c|d"), ("y", "a|b")]
    assert got[2] == [("x", "a|b|c")]


def test_witnesses_of_the_nodes_asked_for_only(spark):
    g = G.of(spark, SF, "geo")
    occ = I.occurrences(g.values(), 2)
    holders = occ.select("node_id").distinct()
    every = G.witness(occ, g.edges, 3).join(holders, "node_id", "left_semi")
    few = G.witness(occ, g.edges, 3, holders)
    assert rows(few, "node_id", "seg", "sources") == rows(every, "node_id", "seg", "sources")
    assert few.join(holders, "node_id", "left_anti").count() == 0


def test_an_index_for_sets_of_queries_gives_the_same_rewrites_of_fewer_counts(spark):
    g, queries = G.of(spark, SF, "geo"), workloads.clean(spark, SF)
    sets = [queries, workloads.rand(queries)]
    small, whole = R.for_workload(g, sets, P), I.build(g, P)
    assert small.transitions.count() < whole.transitions.count()
    for q in sets:
        a, b = (sorted((r.query_id, r["rank"], r.rewrite, round(r.score, 9)) for r in R.top_k(q, ix, P).collect()) for ix in (small, whole))
        assert a == b and a


def test_candidates_broadcast_no_vocabulary(spark):
    """The vocabulary's files are small, what is left of its tokens after deletions isn't: only the keywords' side is broadcast."""
    words = spark.createDataFrame([("custmer",), ("000000012",)], "q string")
    vocab = spark.createDataFrame([("customer", 3), *[(f"{i:09d}", 1) for i in range(300)]], "token string, cnt long")
    pairs = C.edit_pairs(words, vocab, RewriteParams(), "deletions")
    sides = [n for n in pairs._jdf.queryExecution().optimizedPlan().toString().split("\n") if "Join" in n]
    assert len(sides) == 1 and "leftHint=(strategy=broadcast)" in sides[0]
    assert ("custmer", "customer", 1) in {tuple(r) for r in pairs.collect()}
    many = spark.range(C.BROADCAST_WORDS + 1).selectExpr("lpad(id, 9, '0') as q")
    wide = C.edit_pairs(many, vocab, RewriteParams(), "deletions")
    assert "rightHint=(strategy=merge)" in wide._jdf.queryExecution().optimizedPlan().toString()


def test_holistic_weights_of_what_is_asked_for(spark):
    occ = spark.createDataFrame([("a", "x", 1, 2), ("b", "x", 1, 1), ("c", "y", 1, 1), ("c", "x y", 2, 1)], "node_id string, seg string, seg_len int, n long")
    whole = {r.seg: r for r in holistic.max_tfidf(occ).collect()}
    few = holistic.max_tfidf(occ, spark.createDataFrame([("x",), ("z",)], "seg string")).collect()
    assert few == [whole["x"]] and len(whole) == 3


def test_workload_index_hands_on_its_candidates(spark):
    queries, found = workloads.clean(spark, SF, count=10), []
    ix = R.for_workload(G.of(spark, SF, "geo"), [queries], P, found=found)
    columns = ("query_id", "pos", "token", "dist", "log_p")
    assert len(found) == 1 and rows(found[0], *columns) == rows(R.candidates_of(queries, ix, P), *columns) != []


def test_pairs_of_one_hub_are_not_summed(spark, monkeypatch):
    """Hubs of any size, block and number of pairs counted elsewhere give the counts of all sets of linked segments."""
    g = G.of(spark, SF, "geo")
    occ = materialise(I.occurrences(g.values(), 2))
    near = materialise(I.linked(occ, G.reach(g, 3, strategy="resource", values_only=True), 2))
    segments, sets = I.segment_counts(occ), I.linked_sets(near, 2)
    conns = I._counted(sets[0], occ, 2).unionByName(I._counted(sets[1], occ, 2))
    want = rows(conns, "prev", "prev_len", "seg", "seg_len", "cnt")
    trans = rows(I.transitions(segments, conns, 2), "ctx", "token", "join_cnt", "cut_cnt")
    totals = rows(I.context_totals(I.transitions(segments, conns, 2)), "ctx", "total")
    for hub, block, elsewhere in ((4, 3, 64), (2, 16, 1)):
        monkeypatch.setattr(I, "HUB", hub)
        monkeypatch.setattr(I, "BLOCK", block)
        monkeypatch.setattr(I, "ELSEWHERE", elsewhere)
        summed, apart = I.hub_pairs(near, occ)
        assert apart.blocks > 1 and (elsewhere < 64 or summed.count() < sets[1].count())
        assert rows(I.direct_transitions(segments, occ, near, 2), "ctx", "token", "join_cnt", "cut_cnt") == trans
        assert rows(I.direct_totals(segments, occ, near, 2), "ctx", "total") == totals
        assert rows(I.connections(occ, near, 2), "prev", "prev_len", "seg", "seg_len", "cnt") == want


def test_index_totals_are_not_summed_from_the_stored_transitions(spark, monkeypatch):
    ix = I.build(G.of(spark, SF, "geo"), P)
    assert rows(ix.totals, "ctx", "total") == rows(I.context_totals(ix.transitions), "ctx", "total")
    monkeypatch.setattr(I, "context_totals", None)
    monkeypatch.setattr(I, "HUB", 4)
    assert rows(I.build(G.of(spark, SF, "geo"), P).totals, "ctx", "total") == rows(ix.totals, "ctx", "total")


def test_a_workload_counts_only_the_linked_segments_it_asks_for(spark):
    g = G.of(spark, SF, "geo")
    asked = materialise(R.scope(R.candidates_of(workloads.rand(workloads.clean(spark, SF, count=10)), I.build(g, P, model="text"), P), P))
    occ = materialise(I.occurrences(g.values(), 2))
    near = materialise(I.linked(occ, G.reach(g, 3, strategy="resource", values_only=True), 2))
    few = materialise(I.connections(occ, near, 2, scope=asked))
    want = materialise(I.connections(occ, near, 2).join(asked, "prev", "left_semi").select(*few.columns))
    assert few.where("prev like '%|%'").count() and few.where("prev not like '%|%'").count()
    assert few.exceptAll(want).isEmpty() and want.exceptAll(few).isEmpty()
