import math

import pytest

from graphkw.operators import holistic
from graphkw.operators import rewrite as R
from graphkw.params import RewriteParams
from graphkw.plans import index as I
from tests.toys import graph, publication_candidates, publications


@pytest.fixture(scope="module")
def indexed(spark):
    return I.build(publications(spark))


@pytest.mark.parametrize("executor", ["relational", "grouped"])
def test_text_model_prefers_unconnected_rewrites(spark, indexed, executor):
    c = publication_candidates(spark)
    got = [(r.rewrite, round(r.score, 6)) for r in R.top_k(None, indexed, RewriteParams(norm="candidates"), mode="text", executor=executor, cands=c).orderBy("rank").collect()]
    want = [("article/john+mccarty/tuning/award", 0.08432888), ("article/john+mccarthy/tuning/award", 0.03102286), ("article/john+mccarty/turing+award", 0.02157590), ("article/john+mccarthy/turing+award", 0.00793733)]
    assert [g[0] for g in got] == [w[0] for w in want]
    assert all(abs(math.exp(g[1]) - w[1]) < 1e-6 for g, w in zip(got, want))


@pytest.mark.parametrize("norm,ps", [("candidates", 1 / 11), ("vocabulary", 0.00126263)])
@pytest.mark.parametrize("executor", ["relational", "grouped"])
def test_connected_model_keeps_the_intended_rewrite_alone(spark, indexed, norm, ps, executor):
    got = R.top_k(None, indexed, RewriteParams(norm=norm), executor=executor, cands=publication_candidates(spark)).collect()
    assert [r.rewrite for r in got] == ["article/john+mccarthy/turing+award"]
    assert abs(math.exp(got[0].log_ps) - ps) < 1e-7
    if norm == "candidates":
        assert abs(math.exp(got[0].score) - 0.04762399) < 1e-7


def test_transition_shares(spark, indexed):
    rows = {(r.ctx, r.token): (r.join_cnt, r.cut_cnt) for r in indexed.transitions.collect()}
    total = {r.ctx: r.total for r in indexed.totals.collect()}
    ctx = ">john mccarthy"
    assert rows[(ctx, "turing")] == (0, 1) and total[ctx] == 3
    assert (">john mccarty", "article") not in rows


def test_exhaustive_equals_top_k(spark, indexed):
    c = publication_candidates(spark)
    for mode in ("text", "connected"):
        for n in (1, 2, 3):
            p = RewriteParams(N=n)
            ix = I.build(publications(spark), p, store=False) if n != 2 else indexed
            a = [(r.rewrite, round(r.score, 9)) for r in R.top_k(None, ix, p, mode=mode, cands=c).orderBy("rank").collect()]
            b = [(r.rewrite, round(r.score, 9)) for r in R.exhaustive(None, ix, p, mode=mode, cands=c).orderBy("rank").collect()]
            assert a == b


def test_witness_index_equals_pairs(spark, indexed):
    other = I.build(publications(spark), strategy="witness")
    assert sorted(map(tuple, other.transitions.collect())) == sorted(map(tuple, indexed.transitions.collect()))


@pytest.mark.parametrize("options", [{"order": "bottom_up"}, {"order": "incremental"}, {"order": "incremental", "early_return": True}])
def test_holistic_scores(spark, indexed, options):
    got = holistic.top_k(None, indexed, cands=publication_candidates(spark), **options).orderBy("rank").collect()
    assert got[0].rewrite == "article/john+mccarty/tuning/award" and abs(got[0].score - 7.9399) < 1e-3
    assert got[1].rewrite == "article/john/mccarty/tuning/award" and abs(got[1].score - 7.3803) < 1e-3


def test_pruning_needs_the_open_length(spark):
    g = graph(spark, {**{f"x{i}": {"l": "a b c t"} for i in range(2)}, **{f"e{i}": {"l": "e"} for i in range(5)}}, [])
    rows = [(1, 1, "a", 2), (1, 1, "e", 5), (1, 2, "b", 2), (1, 3, "c", 2), (1, 4, "t", 2)]
    c = spark.createDataFrame([(q, p, 4, t, n, 0.0, 0.0) for q, p, t, n in rows], "query_id long, pos int, n int, token string, cnt long, dist double, log_p double")
    ix = I.build(g, model="text", store=False)
    one = lambda **o: R.top_k(None, ix, RewriteParams(k=1, **o), mode="text", cands=c).first()
    assert one().rewrite == "a+b+c+t" and abs(math.exp(one().score) - 0.010919461) < 1e-8
    assert one(state_key="pattern").rewrite == "e/b+c+t"
    assert one(reward_len="capped").rewrite == "e/b+c+t" and one(reward_len="capped", state_key="pattern").rewrite == "e/b+c+t"
