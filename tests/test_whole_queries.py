import math

import pytest

from graphkw import queries as Q
from graphkw.params import RewriteParams


def test_log_product_takes_every_event(spark, tmp_path):
    rows = [(i, "view" if i % 2 else "buy", None if i % 7 == 0 else float(i % 50 - 2)) for i in range(3000)]
    spark.createDataFrame(rows, "event_id long, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    got = {r.event_type: r.log_product for r in Q.QUERIES["likelihood_log_product"](spark, str(tmp_path)).collect()}
    for kind in ("view", "buy"):
        assert got[kind] == pytest.approx(sum(math.log(1 + v / 1000) for _, k, v in rows if k == kind and v is not None and v >= 0), abs=1e-3)


def test_settings_are_the_defaults():
    assert Q.P == RewriteParams() and (Q.P.N, Q.P.d, Q.P.m, Q.P.k, Q.P.match_limit) == (2, 3, 10, 10, 300)
