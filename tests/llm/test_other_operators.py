import hashlib

import numpy as np
import xxhash

from graphkw.llm import neighbours, sharding, warc
from graphkw.llm.common import shared_dir
from tests.llm.helpers import awkward


def test_neighbours_equal_brute_force(spark):
    rng = np.random.default_rng(3)
    x = rng.standard_normal((400, 16)).astype("float32")
    x[10:20] = x[5]
    small = rng.standard_normal((30, 5)).astype("float32")
    rows = [(int(i), [float(v) for v in r]) for i, r in enumerate(x)] + [(1000, None), (1001, [0.0] * 16), (1002, [float("nan")] * 16), (1003, [None] * 16), (1004, []), (None, [1.0] * 16)]
    rows += [(20, rows[7][1]), (20, rows[5][1]), (20, rows[20][1])] + [(2000 + i, [float(v) for v in r]) for i, r in enumerate(small)]
    df = spark.createDataFrame([(*r, 1, "c") for r in rows], "vec_id long, embedding array<float>, row int, codes string").repartition(3)
    kept = neighbours.numbered(df)
    queries = kept.where("vec_id % 20 = 0").selectExpr("row", "vec_id as query_id", "vector")
    got = {}
    for r in neighbours.search(neighbours.build(kept), queries, k=7).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    usable = [(i, np.array(v, np.float64)) for i, v in rows if i is not None and i not in range(1000, 1005)]
    hits = total = 0
    for q, found in got.items():
        want = []
        for a, (i, v) in enumerate(usable):
            if i == q:
                others = [(-float(np.add.accumulate(v * w)[-1]), j) for b, (j, w) in enumerate(usable) if b != a and len(w) == len(v)]
                want += [(r, j, -s) for r, (s, j) in enumerate(sorted(others)[:7], 1)]
        hits, total = hits + len({w[1:] for w in want} & {f[1:] for f in found}), total + len({w[1:] for w in want})
        assert sorted(r for r, _, _ in found) == sorted(r for r, _, _ in want)
    assert len(got) == 22 and hits / total >= 0.97, hits / total
    none = neighbours.numbered(df.limit(0))
    assert neighbours.search(neighbours.build(none), none.selectExpr("row", "vec_id as query_id", "vector")).count() == 0


def test_error_bounds_hold():
    rng = np.random.default_rng(4)
    for dim in (64, 100):
        x, q = rng.standard_normal((500, dim)), rng.standard_normal((20, dim))
        centre, turn = x.mean(axis=0), neighbours.rotation(dim)
        codes, norm, align = neighbours.encode(x, centre, turn)
        guess, width = neighbours.estimate(codes, norm, align, q @ centre, q, turn, 3.0)
        assert np.allclose(turn @ turn.T, np.eye(dim))
        assert np.mean(np.abs(guess - q @ x.T) <= width) > 0.98


def test_sharding(spark):
    df = spark.createDataFrame([(i, i % 3) for i in range(4000)] + [(None, 1), (5, 5), (5, 5)], "doc_id long, size int")
    rows = sharding.assign(df, "doc_id").collect()
    assert len(rows) == 4003
    by = {}
    for r in rows:
        by.setdefault(r.shard, []).append(r.slot)
        assert r.grown_shard in (r.shard, 8)
    assert sorted(by) == list(range(8)) and all(sorted(s) == list(range(len(s))) for s in by.values())
    assert max(map(len, by.values())) < 1.25 * min(map(len, by.values()))
    assert 300 < sum(r.grown_shard == 8 for r in rows) < 600
    assert sharding.assign(df.limit(0), "doc_id").count() == 0
    clash = spark.createDataFrame([(1, "a", 5, 6), (1, "a", 5, 6), (2, "b", 5, 6)], "doc_id long, _cell string, slot int, shard int")
    assert sorted((r.doc_id, r._cell, r.slot) for r in sharding.assign(clash, "doc_id").collect())[0][:2] == (1, "a")

    def draw(node, key):  # the descent by itself, with the hash computed elsewhere
        import math

        if node.shard is not None:
            return node.shard
        if len(node.children) == 1:
            return draw(node.children[0], key)
        found = []
        for c in node.children:
            h = xxhash.xxh64_intdigest(key.encode(), xxhash.xxh64_intdigest(c.name.encode(), 42))
            found.append((-math.log(((h >> 11) + 1) / (1 << 53)) / c.weight, c))
        return draw(min(found, key=lambda f: f[0])[1], key)

    for r in rows:
        key = "" if r.doc_id is None else str(r.doc_id)
        assert (r.shard, r.grown_shard) == (draw(sharding.tree(8), key), draw(sharding.tree(9, 8), key))
    assert sharding.assign(awkward(spark), "doc_id").count() == 13


def test_warc_round_trip(spark):
    long_ = "<p>" + "x" * 200 + "é</p>"
    rows = [(1, "http://a/\r\nx", long_), (2, None, long_), (3, "u", "short"), (4, "u", "short"), (5, "u", None), (6, "u", ""), (7, "u", "a\r\n\r\nb" * 60), (None, "u", "n" * 150)]
    pages = spark.createDataFrame([(*r, "d", 1) for r in rows], "page_id long, url string, html string, digest string, payload int")
    folder = shared_dir(spark)
    assert warc.write(warc.plan_captures(pages), folder) == 8
    got = warc.assemble(warc.read(spark, folder)).collect()
    assert len(got) == 8
    by = {r.metadata.fields["page-id"] if r.metadata.fields else "": r for r in got}
    assert by["2"].response.kind == "revisit" and by["2"].response.refers_to == by["1"].response.record_id
    for i, _, h in rows:
        r = by["" if i is None else str(i)].response
        if r.kind == "response":
            assert bytes(r.payload).decode() == (h or "")
        assert r.payload_digest == "sha256:" + hashlib.sha256((h or "").encode()).hexdigest()
    assert all(r.request is not None for r in got)
    assert list(warc.parse(b"junk")) == [] and list(warc.parse(warc.record("metadata", "1", "u", b"a: b", [])[:-20])) == []


def test_empty_pages(spark):
    folder = shared_dir(spark)
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    assert warc.write(warc.plan_captures(pages), folder) == 0
    assert warc.assemble(warc.with_payload_facts(warc.read(spark, folder))).count() == 0
