"""The stages of corpus_pipeline.py on awkward documents, and what is left on disk."""

import os
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from graphkw.llm import decontaminate, packing, quality
from graphkw.llm.common import shared_dir
from graphkw.llm.tokens import default_vocabulary
from graphkw.session import written
from tests.llm.helpers import awkward, empty


@pytest.fixture(scope="module")
def folder(spark):
    """Awkward documents with extra columns, prose that the classifier keeps, copies, a shared passage and a benchmark copy."""
    rng = np.random.default_rng(6)
    words = [f"{a}{b}" for a in ("ri", "sto", "mo", "wa", "pe", "lu") for b in ("ver", "ne", "ring", "lks", "tal", "mi")]
    prose = lambda n: " ".join(rng.choice(words, n)) + "."
    passage, item = prose(60), prose(20)
    good = [(100 + i, prose(40) + " " + prose(30)) for i in range(80)]
    good += [(300, good[0][1]), (301, good[1][1].replace("river", "rivers", 1)), (302, passage + " " + prose(50)), (303, prose(50) + " " + passage), (304, prose(30) + " " + item + " " + prose(30))]
    bad = [(500 + i, " ".join(w.upper() + "!!!" for w in rng.choice(["buy", "now", "cheap"], 60))) for i in range(80)]
    more = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in good + bad], empty(spark).schema)
    for name in ("fp", "block", "key", "bucket", "shard", "score", "sequence_id", "uid", "_bin"):
        more = more.withColumn(name, F.lit(name))
    docs = awkward(spark, extra=True).unionByName(more)
    path = shared_dir(spark)
    docs.repartition(3).write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i, _ in good[:80]] + [(i, 0, 1) for i, _ in bad] + [(None, 1, 0), (3, None, None)], "doc_id long, quality int, toxic int").write.parquet(f"{path}/labels.parquet")
    spark.createDataFrame([(1, item), (2, None), (3, "")], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path, item, passage


def test_stages_by_hand(spark, folder):
    path, item, passage = folder
    docs = spark.read.parquet(f"{path}/documents.parquet")
    names, rows, now = docs.columns, {}, docs
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        out = shared_dir(spark)
        stage(spark, now, path).write.parquet(out)
        now = spark.read.parquet(out)
        assert now.columns == names
        rows[name] = {(r.doc_id, r.text) for r in now.collect()}
    first = {(r.doc_id, r.text) for r in docs.collect()}
    kept = {i for i, _ in rows["quality"]}
    assert rows["quality"] <= first and {100, 300, 301, 302, 303, 304} <= kept and not kept & set(range(500, 580))
    model = quality.train(docs, spark.read.parquet(f"{path}/labels.parquet"))
    scores = quality.score(docs, model).where("score >= 0.7").count()
    assert scores == len([1 for r in quality.keep_good(docs, spark.read.parquet(f"{path}/labels.parquet")).collect()])
    near = {i for i, _ in rows["near_duplicates"]}
    assert rows["near_duplicates"] <= rows["quality"] and 100 in near and not near & {300, 301} and {302, 303, 304} <= near
    texts = dict(rows["repeated_passages"])
    assert passage in texts[302] and passage not in texts[303] and len(rows["repeated_passages"]) == len(rows["near_duplicates"])
    assert not any(decontaminate.Seeds([(1, item)]).scan(t) for _, t in rows["benchmark_copies"])
    assert {i for i, _ in rows["repeated_passages"]} - {i for i, _ in rows["benchmark_copies"]} == {304}


def test_run_packs_what_the_stages_keep(spark, folder):
    from tokenizers import Tokenizer

    path, _, _ = folder
    before = written()
    rows = corpus_pipeline.run(spark, path).collect()
    now = spark.read.parquet(f"{path}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = shared_dir(spark)
        stage(spark, now, path).write.parquet(out)
        now = spark.read.parquet(out)
    plain = Tokenizer.from_file(default_vocabulary())
    want = []
    for r in now.collect():
        ids = [*plain.encode(r.text or "", add_special_tokens=False).ids, 2]
        want += [(r.doc_id, k, s, n, zlib.crc32(np.array(ids[s : s + n], "<u4").tobytes())) for k, (s, n) in enumerate(packing.cut(len(ids), 1024))]
    order = lambda x: tuple(-1 if v is None else v for v in x)
    assert sorted(((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows), key=order) == sorted(want, key=order)
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 1024
    left = [p for p in written() - before if os.path.isdir(p.removeprefix("file://"))]
    assert len(left) <= 12  # what the latest stages still read, and no more


def test_empty_tables(spark, folder):
    path = shared_dir(spark)
    empty(spark).write.parquet(f"{path}/documents.parquet")
    for name in ("labels", "benchmark"):
        spark.read.parquet(f"{folder[0]}/{name}.parquet").limit(0).write.parquet(f"{path}/{name}.parquet")
    assert corpus_pipeline.run(spark, path).count() == 0
