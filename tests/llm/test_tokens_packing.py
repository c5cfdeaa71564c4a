import zlib

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from graphkw.llm import packing, token_files
from graphkw.llm.common import shared_dir
from graphkw.llm.tokens import default_vocabulary, encoder
from tests.llm.helpers import awkward, empty


@pytest.fixture(scope="module")
def plain():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(default_vocabulary())
    return lambda x: t.encode(x or "", add_special_tokens=False).ids


_SIGNS = st.sampled_from([*" \n\tab.,'é%1　Z9_|<>", "\r", "\u2028", "n't", "'s", "<|endoftext|>", "\n\n", "…", "٣", "\x1c"])


@settings(max_examples=600, deadline=None)
@given(st.lists(st.one_of(st.none(), st.lists(_SIGNS, max_size=24).map("".join)), max_size=6))
def test_word_memory_gives_the_same_ids(plain, texts):
    ids, at = encoder(default_vocabulary()).encode(pa.array(texts, pa.string()))
    assert [ids[a:b].tolist() for a, b in zip(at, at[1:])] == [plain(t) for t in texts]


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(0, 400), st.integers(1, 10**12), min_size=1, max_size=80), st.data())
def test_code_round_trip(counts, data):
    lengths = token_files.code_lengths(counts, 401)
    assert lengths.max() <= 16 and sum(2.0 ** -int(x) for x in lengths if x) <= 1
    ids = np.array(data.draw(st.lists(st.sampled_from(sorted(counts)), max_size=300)), np.int64)
    coded, at, inner = token_files.encode_ids(ids, np.array([0, len(ids)]), token_files.canonical(lengths), lengths)
    marks = inner[:: token_files.BLOCK]
    sizes = np.array([min(token_files.BLOCK, len(ids) - k) for k in range(0, len(ids), token_files.BLOCK)], np.int64)
    assert token_files.decode_blocks(coded, marks, sizes, lengths).tolist() == ids.tolist()


def test_lengths_are_optimal_where_unlimited():
    lengths = token_files.code_lengths({0: 1, 1: 1, 2: 2, 3: 4, 4: 8}, 5)
    assert lengths.tolist() == [4, 4, 3, 2, 1]


def test_files_give_back_every_document(spark, plain):
    got = token_files.run_round_trip(awkward(spark, extra=True), default_vocabulary()).collect()
    docs = awkward(spark).collect()
    assert sorted((r.doc_id is not None, r.doc_id or 0, bytes(r.ids)) for r in got) == sorted((d.doc_id is not None, d.doc_id or 0, np.array([*plain(d.text), 0], "<u4").tobytes()) for d in docs)
    rows = sorted(got, key=lambda r: r.start)
    assert [r.start for r in rows] == np.cumsum([0, *[r.n_tokens for r in rows]])[:-1].tolist()
    assert [r.doc_id or -1 for r in rows] == sorted(r.doc_id or -1 for r in rows)
    assert token_files.run_round_trip(empty(spark), default_vocabulary()).count() == 0


def test_files_of_many_ranges_and_one_hot_doc_id(spark, plain):
    rows = [(7 if i % 3 else i, f"text number {i} of {i % 11}") for i in range(900)] + [(None, "no id")] * 40
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    enc = encoder(default_vocabulary())
    folder = shared_dir(spark)
    tokens = token_files.materialise(token_files.tokenise(docs, default_vocabulary(), 0))
    manifest = token_files.write(tokens, folder, enc.size, enc.dtype.itemsize, range_bytes=1024)
    assert manifest.agg({"docs": "max"}).first()[0] < 400
    got = sorted(token_files.with_starts(token_files.read(spark, folder, enc.size), manifest).collect(), key=lambda r: r.start)
    assert [r.start for r in got] == np.cumsum([0, *[r.n_tokens for r in got]])[:-1].tolist()
    assert [-1 if r.doc_id is None else r.doc_id for r in got] == sorted(-1 if d is None else d for d, _ in rows)
    assert sorted(bytes(r.ids) for r in got) == sorted(np.array([*plain(t), 0], "<u4").tobytes() for _, t in rows)


def test_packing_is_whole_and_gapless(spark, plain):
    rows = packing.pack_documents(awkward(spark, extra=True).repartition(5)).collect()
    want = sorted((d.doc_id or -1, zlib.crc32(np.array(([*plain(d.text), 2])[s : s + n], "<u4").tobytes())) for d in awkward(spark).collect() for s, n in packing.cut(len(plain(d.text)) + 1, 1024))
    assert sorted((r.doc_id or -1, r.ids_crc32) for r in rows) == want
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 1024
    assert len(bins) <= -(-sum(r.length for r in rows) // 1024) + 1
    assert packing.pack_documents(empty(spark)).count() == 0


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(1, 64), max_size=60))
def test_best_fit(sizes):
    bins, offsets, fill = packing.best_fit(np.array(sizes, np.int64), 64)
    assert all(f <= 64 for f in fill) and sum(fill) == sum(sizes)
    assert sum(1 for f in fill if f <= 32) <= 1


@settings(max_examples=80, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 40), min_size=1, max_size=20))
def test_plan_is_best_fit_by_counts(counts):
    fills = np.array(list(counts), np.int64)
    plan = packing.merge_plan(fills, np.array(list(counts.values()), np.int64), 64)
    items, bins = {}, {}
    for size, low, high, first, offset in plan:
        for k in range(high - low):
            assert items.setdefault((size, low + k), (first + k, offset)) == (first + k, offset)
            bins.setdefault(first + k, []).append((offset, size))
    assert sorted(items) == sorted((f, r) for f, n in counts.items() for r in range(n))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 64
    assert len(bins) == len(packing.best_fit(np.repeat(fills, list(counts.values())), 64)[2])


def test_cuts():
    sizes = np.array([1, 1023, 1024, 1025, 2048, 2049, 5000])
    doc, piece, start, length = packing.cuts(sizes, 1024)
    assert list(zip(doc, piece, start, length)) == [(d, k, s, n) for d, size in enumerate(sizes) for k, (s, n) in enumerate(packing.cut(int(size), 1024))]


def test_pack_merges_across_tasks_and_keeps_clashing_columns(spark):
    rng = np.random.default_rng(0)
    sizes = [int(x) for x in rng.integers(1, 65, 3000)]
    items = spark.createDataFrame([(i, n, "x", 7, 8, 9) for i, n in enumerate(sizes)], "i long, length long, _bin string, _from int, sequence_id int, `offset` int").repartition(20)
    rows = packing.pack(items, capacity=64, nearly_full=0.95).collect()
    assert sorted((r.i, r.length, r._bin, r._from) for r in rows) == [(i, n, "x", 7) for i, n in enumerate(sizes)]
    bins = {}
    for r in rows:
        bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 64
    assert len(bins) <= 1.04 * len(packing.best_fit(np.array(sizes), 64)[2])
