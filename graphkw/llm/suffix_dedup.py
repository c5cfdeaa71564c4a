"""Exact substring deduplication with longest-previous-factor arrays (operator 2).

Every byte of a text that lies in a string of ``length`` bytes which also starts in a document with a smaller doc_id goes;
the first copy stays. Work is spread so that equal windows of ``length`` bytes always meet:

1. In each window the 16-byte string with the smallest hash (the leftmost of equals) is its anchor, which depends on the
   window's bytes alone. Neighbouring windows with one anchor are a run; a run's context is all bytes of its windows. Strings
   that a sample shows to be anchors of very many different contexts are passed over, so that no bucket gets them all.
2. Runs go to buckets by their anchor's hash. Equal contexts are one string there: its later copies go, the first stands for
   all. Runs whose anchor has different contexts remain, and only these send their bytes.
3. Per bucket the windows of the remaining contexts are put into suffix order, with the common prefix lengths of neighbours.
   The previous and next positions with a smaller document give each suffix its longest previous factor; a window whose
   factor reaches ``length`` goes.
4. The removed windows come back to their blocks of documents and are merged to spans.

Blocks of documents are compressed record batches, written once. Inside a block equal runs are merged before anything is
shuffled, so a passage that a third of all documents share sends one run a block. Null texts count as empty; a null doc_id
counts as larger than any other; documents with one doc_id, and so repeated rows, never remove each other's text; texts shorter
than ``length`` are left as they are. Of suffixes that tie the order doesn't matter, as only smaller doc_ids count. Whole texts
are read, of any length. An empty table gives no rows. Whole rows travel as stored blocks, so columns may have any names.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm.common import materialise, release, slices, table

LENGTH, GRAM, BLOCK_BYTES, BLOCK_ROWS, BUCKET_BYTES, CHUNK = 50, 16, 4 << 20, 1 << 16, 4 << 20, 1 << 20
#: windows that are sorted at once
WINDOWS = 400_000
LAST_ID = np.iinfo(np.int64).max
_POSITION, _NONE = np.uint64((1 << 24) - 1), np.uint64((1 << 64) - 1)
#: every so manieth block is looked at for strings that would be anchors of more than so many different contexts in all
SAMPLE_BLOCKS, HOT_CONTEXTS = 64, 100_000


def squeeze(*arrays: np.ndarray) -> bytes:
    """Arrays of one length as one compressed string; integers of 64 bits as differences."""
    parts = [(np.diff(a, prepend=0) if a.dtype == np.int64 else a).tobytes() for a in arrays]
    return zstandard.compress(b"".join(parts), 3)


def unsqueeze(data: bytes, *kinds: str) -> list[np.ndarray]:
    raw, widths = zstandard.decompress(data), [np.dtype(k).itemsize for k in kinds]
    n, at, out = len(raw) // sum(widths), 0, []
    for k, w in zip(kinds, widths):
        a = np.frombuffer(raw, k, n, at)
        out.append(np.cumsum(a) if k == "<i8" else a)
        at += n * w
    return out


def to_batch(blob: bytes) -> pa.RecordBatch:
    return pa.ipc.open_stream(zstandard.decompress(blob)).read_next_batch()


def text_bytes(batch: pa.RecordBatch) -> tuple[bytes, np.ndarray, np.ndarray]:
    """(all texts' bytes, their offsets, doc_ids with null as the largest)."""
    text = pc.fill_null(batch.column("text"), "")
    at = np.concatenate(([0], np.cumsum(pc.binary_length(text).to_numpy().astype(np.int64))))
    doc = pc.fill_null(batch.column("doc_id").cast(pa.int64()), int(LAST_ID)).to_numpy()
    return b"".join(t.as_buffer() for t in text if len(t.as_buffer())), at, doc


def blocks(docs: DataFrame) -> DataFrame:
    """(block, blob): record batches of whole rows, each in ascending doc_id, at most BLOCK_BYTES of text (or one row) and BLOCK_ROWS rows."""

    def run(batches):
        block = TaskContext.get().partitionId() << 24
        for batch in batches:
            batch = batch.take(pc.sort_indices(batch.column("doc_id"), null_placement="at_end"))
            sizes = (pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy().astype(np.int64) + BLOCK_BYTES // BLOCK_ROWS).tolist()
            for a, b in slices(sizes, BLOCK_BYTES):
                sink = pa.BufferOutputStream()
                part = pa.RecordBatch.from_struct_array(pa.concat_arrays([batch.slice(a, b - a).to_struct_array()]))
                with pa.ipc.new_stream(sink, part.schema) as out:
                    out.write_batch(part)
                yield pa.RecordBatch.from_arrays([pa.array([block], pa.int64()), pa.array([zstandard.compress(sink.getvalue(), 3)], pa.binary())], ["block", "blob"])
                block += 1

    return docs.mapInArrow(run, "block long, blob binary")


def runs(data: bytes, at: np.ndarray, length: int, hot: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document's place, first byte, bytes of the context, anchor hash) of every run.

    Strings whose hash is in the sorted ``hot`` are no anchors; a window without any other is a run by itself, under its own hash.
    """
    doc_of, first, size, key = [], [], [], []
    width = length - GRAM + 1
    for c in range(0, max(len(data) - length + 1, 0), CHUNK):
        part = data[c : c + CHUNK + length] + bytes(16)
        n = len(part) - 16
        x = np.ndarray(n, "<u8", part, strides=(1,))
        y = np.ndarray(n, "<u8", part, 8, strides=(1,))
        with np.errstate(over="ignore"):
            h = x * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(32)
            h += y
            h *= np.uint64(0xD6E8FEB86659FD93)
            h ^= h >> np.uint64(29)
            h *= np.uint64(0xBF58476D1CE4E5B9)
            h ^= h >> np.uint64(32)
        if hot is not None and len(hot):
            h[hot[np.minimum(np.searchsorted(hot, h), len(hot) - 1)] == h] = _NONE
        least = (h & ~_POSITION) | np.arange(n, dtype=np.uint64)
        span = 1
        while span * 2 <= width:
            least = np.minimum(least[:-span], least[span:])
            span *= 2
        if span < width:
            least = np.minimum(least[: len(least) - (width - span)], least[width - span :])
        anchor = (least & _POSITION).astype(np.int64)
        starts = np.arange(c, min(c + CHUNK, len(data) - length + 1))
        doc = np.searchsorted(at, starts, side="right") - 1
        inside = starts + length <= at[doc + 1]
        starts, doc = starts[inside], doc[inside]
        if not len(starts):
            continue
        own = anchor[starts - c]
        key_of = h[own]
        bare = np.flatnonzero(key_of == _NONE) if hot is not None and len(hot) else ()
        new = np.concatenate(([True], (np.diff(own) != 0) | (np.diff(doc) != 0)))
        if len(bare):
            digest = xxhash.xxh3_64_intdigest
            own = own.copy()
            key_of[bare] = [digest(data[s : s + length]) for s in starts[bare].tolist()]
            new[bare] = True
            new[bare[bare + 1 < len(new)] + 1] = True
        a = np.flatnonzero(new)
        last = np.concatenate((a[1:], [len(starts)])) - 1
        doc_of.append(doc[a])
        first.append(starts[a])
        size.append(starts[last] - starts[a] + length)
        key.append(key_of[a])
    if not first:
        none = np.zeros(0, np.int64)
        return none, none, none, none.astype(np.uint64)
    return tuple(np.concatenate(c) for c in (doc_of, first, size, key))


def hot_anchors(stored: DataFrame, length: int, sample: int = SAMPLE_BLOCKS, most: int = HOT_CONTEXTS) -> np.ndarray:
    """Sorted hashes of strings that very many different contexts would have as their anchor, from a sample of the blocks.

    At most (runs of the corpus) / ``most`` of them. Which ones are found decides where windows meet, never which windows go.
    """

    def run(batches):
        for batch in batches:
            for blob in batch.column("blob").to_pylist():
                data, at, _ = text_bytes(to_batch(blob))
                _, first, size, key = runs(data, at, length)
                digest = xxhash.xxh3_64_intdigest
                context = np.array([digest(data[a:b]) for a, b in zip(first.tolist(), (first + size).tolist())], np.uint64)
                order = np.lexsort((context, key))
                k, c = key[order], context[order]
                new = np.concatenate(([True], (np.diff(k) != 0) | (np.diff(c) != 0))) if len(k) else np.zeros(0, bool)
                keys, n = np.unique(k[new], return_counts=True)
                some = n > 1
                yield pa.RecordBatch.from_arrays([pa.array(keys[some].view(np.int64)), pa.array(n[some], pa.int64())], ["key", "n"])
                release()

    counted = stored.where(F.pmod(F.xxhash64("block"), F.lit(sample)) == 0).select("blob").mapInArrow(run, "key long, n long").groupBy("key").agg(F.sum("n").alias("n"))
    found = counted.where(F.col("n") > most / sample).select("key").toArrow().column("key").to_numpy()
    return np.sort(found.astype(np.int64).view(np.uint64))


def _send_runs(length: int, buckets: int, hot):
    def run(batches):
        for batch in batches:
            for block, blob in zip(batch.column("block").to_pylist(), batch.column("blob").to_pylist()):
                data, at, ids = text_bytes(to_batch(blob))
                doc, first, size, key = runs(data, at, length, hot.value)
                digest = xxhash.xxh3_64_intdigest
                context = np.array([digest(data[a:b]) for a, b in zip(first.tolist(), (first + size).tolist())], np.uint64)
                own = ids[doc]
                order = np.lexsort((np.arange(len(key)), context, key))
                k, c, o = key[order], context[order], own[order]
                new = np.concatenate(([True], (np.diff(k) != 0) | (np.diff(c) != 0))) if len(k) else np.zeros(0, bool)
                head = np.maximum.accumulate(np.where(new, np.arange(len(k)), 0))
                later = np.zeros(len(k), bool)
                later[order] = o > o[head]  # an equal run of an earlier document stands in this very block
                out = [(-1, block, squeeze(first[later], size[later].astype("<u2")))] if later.any() else []
                keep = np.flatnonzero(~later)
                to = (key[keep] % np.uint64(buckets)).astype(np.int64)
                by = np.argsort(to, kind="stable")
                edges = np.searchsorted(to[by], np.arange(buckets + 1))
                for b in np.flatnonzero(np.diff(edges)):
                    r = keep[by[edges[b] : edges[b + 1]]]
                    hashes = np.concatenate((key[r], context[r])).tobytes()
                    out.append((int(b), block, len(r).to_bytes(4, "little") + hashes + squeeze(own[r], first[r], size[r].astype("<u2"))))
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out) if out else [()] * 3, (pa.int64(), pa.int64(), pa.binary()))], ["bucket", "block", "blob"])
                release()

    return run


def _grouped(batches):
    """(bucket, [(block, blob)]) from batches sorted by bucket."""
    now, held = None, []
    for batch in batches:
        for bucket, block, blob in zip(*(batch.column(c).to_pylist() for c in ("bucket", "block", "blob"))):
            if held and bucket != now:
                yield now, held
                held = []
            now = bucket
            held.append((block, blob))
    if held:
        yield now, held


def _by_block(bucket: int, kind: int, block: np.ndarray, *columns: np.ndarray):
    """Rows (block, bucket, kind, blob) of the columns, cut by block (``block`` ascends)."""
    edges = np.concatenate(([0], np.flatnonzero(np.diff(block)) + 1, [len(block)])) if len(block) else np.zeros(1, int)
    return [(int(block[a]), bucket, kind, squeeze(*(c[a:b] for c in columns))) for a, b in zip(edges[:-1], edges[1:])]


_FOUND = ["block", "bucket", "kind", "blob"]
_FOUND_KINDS = (pa.int64(), pa.int64(), pa.int32(), pa.binary())
REMOVED, ASKED = 0, 1


def _match_runs(batches):
    """Later copies of equal contexts are removed; the first copies of anchors with several contexts are asked for."""
    for bucket, held in _grouped(batches):
        if bucket == -1:
            for block, blob in held:
                yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip((block, bucket, REMOVED, blob), _FOUND_KINDS)], _FOUND)
            continue
        parts = []
        for block, blob in held:
            n = int.from_bytes(blob[:4], "little")
            own, first, size = unsqueeze(blob[4 + 16 * n :], "<i8", "<i8", "<u2")
            parts.append((np.frombuffer(blob, "<u8", n, 4), np.frombuffer(blob, "<u8", n, 4 + 8 * n), own, first, size, np.full(n, block)))
        key, context, own, first, size, block = (np.concatenate(c) for c in zip(*parts))
        order = np.lexsort((own, context, key))
        key, context, own, first, size, block = (a[order] for a in (key, context, own, first, size, block))
        new_key = np.concatenate(([True], np.diff(key) != 0))
        new = new_key | np.concatenate(([True], np.diff(context) != 0))
        place = np.arange(len(key))
        later = own > own[np.maximum.accumulate(np.where(new, place, 0))]
        group = np.cumsum(new_key) - 1
        contexts = np.bincount(group, new)[group]
        least, most = np.full(group[-1] + 1, LAST_ID), np.zeros(group[-1] + 1, np.int64) - LAST_ID
        np.minimum.at(least, group[new], own[new])
        np.maximum.at(most, group[new], own[new])
        asked = ~later & (contexts > 1) & (least < most)[group]
        rows = []
        for kind, pick in ((REMOVED, later), (ASKED, asked)):
            r = np.flatnonzero(pick)
            r = r[np.lexsort((first[r], block[r]))]
            part = [(key[r] >> np.uint64(20)).astype("<u2")] if kind == ASKED else []
            rows += _by_block(int(bucket), kind, block[r], first[r], size[r], *part)
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 4, _FOUND_KINDS)], _FOUND)
        release()


def _send_contexts(batches):
    """The bytes that buckets have asked for."""
    for batch in batches:
        for block, blob, asked in zip(*(batch.column(c).to_pylist() for c in ("block", "blob", "found"))):
            data, at, ids = text_bytes(to_batch(blob))
            out = []
            for bucket, wanted in sorted((r["bucket"], r["blob"]) for r in asked):
                first, size, part = unsqueeze(wanted, "<i8", "<u2", "<u2")
                own = ids[np.searchsorted(at, first, side="right") - 1]
                text = zstandard.compress(b"".join(data[a:b] for a, b in zip(first.tolist(), (first + size).tolist())), 3)
                head = squeeze(own, first, size, part)
                out.append((bucket, block, len(head).to_bytes(4, "little") + head + text))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out) if out else [()] * 3, (pa.int64(), pa.int64(), pa.binary()))], ["bucket", "block", "blob"])


def suffix_order(data: np.ndarray, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """(order of the suffixes at ``starts`` by their first ``length`` bytes, common prefix length with the one before)."""
    padded = np.concatenate((data, np.zeros(length + 8, np.uint8))).tobytes()
    words = -(-length // 8)
    columns = []
    for k in range(words):
        w = np.ndarray(len(data), ">u8", padded, 8 * k, strides=(1,))[starts].astype(np.uint64)
        if k == words - 1 and length % 8:
            w &= ~np.uint64((1 << (64 - 8 * (length % 8))) - 1)
        columns.append(w)
    order = np.lexsort(columns[::-1])
    common = np.zeros(len(starts), np.int64)
    same = np.ones(max(len(starts) - 1, 0), bool)
    for c in columns:
        differ = c[order][1:] ^ c[order][:-1]
        lead = np.full(len(differ), 8)
        some = differ != 0
        lead[some] = (63 - np.floor(np.log2(differ[some].astype(np.float64))).astype(np.int64).clip(0, 63)) // 8
        common[1:] += np.where(same, lead, 0)
        same &= ~some
    return order, np.minimum(common, length)


def longest_previous_factor(own: np.ndarray, common: np.ndarray, enough: int) -> np.ndarray:
    """For suffixes in suffix order: the longest prefix (up to ``enough``) shared with a suffix of a smaller document.

    The nearest smaller entry before and after each one is found by jumping along the entries already passed over; the
    common prefix length on the way is the least one crossed. A jump ends early once that falls under ``enough``.
    """
    n = len(own)
    best = np.zeros(n, np.int64)
    for way in (1, -1):
        doc = own[::way]
        step = common if way == 1 else np.concatenate((common[1:], [0]))[::-1]
        at, shared = np.arange(n) - 1, step.copy()
        live = np.flatnonzero((at >= 0) & (shared >= enough))
        live = live[doc[at[live]] >= doc[live]]
        while len(live):
            there = at[live]
            to, least = at[there].copy(), np.minimum(shared[live], shared[there])
            at[live], shared[live] = to, np.where(to >= 0, least, 0)
            live = live[(to >= 0) & (least >= enough)]
            live = live[doc[at[live]] >= doc[live]]
        found = np.where((at >= 0) & (doc[at] < doc), shared, 0)
        best = np.maximum(best, found[::way])
    return best


def _match_suffixes(length: int):
    """Windows of contexts that a window of an earlier document equals; anchors of one bucket are worked off in bounded parts."""

    def run(batches):
        for bucket, held in _grouped(batches):
            parts = []
            for block, blob in held:
                n = int.from_bytes(blob[:4], "little")
                own, first, size, part = unsqueeze(blob[4 : 4 + n], "<i8", "<i8", "<u2", "<u2")
                parts.append((own, first, size.astype(np.int64), part, np.full(len(own), block), zstandard.decompress(blob[4 + n :])))
            held.clear()
            own, first, size, part, block = (np.concatenate(c) for c in list(zip(*parts))[:5])
            data = np.frombuffer(b"".join(p[5] for p in parts), np.uint8)
            del parts
            at = np.cumsum(size) - size
            order = np.argsort(part, kind="stable")
            edges = np.flatnonzero(np.concatenate(([True], np.diff(part[order]) != 0, [True])))  # equal anchors are in one part
            total = np.append(0, np.cumsum(size[order] - length + 1))[edges]
            rows, a = [], 0
            while a < len(edges) - 1:
                b = max(a + 1, int(np.searchsorted(total, total[a] + WINDOWS, side="right")) - 1)
                r = order[edges[a] : edges[b]]
                rows += _gone(bucket, own[r], first[r], size[r], block[r], data, at[r], length)
                a = b
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows) if rows else [()] * 4, _FOUND_KINDS)], _FOUND)
            release()

    return run


def _gone(bucket: int, own, first, size, block, data: np.ndarray, at, length: int):
    """Rows of the windows to remove among these contexts."""
    windows = size - length + 1
    context = np.repeat(np.arange(len(size)), windows)
    inner = np.arange(windows.sum()) - np.repeat(np.cumsum(windows) - windows, windows)
    order, common = suffix_order(data, at[context] + inner, length)
    factor = longest_previous_factor(own[context][order], common, length)
    gone = np.zeros(len(order), bool)
    gone[order] = factor >= length
    c, i = context[gone], inner[gone]
    start = first[c] + i
    r = np.lexsort((start, block[c]))
    b, s = block[c][r], start[r]
    new = np.concatenate(([True], (np.diff(s) != 1) | (np.diff(b) != 0))) if len(s) else np.zeros(0, bool)
    head = np.flatnonzero(new)
    runs_ = np.diff(np.concatenate((head, [len(s)])))
    cut_ = [(k, min(k + 65_000, n)) for n in runs_.tolist() for k in range(0, n, 65_000)]
    if len(cut_) != len(head):  # spans are stored with two bytes
        head = np.concatenate([h + np.arange(0, n, 65_000) for h, n in zip(head.tolist(), runs_.tolist())])
        runs_ = np.array([y - x for x, y in cut_])
    return _by_block(int(bucket), REMOVED, b[head], s[head], (runs_ + length - 1).astype("<u2"))


def spans(found: list[bytes], at: np.ndarray) -> list[list[tuple[int, int]]]:
    """Maximal removed runs of every text, as (first byte, end) within it."""
    out: list[list[tuple[int, int]]] = [[] for _ in range(len(at) - 1)]
    pairs = [unsqueeze(f, "<i8", "<u2") for f in found]
    if not pairs:
        return out
    first = np.concatenate([p[0] for p in pairs])
    end = first + np.concatenate([p[1] for p in pairs]).astype(np.int64)
    order = np.argsort(first, kind="stable")
    first, end = first[order], np.maximum.accumulate(end[order])
    doc = np.searchsorted(at, first, side="right") - 1
    new = np.concatenate(([True], (first[1:] > end[:-1]) | (np.diff(doc) != 0)))
    head = np.flatnonzero(new)
    last = np.concatenate((head[1:], [len(first)])) - 1
    for d, a, b in zip(doc[head].tolist(), first[head].tolist(), end[last].tolist()):
        out[d].append((a - int(at[d]), b - int(at[d])))
    return out


def repeated_spans(docs: DataFrame, length: int = LENGTH, sample: int = SAMPLE_BLOCKS, most: int = HOT_CONTEXTS) -> tuple[DataFrame, DataFrame]:
    """(blocks, found): written blocks of documents and, per block, the list of blobs with its removed windows."""
    stored = materialise(blocks(docs), compression="none")
    total = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(8, -(-total // BUCKET_BYTES))
    hot = docs.sparkSession.sparkContext.broadcast(hot_anchors(stored, length, sample, most))
    dealt = stored.mapInArrow(_send_runs(length, buckets, hot), "bucket long, block long, blob binary")
    dealt = dealt.withColumn("_to", F.when(F.col("bucket") < 0, -1 - F.pmod("block", F.lit(buckets))).otherwise(F.col("bucket")))
    matched = materialise(dealt.repartition("_to").sortWithinPartitions("bucket", "block").drop("_to").mapInArrow(_match_runs, "block long, bucket long, kind int, blob binary"))
    asked = matched.where(F.col("kind") == ASKED).groupBy("block").agg(F.collect_list(F.struct("bucket", "blob")).alias("found"))
    contexts = stored.hint("merge").join(asked, "block").mapInArrow(_send_contexts, "bucket long, block long, blob binary")
    sorted_ = materialise(contexts.repartition("bucket").sortWithinPartitions("bucket", "block").mapInArrow(_match_suffixes(length), "block long, bucket long, kind int, blob binary"))
    gone = matched.where(F.col("kind") == REMOVED).unionByName(sorted_)
    return stored, gone.groupBy("block").agg(F.collect_list("blob").alias("found"))


def _per_block(docs: DataFrame, length: int, make, schema) -> DataFrame:
    stored, found = repeated_spans(docs, length)

    def run(batches):
        for batch in batches:
            for blob, gone in zip(batch.column("blob").to_pylist(), batch.column("found").to_pylist()):
                rows = to_batch(blob)
                data, at, _ = text_bytes(rows)
                yield make(rows, data, at, spans(gone or [], at))

    return stored.hint("merge").join(found, "block", "left").select("blob", "found").mapInArrow(run, schema)


def _rest(data: bytes, a: int, b: int, gone: list[tuple[int, int]]) -> bytes:
    cuts = [0, *(x for s in gone for x in s), b - a]
    return b"".join(data[a + i : a + j] for i, j in zip(cuts[::2], cuts[1::2]))


def summaries(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """(doc_id, n_bytes, spans, kept): the removed runs of every document and a digest of what remains."""

    def make(rows, data, at, gone):
        n = len(at) - 1
        kept = [hashlib.sha256(_rest(data, int(at[k]), int(at[k + 1]), gone[k])).hexdigest() for k in range(n)]
        where = pa.array([[{"first": a, "end": b} for a, b in g] for g in gone], pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64())])))
        return pa.RecordBatch.from_arrays([rows.column("doc_id").cast(pa.int64()), pa.array(np.diff(at)), where, pa.array(kept, pa.string())], ["doc_id", "n_bytes", "spans", "kept_sha256"])

    return _per_block(docs.select("doc_id", "text"), length, make, "doc_id long, n_bytes long, spans array<struct<first:long,end:long>>, kept_sha256 string")


def remove_repeats(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """The rows of ``docs`` (all columns) with repeated strings taken out of ``text``; characters are kept whole."""

    def make(rows, data, at, gone):
        texts = []
        for k in range(len(at) - 1):
            a, b = int(at[k]), int(at[k + 1])
            whole = []
            for i, j in gone[k]:
                while i < j and data[a + i] & 0xC0 == 0x80:  # a span begins and ends between characters
                    i += 1
                while j > i and a + j < b and data[a + j] & 0xC0 == 0x80:
                    j -= 1
                if j > i:
                    whole.append((i, j))
            texts.append(_rest(data, a, b, whole).decode("utf-8", "replace"))
        place = rows.schema.get_field_index("text")
        nulls = rows.column(place).is_null()
        text = pc.if_else(nulls, pa.scalar(None, rows.column(place).type), pa.array(texts, rows.column(place).type))
        return rows.set_column(place, rows.schema.field(place), text)

    return _per_block(docs, length, make, docs.schema)


def op2_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = summaries(table(spark, sf_dir, "documents"))
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda acc, s: acc + s["end"] - s["first"])
    return found.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), "kept_sha256")
