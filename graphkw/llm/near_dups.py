"""Near-duplicate documents by SimHash with pivot tables, and by exact set similarity what it misses (a stage of the pipeline).

Two documents are near duplicates if their SimHash fingerprints link as in operator 9, whose method finds these links, or if they
are similar. A fingerprint of 64 bits misses most pairs with a tenth of their shingles changed, so the second rule stands beside the
first. Similar: sets of five-word shingles with a Jaccard similarity of at least ``SIMILARITY``. No step before the exact one
rejects a similar pair:

* Keys are the first ``n - ceil(SIMILARITY * n) + 1`` of a set's n shingles in one order of all shingles. Two similar sets
  share one of their keys, whatever the order is. Here shingles found often in a sample of the documents come last, so
  that keys are seldom shared by chance; others stand in the order of a hash.
* A sketch counts a set's shingles in buckets, modulo 16. The circular distance of two sketches can't be larger than the number
  of shingles that only one set has; beyond (a + b) * (1 - SIMILARITY) / (1 + SIMILARITY) for sets of a and b shingles the pair
  isn't similar. Nor is it if a and b differ too much. Sketches of long sets need more buckets to tell anything; these don't
  travel with the keys but are joined with the different pairs that share one.

A spanning forest of what passes gives coarse components. Large keys, whose pairs can't all be listed, compare their rows in
their task: by the sketches that travel with the keys, or by the long ones, which are joined with these keys' rows for it. Inside a coarse component similarity is measured exactly through an inverted index of its shingles; components beyond
``PART`` documents are dealt to tasks as pairs of parts.

Groups are the components of both kinds of links. Equal texts are one node, as are equal rows. An empty table gives no rows; texts of any length are read whole. Columns may have
any names, as whole rows travel as stored blocks. Of each final component the row with the smallest doc_id stays (null doc_ids last, the first
stored row among equals). Texts without words have fingerprint zero and are one group.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkw.llm.common import discard, materialise, release
from graphkw.llm.graph import components, local_components
from graphkw.llm.simhash import WORDS as MARK_WORDS
from graphkw.llm.simhash import _pairs_within, fingerprint, linked, mix, shingle_hashes, with_pivots
from graphkw.llm.suffix_dedup import BLOCK_ROWS, LAST_ID, blocks, to_batch

WORDS, SIMILARITY, BUCKETS, PART = 5, 0.8, 64, 512
#: keys with more rows than this are worked off row by row, each against those not joined with it yet, and list no pairs
LARGE = 128
#: sets up to this size have short sketches, which travel with their keys
SHORT = 512
#: every so manieth document of a block is looked at for common shingles; at most so many are kept
SAMPLE, COMMON = 16, 65_536
_ROW = BLOCK_ROWS


def prefix_keys(hashes: np.ndarray, common: np.ndarray) -> np.ndarray:
    """The keys of a set of hashes; ``common`` is sorted and comes last in the order."""
    n = len(hashes)
    if not n:
        return hashes
    late = common[np.minimum(np.searchsorted(common, hashes), len(common) - 1)] == hashes if len(common) else np.zeros(n, bool)
    keep = n - int(np.ceil(SIMILARITY * n - 1e-9)) + 1
    return hashes[np.lexsort((mix(hashes, 11), late))[:keep]]


def sketch(hashes: np.ndarray) -> bytes:
    """Counts of a set of hashes in BUCKETS buckets, modulo 16, two a byte."""
    counts = np.bincount((mix(hashes, 7) >> np.uint64(58)).astype(np.int64), minlength=BUCKETS) & 15
    return (counts[::2] | counts[1::2] << 4).astype(np.uint8).tobytes()


def long_sketch(hashes: np.ndarray) -> bytes:
    """Counts modulo 256 in as many buckets (a power of two) as keep about eight hashes in each; halves fold into fewer buckets."""
    bits = max(6, int(np.ceil(np.log2(max(len(hashes), 1) / 8))))
    return np.bincount((mix(hashes, 7) >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits).astype(np.uint8).tobytes()


def long_may_be_similar(a: bytes, b: bytes, size_a: int, size_b: int) -> bool:
    """As ``may_be_similar``, for two long sketches."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    while len(x) > len(y):
        x = x[::2] + x[1::2]
    while len(y) > len(x):
        y = y[::2] + y[1::2]
    d = x - y
    return int(np.minimum(d, -d).sum(dtype=np.int64)) * (1 + SIMILARITY) <= (size_a + size_b) * (1 - SIMILARITY) + 1e-6


def unpack(sketches: list[bytes]) -> np.ndarray:
    raw = np.frombuffer(b"".join(sketches), np.uint8).reshape(-1, BUCKETS // 2)
    return np.concatenate((raw & 15, raw >> 4), axis=1)


def may_be_similar(a: np.ndarray, b: np.ndarray, size_a: np.ndarray, size_b: np.ndarray) -> np.ndarray:
    """False only for pairs (rows of unpacked sketches) whose sets can't be similar."""
    d = (a - b) & 15
    return np.minimum(d, 16 - d).sum(axis=1, dtype=np.int64) * (1 + SIMILARITY) <= (size_a + size_b) * (1 - SIMILARITY) + 1e-6


def common_shingles(stored: DataFrame) -> np.ndarray:
    """Sorted hashes of the shingles that most documents of a sample have; a bounded list."""

    def run(batches):
        for batch in batches:
            for blob in batch.column("blob").to_pylist():
                for t in to_batch(blob).column("text").to_pylist()[::SAMPLE]:
                    yield pa.RecordBatch.from_arrays([pa.array(np.unique(shingle_hashes(t, WORDS)).view(np.int64))], ["h"])
                release()

    counted = stored.mapInArrow(run, "h long").groupBy("h").agg(F.count(F.lit(1)).alias("n")).where("n > 2")
    rows = counted.orderBy(F.desc("n"), "h").limit(COMMON).select("h").toArrow()
    return np.sort(rows.column("h").to_numpy().astype(np.int64).view(np.uint64))


def sketches(stored: DataFrame) -> DataFrame:
    """(uid, doc_id, digest, size, mark, fp, wide, keys) of every row of the blocks; mark: SimHash fingerprint, fp: short sketch of short sets, wide: long sketch."""
    common = stored.sparkSession.sparkContext.broadcast(common_shingles(stored))

    def run(batches):
        for batch in batches:
            for block, blob in zip(batch.column("block").to_pylist(), batch.column("blob").to_pylist()):
                rows = to_batch(blob)
                digests, sizes, marks, fps, wide, keys = [], [], [], [], [], []
                for t in rows.column("text").to_pylist():
                    digests.append(hashlib.md5((t or "").encode("utf-8", "replace")).digest())
                    h = np.unique(shingle_hashes(t, WORDS))
                    sizes.append(len(h))
                    marks.append(fingerprint(shingle_hashes(t, MARK_WORDS))[0])
                    fps.append(sketch(h) if len(h) <= SHORT else b"")
                    wide.append(long_sketch(h) if len(h) > SIMILARITY * SHORT else None)
                    keys.append(prefix_keys(h, common.value).view(np.int64))
                ids = pc.fill_null(rows.column("doc_id").cast(pa.int64()), int(LAST_ID))
                ends = np.concatenate(([0], np.cumsum([len(k) for k in keys])))
                lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int64), *keys])))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(block * _ROW + np.arange(len(digests))), ids, pa.array(digests, pa.binary()), pa.array(sizes, pa.int32()), pa.array(np.array(marks, np.uint64).view(np.int64)), pa.array(fps, pa.binary()), pa.array(wide, pa.binary()), lists],
                    ["uid", "doc_id", "digest", "size", "mark", "fp", "wide", "keys"],
                )
                release()

    return stored.mapInArrow(run, "uid long, doc_id long, digest binary, size int, mark long, fp binary, wide binary, keys array<long>")


def _joined(label: np.ndarray, p: int, near: np.ndarray) -> None:
    """Gives row p's label to the components of the rows ``near``."""
    roots = np.unique(label[near])
    label[np.isin(label, roots)] = label[p]


def coarse_roots(size: np.ndarray, fp: np.ndarray) -> np.ndarray:
    """The root of every row of one large key, such that rows that may be similar have one root.

    Rows are passed by size; each is compared with the larger ones that its size allows and that don't share its root yet, so a
    group of copies costs one comparison a row, and what isn't similar isn't joined. A pair with a long set, which has no short
    sketch, counts as similar if its sizes allow it; ``long_roots`` tells these apart.
    """
    order = np.argsort(size, kind="stable")
    s, f = size[order], fp[order]
    label, ends = np.arange(len(s)), np.searchsorted(s * SIMILARITY, s + 1e-6, side="right")
    for p in range(len(s)):
        j = p + 1 + np.flatnonzero(label[p + 1 : ends[p]] != label[p])
        near = j[(s[j] > SHORT) | may_be_similar(f[p], f[j], s[p], s[j])] if len(j) else j
        if len(near):
            _joined(label, p, near)
    root = np.empty(len(s), np.int64)
    root[order] = order[label]
    return root


def long_roots(size: np.ndarray, wide: list[bytes]) -> np.ndarray:
    """As ``coarse_roots``, by long sketches and for pairs with a long set; ``size`` ascends, and so does the sketches' length."""
    n, label = len(size), np.arange(len(size))
    width = np.array([len(w) for w in wide])
    ends, shorts = np.searchsorted(size * SIMILARITY, size + 1e-6, side="right"), int(np.searchsorted(size, SHORT, side="right"))
    rows, folded = {}, {}  # by width: its first row, and the sketches; sizes that may be similar differ by one fold at most
    for w in np.unique(width).tolist():
        first = int(np.searchsorted(width, w))
        rows[w] = (first, np.frombuffer(b"".join(wide[first : int(np.searchsorted(width, w, side="right"))]), np.uint8).reshape(-1, w))
        folded[w // 2] = (first, rows[w][1][:, ::2] + rows[w][1][:, 1::2])
    for p in range(n):
        start, w = max(p + 1, shorts), int(width[p])
        j = start + np.flatnonzero(label[start : ends[p]] != label[p])
        x = rows[w][1][p - rows[w][0]]
        for own, table in ((True, rows), (False, folded)):
            i = j[(width[j] == w) == own]
            if not len(i):
                continue
            d = x - table[w][1][i - table[w][0]]
            d = np.minimum(d, -d).sum(axis=1, dtype=np.int64)
            near = i[d * (1 + SIMILARITY) <= (size[i] + size[p]) * (1 - SIMILARITY) + 1e-6]
            if len(near):
                _joined(label, p, near)
    return label


def _coarse(batches):
    """(a, b, sure): a spanning forest of the documents under each key that may be similar, and pairs with long sets to look at.

    Where a large key has long sets, ``sure`` is null, a is the key and b a document that it has, for ``_coarse_long``.
    """
    empty = np.zeros(BUCKETS // 2, np.uint8).tobytes()
    held_key, held_uid, held_size, held_fp = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, BUCKETS), np.uint8)

    def joined(key, uid, size, fp):
        starts = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1))
        sizes = np.diff(np.concatenate((starts, [len(key)])))
        root, open_, wide = np.arange(len(uid)), [np.zeros((0, 2), np.int64)], [np.zeros(0, np.int64)]
        for a, n in zip(starts[sizes > LARGE].tolist(), sizes[sizes > LARGE].tolist()):
            r = a + np.flatnonzero(size[a : a + n] <= SHORT)
            root[r] = r[coarse_roots(size[r], fp[r])]
            if len(r) < n:
                wide.append(a + np.flatnonzero(size[a : a + n] > SIMILARITY * SHORT))
        some = (sizes > 1) & (sizes <= LARGE)
        rows = np.flatnonzero(np.repeat(some, sizes))
        for i, j in _pairs_within(np.cumsum(sizes[some]) - sizes[some], sizes[some]):
            i, j = rows[i], rows[j]
            new = (root[i] != root[j]) & (np.minimum(size[i], size[j]) + 1e-6 >= SIMILARITY * np.maximum(size[i], size[j]))
            i, j = i[new], j[new]
            long = np.maximum(size[i], size[j]) > SHORT
            if long.any():
                pairs = np.sort(np.stack([uid[i[long]], uid[j[long]]], axis=1), axis=1)
                open_ = [np.unique(np.concatenate([*open_, pairs]), axis=0)]
                i, j = i[~long], j[~long]
            for s in range(0, len(i), 1 << 16):  # 64 bytes a pair
                a, b = i[s : s + (1 << 16)], j[s : s + (1 << 16)]
                near = may_be_similar(fp[a], fp[b], size[a], size[b]) & (root[a] != root[b])
                if near.any():
                    root = local_components(len(uid), root[a[near]], root[b[near]])[root]
        at = np.flatnonzero(root != np.arange(len(uid)))
        wide = np.concatenate(wide)
        a, b = np.concatenate((uid[at], open_[0][:, 0], key[wide])), np.concatenate((uid[root[at]], open_[0][:, 1], uid[wide]))
        place = np.arange(len(a))
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(place < len(at), mask=place >= len(a) - len(wide))], ["a", "b", "sure"])

    for batch in batches:
        key = np.concatenate((held_key, batch.column("key").to_numpy()))
        uid = np.concatenate((held_uid, batch.column("uid").to_numpy()))
        size = np.concatenate((held_size, batch.column("size").to_numpy()))
        fp = np.concatenate((held_fp, unpack([f or empty for f in batch.column("fp").to_pylist()])))
        cut = int(np.searchsorted(key, key[-1])) if len(key) else 0
        if cut:
            yield joined(key[:cut], uid[:cut], size[:cut], fp[:cut])
        held_key, held_uid, held_size, held_fp = key[cut:], uid[cut:], size[cut:], fp[cut:]
    if len(held_key):
        yield joined(held_key, held_uid, held_size, held_fp)
    release()


def _coarse_long(batches):
    """A spanning forest of the documents under each large key whose long sketches don't tell them apart."""
    now, uids, sizes, sketches_ = None, [], [], []

    def links():
        label, ids = long_roots(np.array(sizes, np.int64), sketches_), np.array(uids, np.int64)
        at = np.flatnonzero(label != np.arange(len(label)))
        return pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(ids[label[at]])], ["a", "b"])

    for batch in batches:
        for key, uid, size, wide in zip(*(batch.column(c).to_pylist() for c in ("key", "uid", "size", "wide"))):
            if key != now and uids:
                yield links()
                uids, sizes, sketches_ = [], [], []
            now = key
            uids.append(uid)
            sizes.append(size)
            sketches_.append(wide)
    if uids:
        yield links()
    release()


def _look(batches):
    """The pairs whose long sketches don't rule them out."""
    for batch in batches:
        rows = zip(*(batch.column(c).to_pylist() for c in ("wide_a", "wide_b", "size_a", "size_b")))
        kept = batch.filter(pa.array([long_may_be_similar(*r) for r in rows], pa.bool_()))
        yield pa.RecordBatch.from_arrays([kept.column("a"), kept.column("b")], ["a", "b"])


def _shingle_sets(batches):
    """(uid, root, parts, shingles) of the rows that a block is asked for."""
    for batch in batches:
        for block, blob, asked in zip(*(batch.column(c).to_pylist() for c in ("block", "blob", "found"))):
            asked = sorted(asked, key=lambda r: r["uid"])
            texts = to_batch(blob).column("text").take(pa.array([r["uid"] - block * _ROW for r in asked])).to_pylist()
            sets = [np.unique(shingle_hashes(t, WORDS)).tobytes() for t in texts]
            yield pa.RecordBatch.from_arrays([pa.array([r["uid"] for r in asked]), pa.array([r["root"] for r in asked]), pa.array([r["parts"] for r in asked], pa.int64()), pa.array(sets, pa.binary())], ["uid", "root", "parts", "shingles"])


def similar_forest(sets: list[np.ndarray], similarity: float = SIMILARITY) -> np.ndarray:
    """The smallest index of each set's component under Jaccard similarity, by an inverted index.

    A leader is compared with all others at once and takes the similar ones out. As 1 - Jaccard is a metric, only sets within
    twice the distance of the leader can be similar to one that it took; these are compared themselves, unless they already
    belong to it, and stay. Large groups of copies so need few comparisons, and no link is lost.
    """
    n = len(sets)
    size = np.array([len(s) for s in sets], np.int64)
    owner = np.repeat(np.arange(n), size)
    values = np.concatenate(sets) if n else np.zeros(0, np.uint64)
    _, code = np.unique(values, return_inverse=True)
    order = np.argsort(code, kind="stable")
    edges = np.searchsorted(code[order], np.arange(code.max() + 2 if len(code) else 1))
    posted = owner[order]
    at = np.cumsum(size) - size
    label = np.arange(n)

    def like(x: int) -> np.ndarray:
        """Jaccard similarity of set x with every set."""
        shared = np.zeros(n, np.int64)
        mine = code[at[x] : at[x] + size[x]]
        for s in range(0, len(mine), 256):
            shared += np.bincount(np.concatenate([posted[edges[c] : edges[c + 1]] for c in mine[s : s + 256]]), minlength=n)
        return shared / (size + size[x] - shared)

    def join(some: np.ndarray) -> None:
        roots = np.unique(label[some])
        if len(roots) > 1:
            label[np.isin(label, roots)] = roots[0]

    active = size > 0
    for p in range(n):
        if not active[p]:
            continue
        near = like(p)
        taken = active & (near >= similarity - 1e-12)
        join(taken)
        active &= ~taken
        for y in np.flatnonzero(active & (near >= 2 * similarity - 1 - 1e-9)):
            if label[y] != label[p] and (like(y)[taken] >= similarity - 1e-12).any():
                join(np.append(np.flatnonzero(taken), y))
    return label


def _exact(batches):
    """A spanning forest of the exact links of each task's documents."""
    now, uids, sets = None, [], []

    def links():
        label = similar_forest(sets)
        at = np.flatnonzero(label != np.arange(len(label)))
        ids = np.array(uids, np.int64)
        return pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(ids[label[at]])], ["a", "b"])

    for batch in batches:
        for task, uid, raw in zip(zip(*(batch.column(c).to_pylist() for c in ("root", "i", "j"))), batch.column("uid").to_pylist(), batch.column("shingles").to_pylist()):
            if task != now and uids:
                yield links()
                uids, sets = [], []
            now = task
            uids.append(uid)
            sets.append(np.frombuffer(raw, "<u8"))
    if uids:
        yield links()
    release()


def marked_alike(nodes: DataFrame) -> DataFrame:
    """(a, b): a written spanning forest of the nodes (uid, mark) whose fingerprints are equal or link, by operator 9's method."""
    marks = materialise(with_pivots(nodes.groupBy(F.col("mark").alias("fp")).agg(F.min("uid").alias("least"))))
    roots = linked(marks)
    firsts = marks.join(roots, marks["fp"] == roots["node"], "left").select(F.col("fp").alias("mark"), "least", F.coalesce("root", "fp").alias("root"))
    heads = firsts.groupBy("root").agg(F.min("least").alias("head"))
    own = nodes.select("uid", "mark").join(firsts, "mark").where("uid <> least").select(F.col("uid").alias("a"), F.col("least").alias("b"))
    alike = materialise(own.unionByName(firsts.join(heads, "root").where("least <> head").select(F.col("least").alias("a"), F.col("head").alias("b"))))
    discard(marks, roots)
    return alike


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` (all columns) without later members of near-duplicate groups."""
    stored = materialise(blocks(docs), compression="none")
    drawn = materialise(sketches(stored))
    nodes = materialise(drawn.groupBy("digest").agg(F.min("uid").alias("uid"), F.min(F.struct("doc_id", "uid")).alias("least"), F.first("size").alias("size"), F.first("mark").alias("mark"), F.first("fp").alias("fp"), F.first("wide").alias("wide"), F.first("keys").alias("keys")))
    discard(drawn)
    alike = marked_alike(nodes)
    keyed = nodes.select("uid", "size", "fp", F.explode("keys").alias("key"))
    coarse = keyed.repartition("key").sortWithinPartitions("key", "uid").mapInArrow(_coarse, "a long, b long, sure boolean")
    coarse = materialise(coarse)
    side = lambda x: nodes.where("wide is not null").select(F.col("uid").alias(x), F.col("wide").alias(f"wide_{x}"), F.col("size").alias(f"size_{x}"))
    looked = coarse.where("not sure").select("a", "b").distinct().join(side("a"), "a").join(side("b"), "b").mapInArrow(_look, "a long, b long")
    large = coarse.where("sure is null").select(F.col("a").alias("key"), F.col("b").alias("uid")).join(nodes.where("wide is not null").select("uid", "size", "wide"), "uid")
    large = large.select("key", "uid", "size", "wide").repartition("key").sortWithinPartitions("key", "size", "uid").mapInArrow(_coarse_long, "a long, b long")
    found = components(coarse.where("sure").select("a", "b").unionByName(looked).unionByName(large))
    discard(coarse)
    texts = materialise(nodes.select("uid", "least"))
    discard(nodes)
    sizes = found.groupBy("root").agg((F.ceil(F.count(F.lit(1)) / PART)).alias("parts"))
    asked = found.join(sizes, "root").select(F.floor(F.col("node") / _ROW).alias("block"), F.struct(F.col("node").alias("uid"), "root", "parts").alias("r"))
    sets = stored.hint("merge").join(asked.groupBy("block").agg(F.collect_list("r").alias("found")), "block").mapInArrow(_shingle_sets, "uid long, root long, parts long, shingles binary")
    part = F.pmod(F.xxhash64("uid"), F.col("parts"))
    tasks = sets.withColumn("_p", part).withColumn("_q", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
    tasks = tasks.select("uid", "root", F.least("_p", "_q").alias("i"), F.greatest("_p", "_q").alias("j"), "shingles")
    exact = tasks.repartition("root", "i", "j").sortWithinPartitions("root", "i", "j", "uid").mapInArrow(_exact, "a long, b long")
    groups = components(exact.unionByName(alike))
    discard(found, alike)
    rooted = texts.join(groups, F.col("uid") == F.col("node"), "left").select("least", F.coalesce("root", "uid").alias("root"))
    first = rooted.groupBy("root").agg(F.min("least").alias("kept"))
    kept = materialise(first.select(F.col("kept.uid").alias("uid")).groupBy(F.floor(F.col("uid") / _ROW).alias("block")).agg(F.collect_list("uid").alias("found")))
    discard(texts, groups)

    def rows(batches):
        for batch in batches:
            for block, blob, uids in zip(*(batch.column(c).to_pylist() for c in ("block", "blob", "found"))):
                yield to_batch(blob).take(pa.array(sorted(u - block * _ROW for u in uids)))

    return stored.hint("merge").join(kept, "block").select("block", "blob", "found").mapInArrow(rows, docs.schema)
