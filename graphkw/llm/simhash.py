"""SimHash near-duplicates with pivot distance tables (operator 9).

Fingerprint: the majority, bit by bit, of the XXH64 values of all word shingles. Each different fingerprint gets, once, a row
of distances to reference fingerprints (pivots). Fingerprints at a Hamming distance of at most ``RADIUS`` link; two such agree
on at least ``parts - RADIUS`` of ``parts`` bit groups, so every choice of that many groups is a key, and the pairs that share
some key are all that need a look. By the triangle inequality a pair whose pivot rows differ anywhere by more than the radius is
discarded, and the true distance is computed for the rest. The number of groups grows with the number of fingerprints, so
that keys stay rare, and large keys (groups of near copies) are worked off by leaders instead of pair by pair. Of a key's
links only a spanning forest leaves the task; components of fingerprints come from star contractions.

Null, empty and blank texts have fingerprint zero, which links like any other; texts of any length are read whole. Equal
fingerprints are one node, so copies, equal rows and ties never meet as pairs. A null doc_id takes no part in the smallest
doc_id of a component; repeated doc_ids are rows of their own. An empty table gives no rows. Only doc_id and text are read, so
other columns can't clash.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm.common import discard, materialise, table
from graphkw.llm.graph import components, local_components
from graphkw.llm.token_files import text_slices

WORDS, SEED, RADIUS, PIVOTS = 4, 42, 4, 24
#: keys with more fingerprints than this are worked off by leaders instead of pair by pair
LARGE = 64
#: pairs that are compared at once, and shingles whose bits are spread out at once
PAIRS_AT_ONCE, SHINGLES_AT_ONCE = 1 << 20, 1 << 16


def shingle_hashes(text: str | None, words: int, seed: int = SEED) -> np.ndarray:
    """XXH64 of every word shingle of the text (A-Z lowered), repeats included; fewer words: of all of them."""
    parts = (text or "").encode("utf-8", "replace").lower().split()
    if not parts:
        return np.zeros(0, np.uint64)
    joined = b" ".join(parts)
    n = len(parts) - words + 1
    if n < 2:
        return np.array([xxhash.xxh64_intdigest(joined, seed)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, parts), np.int64, len(parts)) + 1) - 1
    first = [0, *(ends[: n - 1] + 1).tolist()]
    digest = xxhash.xxh64_intdigest
    return np.array([digest(joined[a:b], seed) for a, b in zip(first, ends[words - 1 :].tolist())], np.uint64)


def mix(h: np.ndarray, k: int) -> np.ndarray:
    """Lane k of a hash: itself for 0, else a well mixed function of it."""
    if k == 0:
        return h
    with np.errstate(over="ignore"):
        z = h + np.uint64((0x9E3779B97F4A7C15 * k) & 0xFFFFFFFFFFFFFFFF)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


def fingerprint(hashes: np.ndarray, lanes: int = 1) -> np.ndarray:
    """``lanes`` unsigned 64-bit words; a bit is 1 if it is set in over half of the hashes."""
    counts = np.zeros((lanes, 64), np.int64)
    for a in range(0, len(hashes), SHINGLES_AT_ONCE):
        part = hashes[a : a + SHINGLES_AT_ONCE]
        for k in range(lanes):
            bits = np.unpackbits(mix(part, k).astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            counts[k] += bits.sum(axis=0, dtype=np.int32)
    return np.packbits(counts * 2 > len(hashes), axis=1, bitorder="little").view("<u8")[:, 0]


def fingerprints(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """(doc_id, fp) with fp the fingerprint as a signed long."""

    def run(batches):
        for text, doc in text_slices(batches, "doc_id"):
            fps = np.array([fingerprint(shingle_hashes(t, words))[0] for t in text.to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([doc.cast(pa.int64()), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fp long")


def pivots(n: int = PIVOTS) -> np.ndarray:
    return mix(np.arange(1, n + 1, dtype=np.uint64), 7)


def pivot_table(fps: np.ndarray) -> np.ndarray:
    """A row of distances to every pivot for each fingerprint."""
    return np.bitwise_count(fps[:, None] ^ pivots()[None, :])


def close_pairs(fps: np.ndarray, i: np.ndarray, j: np.ndarray, distances: np.ndarray, radius: int) -> np.ndarray:
    """Which of the pairs link: pivots discard, the distance itself decides on the survivors."""
    alive = np.arange(len(i))
    for p in range(distances.shape[1]):
        alive = alive[np.abs(distances[i[alive], p].astype(np.int8) - distances[j[alive], p].astype(np.int8)) <= radius]
    return alive[np.bitwise_count(fps[i[alive]] ^ fps[j[alive]]) <= radius]


def _pairs_within(starts: np.ndarray, sizes: np.ndarray):
    """Blocks of (i, j), i < j, over all pairs inside runs of rows, at most PAIRS_AT_ONCE or so at a time."""
    left = np.repeat(starts + sizes, sizes) - np.arange(sizes.sum()) - 1 if len(sizes) else np.zeros(0, np.int64)
    total = np.cumsum(left)
    a = 0
    while a < len(left):
        b = max(a + 1, int(np.searchsorted(total, (total[a - 1] if a else 0) + PAIRS_AT_ONCE, side="right")))
        n = left[a:b]
        i = np.repeat(np.arange(a, b), n)
        yield i, i + 1 + np.arange(len(i)) - np.repeat(np.cumsum(n) - n, n)
        a = b


def parts_for(n: int, radius: int = RADIUS) -> int:
    """Into how many bit groups to cut: more fingerprints need longer keys. Any number finds the same pairs."""
    parts = radius + 2
    while parts < 16 and n > 1 << (64 * (parts - radius) // parts + 2):
        parts += 1
    return parts


def star_roots(fps: np.ndarray, distances: np.ndarray, radius: int) -> np.ndarray:
    """The root of every fingerprint of a large key: a leader takes all that link with it; only those within twice the radius
    can link with what it took, are compared with that, and stay to be led by another."""
    root, active = np.arange(len(fps)), np.arange(len(fps))
    while len(active) > 1:
        p = active[0]
        far = np.abs(distances[active].astype(np.int16) - distances[p]).max(axis=1)
        near = active[far <= 2 * radius]
        d = np.bitwise_count(fps[near] ^ fps[p])
        taken, rest = near[d <= radius], near[(d > radius) & (d <= 2 * radius)]
        for a in range(0, len(rest), max(1, PAIRS_AT_ONCE // len(taken))):
            some = rest[a : a + max(1, PAIRS_AT_ONCE // len(taken))]
            i, j = np.repeat(some, len(taken)), np.tile(taken, len(some))
            ok = close_pairs(fps, i, j, distances, radius)
            taken_too = np.unique(i[ok])
            if len(taken_too):
                roots = np.unique(root[np.append(taken_too, p)])
                root[np.isin(root, roots)] = roots[0]
        roots = np.unique(root[taken])
        root[np.isin(root, roots)] = roots[0]
        active = np.setdiff1d(active, taken, assume_unique=True)
    return root


def links(nodes: DataFrame, radius: int = RADIUS, parts: int = RADIUS + 2) -> DataFrame:
    """(a, b): edges between different fingerprints of ``nodes(fp, pivots)``, a spanning forest of the links of each key."""
    edges = np.linspace(0, 64, parts + 1).astype(int)
    masks = [((1 << int(b)) - (1 << int(a))) for a, b in zip(edges[:-1], edges[1:])]
    signed = lambda m: m - (1 << 64) if m >= 1 << 63 else m
    keys = [F.xxhash64(F.lit(k), F.col("fp").bitwiseAND(F.lit(signed(sum(masks[p] for p in chosen))))) for k, chosen in enumerate(combinations(range(parts), parts - radius))]
    rows = nodes.select("fp", "pivots", F.explode(F.array(*keys)).alias("key"))

    def run(batches):
        held_key, held_fp, held_far = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros((0, PIVOTS), np.uint8)

        def joined(key, fp, far):
            sizes = np.diff(np.flatnonzero(np.concatenate(([True], np.diff(key) != 0, [True]))))
            many = np.repeat(sizes > 1, sizes)
            fp, far, sizes = fp[many].view(np.uint64), far[many], sizes[sizes > 1]
            starts = np.cumsum(sizes) - sizes
            root = np.arange(len(fp))
            for a, n in zip(starts[sizes > LARGE].tolist(), sizes[sizes > LARGE].tolist()):
                root[a : a + n] = a + star_roots(fp[a : a + n], far[a : a + n], radius)
            at = np.flatnonzero(np.repeat(sizes <= LARGE, sizes))
            small = sizes[sizes <= LARGE]
            for i, j in _pairs_within(np.cumsum(small) - small, small):
                i, j = at[i], at[j]
                new = root[i] != root[j]
                i, j = i[new], j[new]
                ok = close_pairs(fp, i, j, far, radius)
                if len(ok):
                    root = local_components(len(fp), root[i[ok]], root[j[ok]])[root]
            at = np.flatnonzero(root != np.arange(len(fp)))
            a, b = fp[at].view(np.int64), fp[root[at]].view(np.int64)
            return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

        for batch in batches:
            key = np.concatenate((held_key, batch.column("key").to_numpy()))
            fp = np.concatenate((held_fp, batch.column("fp").to_numpy()))
            far = np.concatenate((held_far, np.frombuffer(b"".join(batch.column("pivots").to_pylist()), np.uint8).reshape(-1, PIVOTS)))
            cut = int(np.searchsorted(key, key[-1])) if len(key) else 0
            if cut:
                yield joined(key[:cut], fp[:cut], far[:cut])
            held_key, held_fp, held_far = key[cut:], fp[cut:], far[cut:]
        if len(held_key):
            yield joined(held_key, held_fp, held_far)

    return rows.repartition("key").sortWithinPartitions("key", "fp").mapInArrow(run, "a long, b long")


def with_pivots(nodes: DataFrame) -> DataFrame:
    """Adds ``pivots``: the distance of each fingerprint to every pivot, a byte each."""

    def run(batches):
        for batch in batches:
            far = pivot_table(batch.column("fp").to_numpy().view(np.uint64)).astype(np.uint8)
            yield batch.append_column("pivots", pa.array([r.tobytes() for r in far], pa.binary()))

    return nodes.select("fp", "least").mapInArrow(run, "fp long, least long, pivots binary")


def linked(nodes: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(node, root) of every fingerprint of ``nodes(fp, pivots)``, each once, that links with another; a written table."""
    return components(links(nodes, radius, parts_for(nodes.count(), radius)))


def near_components(docs: DataFrame, words: int = WORDS, radius: int = RADIUS) -> DataFrame:
    """(doc_id, fp, component_id)."""
    marked = materialise(fingerprints(docs, words))
    nodes = materialise(with_pivots(marked.groupBy("fp").agg(F.min("doc_id").alias("least"))))
    roots = linked(nodes, radius)
    rooted = nodes.join(roots, nodes["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    smallest = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    found = materialise(rooted.join(smallest, "root").select("fp", "component_id"))
    discard(nodes, roots)
    return marked.join(found, "fp")


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_components(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
