"""Benchmark decontamination: pairs of near words as seeds, then Smith-Waterman alignment of words (operator 3).

The best local alignment score of an item's words in a document, over the largest possible one, is the similarity; at
``SIMILARITY`` or more the passage counts as a copy, edited or not. No such passage is without seeds:

* With n words in the item, a passage that scores n or more matches m words and pays at most 2m - n for the rest. It takes
  no more than 2n words of the document.
* Of two matched words that follow each other, call the larger number of words skipped between them (in the item or in the
  document) their gap. All gaps together cost at most 2m - n. A pair of gap 0 weighs 2, of gap 1 it weighs 1: the weights of a
  passage's pairs sum up to n - 2 at least.
* Each pair starts at another word of the item. So of any s starting words, the passage's pairs weigh 2s - n at least. The
  seeds are the pairs that start at the ``s`` words whose pairs the fewest distinct item texts have, with s beyond n / 2.

Windows of 2n words whose seeds weigh enough are aligned. Items of one or two words, where one equal word is enough, are
looked up by their words. Equal item texts are one item until the result.

What is broadcast is a block of items with at most ``BLOCK_WORDS`` words or so; larger benchmarks are worked off in several
blocks. How rare a pair is only decides which seeds are used, never what is found, so blocks don't change the result. Null and
empty texts match nothing; items without words are skipped; repeated items and rows give rows of their own, and null item_ids
and doc_ids stay null. Of passages that tie, the one that ends first counts. Whole documents are read; hits far apart are
aligned apart, so a very long text costs no more than its hits. Without documents or items there are no rows (``keep_clean``
then keeps all). Only doc_id and text are read, and ``keep_clean`` passes all columns through, so names can't clash.
"""

from __future__ import annotations

import re
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm.common import materialise, table
from graphkw.llm.token_files import text_slices

SIMILARITY, BLOCK_WORDS = 0.5, 2_000_000
MATCH, MISMATCH, GAP = 2, -1, 1
_WORDS = re.compile(r"\w+")


def words(text: str | None) -> list[str]:
    return _WORDS.findall((text or "").lower())


def starts_used(n: np.ndarray) -> np.ndarray:
    """How many starting words of items of ``n`` words give seeds; beyond n / 2, so that a passage has some."""
    return np.minimum(n - 1, np.maximum(n // 2 + 1, -(-3 * n // 4)))


def _distinct(first: np.ndarray, second: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, ...]:
    """Distinct pairs in order, each with its largest weight."""
    weight = np.ones(len(first), np.int64) if weight is None else weight
    order = np.lexsort((-weight, second, first))
    first, second, weight = first[order], second[order], weight[order]
    new = np.append(True, (first[1:] != first[:-1]) | (second[1:] != second[:-1]))[: len(first)]
    return first[new], second[new], weight[new]


class Seeds:
    """The seeds of a block of items, ready to scan texts with."""

    def __init__(self, items: list[tuple[int, str]]):
        same: dict[tuple[str, ...], list[int]] = {}
        for i, t in items:
            if w := tuple(words(t)):
                same.setdefault(w, []).append(i)
        self.vocabulary = {w: k for k, w in enumerate(sorted(set(chain.from_iterable(same))), 1)}
        self.base = len(self.vocabulary) + 1
        #: item ids and words of each distinct text
        self.items = [(i, np.array([self.vocabulary[w] for w in ws], np.int64)) for ws, i in same.items()]
        self.span = 2 * np.array([len(g) for _, g in self.items], np.int64)
        n = np.array([len(g) for _, g in self.items], np.int64)
        used = np.where(n > 2, starts_used(n), n)
        self.need = np.where(n > 2, 2 * used - n, 1)
        flat = np.concatenate([np.zeros(0, np.int64), *(g for _, g in self.items)])
        of = np.repeat(np.arange(len(n)), n)
        place = np.arange(len(flat)) - np.repeat(np.cumsum(n) - n, n)
        near = np.zeros((2, len(flat)), np.int64)  # the pair of each word with the next, and with the next but one
        for skip in (1, 2):
            near[skip - 1, :-skip] = np.where(of[:-skip] == of[skip:], flat[:-skip] * self.base + flat[skip:], 0)
        key, spread = np.unique(_distinct(near.ravel(), np.tile(of, 2))[0], return_counts=True)
        rarity = spread[np.searchsorted(key, near)].sum(axis=0) if len(flat) else place
        order = np.lexsort((place, rarity, place == n[of] - 1, of))
        seed = np.zeros(len(flat), bool)
        seed[order] = place < used[of]
        short = n[of] <= 2
        near[0, short], near[1, short] = flat[short], 0
        key, of, weight = near[:, seed].ravel(), np.tile(of[seed], 2), np.repeat((2, 1), seed.sum())
        key, self.of, self.weight = _distinct(key[key > 0], of[key > 0], weight[key > 0])
        #: sorted keys, and for each the first of its items, with the weight of adjacent words
        self.keys, first = np.unique(key, return_index=True)
        self.first = np.append(first, len(key))

    def hits(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(item number, place in the text, weight) of seeds, by item and place; each place once, with its largest weight."""
        found = []
        for skip in range(int(self.keys[0] >= self.base), 3):  # a word alone (keys below base), the next word, the next but one
            keys = ids if not skip else np.where((ids[:-skip] > 0) & (ids[skip:] > 0), ids[:-skip] * self.base + ids[skip:], 0)
            at = np.flatnonzero(keys)
            slot = np.searchsorted(self.keys, keys[at])
            equal = self.keys[np.minimum(slot, len(self.keys) - 1)] == keys[at]
            at, slot = at[equal], slot[equal]
            many = self.first[slot + 1] - self.first[slot]
            rows = np.repeat(self.first[slot] - np.cumsum(many) + many, many) + np.arange(many.sum())
            found.append((self.of[rows], np.repeat(at, many), np.minimum(self.weight[rows], 2 if skip < 2 else 1)))
        item, place, weight = (np.concatenate(c) for c in zip(*found))
        return _distinct(item, place, weight)

    def regions(self, ids: np.ndarray) -> list[tuple[int, int, int]]:
        """(item number, from, to): parts of the text that hold every passage which reaches SIMILARITY."""
        if not len(self.keys) or not len(ids):
            return []
        item, place, weight = self.hits(ids)
        if not len(item):
            return []
        line = item * (len(ids) + int(self.span.max()) + 1) + place
        total = np.append(0, np.cumsum(weight))
        end = np.searchsorted(line, line + self.span[item], "left")
        out: list[tuple[int, int, int]] = []
        for x in np.flatnonzero(total[end] - total[:-1] >= self.need[item]):
            k, span = int(item[x]), int(self.span[item[x]])
            a, b = max(0, int(place[x]) - span), min(len(ids), int(place[x]) + span)
            if out and out[-1][0] == k and a <= out[-1][2]:
                out[-1] = (k, min(a, out[-1][1]), max(b, out[-1][2]))
            else:
                out.append((k, a, b))
        return out

    def scan(self, text: str | None) -> list[tuple[int, float, int, int]]:
        """(item id, similarity, first word, words) of each aligned passage that reaches SIMILARITY; passages of an item don't overlap."""
        ws = words(text)
        ids = np.fromiter(map(self.vocabulary.get, ws, repeat(0)), np.int64, len(ws))
        out = []
        for k, a, b in self.regions(ids):
            same, goal = self.items[k]
            n = len(goal)
            parts = [(a, b)]
            while parts:
                a, b = parts.pop()
                if b - a > 18 * n + 64:  # very many hits in overlapping parts; what the cut leaves on its right comes again
                    found = best_passage(goal, ids[a : a + 18 * n + 64])
                    cut = a + (found[2] if found else 16 * n + 64)
                    parts.append((cut, b))
                    rest = [(a, a + found[1])] if found else []
                elif found := best_passage(goal, ids[a:b]):
                    rest = [(a, a + found[1]), (a + found[2], b)]
                if not found:
                    continue
                out += [(i, found[0] / (MATCH * n), a + found[1], found[2] - found[1]) for i in same]
                parts += [r for r in rest if 2 * (r[1] - r[0]) >= n]
        return out


def best_passage(goal: np.ndarray, part: np.ndarray) -> tuple[int, int, int] | None:
    """(score, start, end) of the best alignment in ``part``, if it reaches SIMILARITY."""
    score, end = align(goal, part)
    if score < SIMILARITY * MATCH * len(goal):
        return None
    return score, end - align(goal[::-1], part[:end][::-1])[1], end


def align(goal: np.ndarray, part: np.ndarray) -> tuple[int, int]:
    """(best local alignment score, its end in ``part``), row by row over ``goal``."""
    slope = GAP * np.arange(len(part) + 1)
    row = np.zeros(len(part) + 1, np.int64)
    best, end = 0, 0
    for g in goal:
        new = np.maximum(row - GAP, 0)
        np.maximum(new[1:], row[:-1] + np.where(part == g, MATCH, MISMATCH), out=new[1:])
        row = np.maximum.accumulate(new + slope) - slope
        at = int(np.argmax(row))
        if row[at] > best:
            best, end = int(row[at]), at
    return best, end


def blocks(benchmark: DataFrame, block_words: int = BLOCK_WORDS):
    """Seeds of the whole benchmark, a bounded block of items at a time."""
    sized = benchmark.where(F.col("text").isNotNull()).select("item_id", "text")
    total = sized.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-total // (4 * block_words)))
    for b in range(n):
        rows = sized.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == b).collect()  # at most a block's items
        yield Seeds(sorted(((r.item_id, r.text) for r in rows), key=lambda r: (r[0] is not None, r[0] or 0, r[1])))


def passages(docs: DataFrame, benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """(doc_id, item_id, similarity, first_word, n_words) of every copied passage."""
    found = None
    for seeds in blocks(benchmark, block_words):
        shared = docs.sparkSession.sparkContext.broadcast(seeds)

        def run(batches, shared=shared):
            for text, doc in text_slices(batches, "doc_id"):
                rows = [(d, *r) for d, t in zip(doc.to_pylist(), text.to_pylist()) for r in shared.value.scan(t)]
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows) if rows else [()] * 5, kinds)], ["doc_id", "item_id", "similarity", "first_word", "n_words"])

        part = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, item_id long, similarity double, first_word long, n_words long")
        found = part if found is None else found.unionByName(part)
    return found


def keep_clean(docs: DataFrame, benchmark: DataFrame, block_words: int = BLOCK_WORDS) -> DataFrame:
    """The rows of ``docs`` (all columns) without any copied passage; decided in place, without a join.

    Between two blocks of items what is left is written, so that workers hold one block at a time.
    """
    kept = None
    for seeds in blocks(benchmark, block_words):
        if kept is not None:
            docs = materialise(kept)
        shared = docs.sparkSession.sparkContext.broadcast(seeds)

        def run(batches, shared=shared):
            for batch in batches:
                keep = [not shared.value.scan(t) for (text,) in text_slices([batch]) for t in text.to_pylist()]
                yield batch.filter(pa.array(keep, pa.bool_()))

        kept = docs.mapInArrow(run, docs.schema)
    return kept


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each document and item: its best passage."""
    found = passages(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.groupBy("doc_id", "item_id").agg(F.max("similarity").alias("similarity"), F.count(F.lit(1)).alias("passages"))
