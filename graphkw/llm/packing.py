"""Hierarchical residual packing of token pieces into sequences (operator 7).

Documents become pieces of at most ``capacity`` tokens: a longer one is cut so that only its first piece may be shorter.
Every partition packs its pieces best-fit, largest first. Bins that are nearly full are final; the others become items
themselves and go to a node of a tree that joins ``FAN_IN`` partitions, where best-fit runs again, and so on up to the root.
Bins of one fill are alike, so a node plans with their counts: at most ``capacity`` numbers, however many bins there are. The
plan sends runs of them, by rank, to runs of new bins; no node ever holds its bins, and all underfull ones take part.

Null and empty texts give one piece, the end id; texts of any length are read whole. Repeated doc_ids, equal rows and ties stay
separate pieces. An empty table gives no rows. ``pack`` keeps all columns of its items; ``sequence_id`` and ``offset`` among
them are replaced.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.llm.common import discard, materialise, table
from graphkw.llm.token_files import binaries, text_slices
from graphkw.llm.tokens import MEMORY_PIECES, default_vocabulary, encoder

CAPACITY, END_ID, FAN_IN, NEARLY_FULL = 1024, 2, 8, 0.99
#: rows and bytes that are packed at once, and parts into which the bins of one node and fill are counted
BATCH_ROWS, BATCH_BYTES, CELLS = 500_000, 64 << 20, 64
#: pieces of words that a worker remembers, and bytes of text that it encodes at once
MEMORY, SLICE_BYTES = 500_000, 2 << 20
_PIECE = "doc_id long, piece int, start long, length long, ids_crc32 long"


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces."""
    first = n % capacity or min(n, capacity)
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


def cuts(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(document, piece, start, length) of all pieces of documents with these sizes (1 at least), as ``cut`` has them."""
    many = -(-sizes // capacity)
    doc = np.repeat(np.arange(len(sizes)), many)
    piece = np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many)
    first = (sizes - 1) % capacity + 1
    start = np.where(piece == 0, 0, first[doc] + (piece - 1) * capacity)
    return doc, piece, start, np.where(piece == 0, first[doc], capacity)


def pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False, memory: int = MEMORY) -> DataFrame:
    """One row for each piece, with the ids themselves (little-endian, unsigned, 32 bits) where asked for."""

    def run(batches):
        enc = encoder(vocabulary, memory)
        for text, doc in text_slices(batches, "doc_id", limit=SLICE_BYTES, trim=True):
            ids, at = enc.encode(text)
            ids = np.insert(ids, at[1:], end_id).astype("<u4")
            at = at + np.arange(len(at))
            of, piece, start, length = cuts(np.diff(at), capacity)
            ends = np.append(0, np.cumsum(length))
            view = memoryview(ids)
            crc = [zlib.crc32(view[i:j]) for i, j in zip(ends[:-1].tolist(), ends[1:].tolist())]
            columns = [doc.cast(pa.int64()).take(pa.array(of)), pa.array(piece, pa.int32()), pa.array(start), pa.array(length), pa.array(crc, pa.int64()), *([binaries(ids, 4 * ends)] if with_ids else [])]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "piece", "start", "length", "ids_crc32", *(["ids"] if with_ids else [])])

    return docs.select("doc_id", "text").mapInArrow(run, _PIECE + (", ids binary" if with_ids else ""))


def best_fit(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bin, offset) of every item and the fill of every bin; items go largest first into the fullest bin that takes them.

    Open bins stand in stacks by the room they have left; the set of rooms is one integer's bits, so the tightest fit is
    its lowest set bit from the item's size on.
    """
    bins, offsets, fill = np.zeros(len(sizes), np.int64), np.zeros(len(sizes), np.int64), []
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms = 0
    for i in np.argsort(-sizes, kind="stable").tolist():
        size = int(sizes[i])
        fits = rooms >> size
        if fits:
            room = size + (fits & -fits).bit_length() - 1
            b = stacks[room].pop()
            if not stacks[room]:
                rooms ^= 1 << room
        else:
            room, b = capacity, len(fill)
            fill.append(0)
        bins[i], offsets[i] = b, fill[b]
        fill[b] += size
        if room > size:
            if not stacks[room - size]:
                rooms |= 1 << (room - size)
            stacks[room - size].append(b)
    return bins, offsets, np.array(fill, np.int64)


def merge_plan(fills: np.ndarray, counts: np.ndarray, capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Best fit, largest first, of ``counts`` bins of each of these fills.

    (fill, from, to, target, offset): the bins of that fill with ranks from..to-1 go into the new bins from number ``target``
    on, one each, at ``offset``. As ``best_fit`` would, a bin that has been chosen is filled up before the next.
    """
    stacks: list[list[tuple[int, int]]] = [[] for _ in range(capacity + 1)]  # of each room: runs of bins (first number, how many)
    rooms, new, plan = 0, 0, []
    for k in np.argsort(-fills, kind="stable").tolist():
        size, left, rank = int(fills[k]), int(counts[k]), 0
        while left:
            fits = rooms >> size
            if fits:
                room = size + (fits & -fits).bit_length() - 1
                first, many = stacks[room].pop()
                if not stacks[room]:
                    rooms ^= 1 << room
            else:
                room, first = capacity, new
                many = max(1, left // (capacity // size))
                new += many
            each = min(room // size, left)
            full = min(many, left // each)
            if many > full:
                if not stacks[room]:
                    rooms |= 1 << room
                stacks[room].append((first + full, many - full))
            for j in range(each):
                plan.append((size, rank, rank + full, first, capacity - room + j * size))
                rank += full
            left -= each * full
            if room > each * size:
                if not stacks[room - each * size]:
                    rooms |= 1 << (room - each * size)
                stacks[room - each * size].append((first, full))
    return plan


def _merge(open_bins: DataFrame, level: int, capacity: int) -> DataFrame:
    """(_bin, _to, _shift, _size) of the open bins (node, _bin, _size): where each goes in a bin of this level."""
    dealt = open_bins.withColumn("_cell", F.pmod(F.xxhash64("_bin"), F.lit(CELLS)).cast("int"))
    counts = materialise(dealt.groupBy("node", "_size", "_cell").agg(F.count(F.lit(1)).alias("_n")))
    before = Window.partitionBy("node", "_size").orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1)
    starts = counts.select("node", "_size", "_cell", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))

    def plan(pdf: pd.DataFrame) -> pd.DataFrame:
        rows = merge_plan(pdf["_size"].to_numpy(), pdf["_n"].to_numpy(), capacity)
        return pd.DataFrame(rows, columns=["_size", "_low", "_high", "_first", "_shift"]).assign(node=pdf["node"].iloc[0])[["node", "_size", "_low", "_high", "_first", "_shift"]]

    planned = counts.groupBy("node", "_size").agg(F.sum("_n").alias("_n")).groupBy("node").applyInPandas(plan, "node long, _size long, _low long, _high long, _first long, _shift long")
    inside = Window.partitionBy("node", "_size", "_cell").orderBy("_bin")
    ranked = dealt.withColumn("_rank", F.row_number().over(inside) - 1).join(starts, ["node", "_size", "_cell"]).withColumn("_rank", F.col("_rank") + F.col("_start"))
    moved = ranked.join(planned, ["node", "_size"]).where("_rank >= _low and _rank < _high")
    to = F.lit(level << 56) + F.shiftleft("node", 32) + F.col("_first") + F.col("_rank") - F.col("_low")
    out = materialise(moved.select("_bin", to.alias("_to"), "_shift", "_size", "node"))
    discard(counts)
    return out


def _free(name: str, taken: list[str]) -> str:
    lower = {c.lower() for c in taken}
    while name.lower() in lower:
        name = "_" + name
    return name


def pack(items: DataFrame, capacity: int = CAPACITY, size: str = "length", nearly_full: float = NEARLY_FULL) -> DataFrame:
    """Adds ``sequence_id`` and ``offset`` to every row of ``items``; sizes are between 1 and ``capacity``."""
    items = items.drop("sequence_id", "offset")
    own_bin, own_at, own_fill, there = (_free(n, items.columns) for n in ("_bin", "_at", "_fill", "_from"))

    def local(batches):
        held, rows, space = [], 0, 0
        number = TaskContext.get().partitionId() << 32

        def emit():
            nonlocal number
            frame = pa.Table.from_batches(held)
            bins, offsets, fill = best_fit(frame.column(size).to_numpy(), capacity)
            ids = bins + number
            number += len(fill)
            for c, v in ((own_bin, ids), (own_at, offsets), (own_fill, fill[bins] if len(bins) else bins)):
                frame = frame.append_column(c, pa.array(v, pa.int64()))
            return frame.combine_chunks().to_batches()

        for batch in batches:
            held.append(batch)
            rows, space = rows + batch.num_rows, space + batch.nbytes
            if rows >= BATCH_ROWS or space >= BATCH_BYTES:
                yield from emit()
                held, rows, space = [], 0, 0
        if held:
            yield from emit()

    names = [f"`{f.name}` {f.dataType.simpleString()}" for f in items.schema.fields]
    placed = materialise(items.mapInArrow(local, ", ".join([*names, *(f"`{c}` long" for c in (own_bin, own_at, own_fill))])))
    least = int(nearly_full * capacity)
    open_bins = placed.where(F.col(own_fill) < least).select(F.col(own_bin).alias("_bin"), F.col(own_fill).alias("_size")).distinct().withColumn("node", F.shiftright("_bin", 32))
    nodes = (placed.agg(F.max(F.shiftright(own_bin, 32))).first()[0] or 0) + 1
    level, steps, moves = 0, [], None
    while nodes > 1 or not level:
        level += 1
        nodes = -(-nodes // FAN_IN)
        step = _merge(open_bins.withColumn("node", F.floor(F.col("node") / FAN_IN).cast("long")), level, capacity)
        steps.append(step)
        still = step.groupBy("node", F.col("_to").alias("_bin")).agg(F.sum("_size").alias("_size"))
        open_bins = still.where(F.col("_size") < least)
        if moves is None:
            moves = step.select("_bin", "_to", "_shift")
        else:
            later = step.select(F.col("_bin").alias("_to"), F.col("_to").alias("_next"), F.col("_shift").alias("_more"))
            moves = moves.join(later, "_to", "left").select("_bin", F.coalesce("_next", "_to").alias("_to"), (F.col("_shift") + F.coalesce("_more", F.lit(0))).alias("_shift"))
    last = moves.select(F.col("_bin").alias(there), F.col("_to").alias("sequence_id"), F.col("_shift").alias("offset"))
    out = placed.join(last, placed[own_bin] == last[there], "left")
    return out.select(*items.columns, F.coalesce("sequence_id", own_bin).alias("sequence_id"), (F.col(own_at) + F.coalesce("offset", F.lit(0))).alias("offset"))


def pack_documents(docs: DataFrame, vocabulary: str | None = None, memory: int = MEMORY) -> DataFrame:
    """The pieces of all documents with their places; pieces are written first, so that no task runs two Python workers.

    ``memory``: pieces of words that a worker remembers; more save time where nothing else has filled the workers before.
    """
    made = materialise(pieces(docs, vocabulary or default_vocabulary(), memory=memory))
    out = pack(made)
    discard(made)
    return out


def op7_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"), memory=MEMORY_PIECES)
