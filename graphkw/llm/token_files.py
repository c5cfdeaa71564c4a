"""Token ids in binary files, coded by a canonical length-limited Huffman code (operator 5).

Pass one turns texts into ids and counts them over the whole corpus; the code lengths come from the counts by the
package-merge rule, limited to 16 bits. Pass two codes every document on its own (it starts on a byte), so coded
documents are what the range shuffle into ascending doc_id moves. Each file holds blocks of 1,024 ids that can be decoded
independently: their bit offsets are checkpoints in the file. Decoding looks 16 bits up in one table and advances all
blocks of a file side by side.

File: magic ``GKHF1\\n``; five little-endian int64 (documents, blocks, bytes of ids, width of an id, table digest); then
int64 doc_id, int64 token count per document, int64 bit offset and int32 id count per block, the coded ids. The folder's
``codes.table`` holds one length byte for each id. Null texts count as empty; a null doc_id sorts first and comes back as
null; repeated doc_ids and equal rows stay separate documents, in the order of their coded bytes' checksum. An empty table
gives a code table, no other file and no rows. Texts of any length are read whole; only doc_id and text are read, so other
columns can't clash.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.llm import files
from graphkw.llm.common import discard, materialise, release, shared_dir, slices, table
from graphkw.llm.tokens import default_vocabulary, encoder

MAX_BITS, BLOCK, FILE_BYTES, SLICE_BYTES, RANGE_BYTES = 16, 1024, 8 << 20, 4 << 20, 24 << 20
MAGIC, NO_ID = b"GKHF1\n", np.iinfo(np.int64).min


def text_slices(batches, *names, limit: int = SLICE_BYTES, trim: bool = False):
    """Record batches cut so that their texts hold at most ``limit`` bytes (a longer text comes alone).

    Freed memory is given back after each batch; with ``trim`` after each slice, for a twentieth of the time.
    """
    for batch in batches:
        text = batch.column("text").cast(pa.large_string())
        sizes = pc.fill_null(pc.binary_length(text), 0).to_pylist()
        for a, b in slices(sizes, limit):
            yield (text.slice(a, b - a).cast(pa.string()), *(batch.column(n).slice(a, b - a) for n in names))
            if trim:
                release()
        release()


def binaries(data: np.ndarray, ends: np.ndarray) -> pa.Array:
    """Consecutive parts of ``data`` as binary values; ``ends`` are the bounds in bytes, from 0."""
    return pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data))])


def flat_ids(column: pa.Array, width: int) -> np.ndarray:
    """The ids of all binary values of a column, one after the other, without a copy."""
    ends = np.frombuffer(column.buffers()[1], np.int32, len(column) + 1, 4 * column.offset)
    return np.frombuffer(column.buffers()[2], f"<u{width}", int(ends[-1] - ends[0]) // width, int(ends[0])) if len(column) and ends[-1] > ends[0] else np.zeros(0, f"<u{width}")


def tokenise(docs: DataFrame, vocabulary: str, end_id: int) -> DataFrame:
    """(doc_id, n_tokens, ids): the ids of each text and the end id, as little-endian bytes."""

    def run(batches):
        enc = encoder(vocabulary)
        for text, doc in text_slices(batches, "doc_id", limit=2 * SLICE_BYTES):
            ids, at = enc.encode(text)
            ids = np.insert(ids, at[1:], end_id)
            at = at + np.arange(len(at))
            yield pa.RecordBatch.from_arrays([doc.cast(pa.int64()), pa.array(np.diff(at)), binaries(ids, at * enc.dtype.itemsize)], ["doc_id", "n_tokens", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids binary")


def id_width(vocabulary: str) -> int:
    return encoder(vocabulary).dtype.itemsize


def count_ids(coded: DataFrame, width: int) -> dict[int, int]:
    """How often each id occurs; the result is bounded by the vocabulary."""

    def run(batches):
        total = np.zeros(1 << 16, np.int64)
        for batch in batches:
            c = np.bincount(flat_ids(batch.column("ids"), width), minlength=len(total))
            total = c + np.pad(total, (0, len(c) - len(total)))
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(total[at])], ["id", "n"])

    per_task = coded.select("ids").mapInArrow(run, "id long, n long")
    return {r.id: r.n for r in per_task.groupBy("id").agg(F.sum("n").alias("n")).collect()}


def code_lengths(counts: dict[int, int], size: int, limit: int = MAX_BITS) -> np.ndarray:
    """Optimal prefix code lengths of at most ``limit`` bits by package-merge; 0 for ids that never occur."""
    lengths = np.zeros(size, np.uint8)
    order = sorted(counts, key=lambda i: (counts[i], i))
    if len(order) > 1 << limit:
        raise ValueError(f"{len(order)} ids don't fit codes of {limit} bits")
    if len(order) < 2:
        lengths[order] = 1
        return lengths
    weights = np.array([counts[i] for i in order], np.float64)
    # chosen[k]: how many leaves each level's list has among its first entries; only counts of leaves matter, as leaves are taken in order
    levels, merged = [], None
    for _ in range(limit):
        pairs = np.zeros(0) if merged is None else (merged[: len(merged) // 2 * 2].reshape(-1, 2).sum(axis=1))
        both = np.concatenate((weights, pairs))
        at = np.argsort(both, kind="stable")
        levels.append(at < len(weights))
        merged = both[at]
    take = 2 * (len(order) - 1)
    depth = np.zeros(len(order), np.int64)
    for leaf in reversed(levels):
        n = int(leaf[:take].sum())
        depth[:n] += 1
        take = 2 * (take - n)
    lengths[order] = depth
    return lengths


def canonical(lengths: np.ndarray) -> np.ndarray:
    """Code words from lengths: shorter first, then by id."""
    used = np.flatnonzero(lengths)
    order = used[np.lexsort((used, lengths[used]))]
    size = np.int64(1) << (MAX_BITS - lengths[order].astype(np.int64))
    words = np.zeros(len(lengths), np.uint64)
    words[order] = ((np.cumsum(size) - size) >> (MAX_BITS - lengths[order].astype(np.int64))).astype(np.uint64)
    return words


def encode_ids(ids: np.ndarray, bounds: np.ndarray, words: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(coded bytes, byte offset of each document, bit offset within its document of every id)."""
    size = lengths[ids].astype(np.int64)
    ends = np.concatenate(([0], np.cumsum(size)))
    bits = ends[bounds[1:]] - ends[bounds[:-1]]
    whole = (bits + 7) // 8
    at = np.concatenate(([0], np.cumsum(whole)))
    inner = ends[:-1] - np.repeat(ends[bounds[:-1]], np.diff(bounds))
    start = inner + np.repeat(at[:-1] * 8, np.diff(bounds))
    out = np.zeros((int(at[-1]) + 3) // 4 + 2, np.uint64)
    if len(ids):
        cell = start >> 5
        value = words[ids] << (64 - size - (start & 31)).astype(np.uint64)
        first = np.flatnonzero(np.diff(cell, prepend=-1))
        sums = np.add.reduceat(value >> np.uint64(32), first), np.add.reduceat(value & np.uint64(0xFFFFFFFF), first)
        out[cell[first]] += sums[0]
        out[cell[first] + 1] += sums[1]
    return out.astype(">u4").view(np.uint8)[: int(at[-1])], at, inner


def decode_table(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For every 16 bits: the id they begin with and its length."""
    used = np.flatnonzero(lengths)
    order = used[np.lexsort((used, lengths[used]))]
    span = np.int64(1) << (MAX_BITS - lengths[order].astype(np.int64))
    ids, size = np.zeros(1 << MAX_BITS, np.uint32), np.ones(1 << MAX_BITS, np.int64)
    n = int(span.sum())
    ids[:n], size[:n] = np.repeat(order, span), np.repeat(lengths[order], span)
    return ids, size


def decode_blocks(coded: np.ndarray, bit_at: np.ndarray, counts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Ids of all blocks in their order; the blocks advance together, longest first, one id a step."""
    ids, size = decode_table(lengths)
    b = np.concatenate((coded, np.zeros(4, np.uint8))).astype(np.uint32)
    window = (b[:-2] << 16) | (b[1:-1] << 8) | b[2:]
    order = np.argsort(-counts, kind="stable")
    at, left = bit_at[order].copy(), counts[order]
    first = (np.cumsum(counts) - counts)[order]
    out = np.zeros(int(counts.sum()), np.uint32)
    active = len(order)
    for step in range(int(left[0]) if len(left) else 0):
        while active and left[active - 1] <= step:
            active -= 1
        p = at[:active]
        key = (window[p >> 3] >> (8 - (p & 7)).astype(np.uint32)) & 0xFFFF
        out[first[:active] + step] = ids[key]
        p += size[key]
    return out


def pack_file(doc_ids, n_tokens, payloads, checkpoints, counts, width: int, digest: int) -> bytes:
    """One file's bytes; checkpoints: bit offsets within each document's own coded bytes."""
    at = np.cumsum([0, *map(len, payloads)])
    blocks = np.concatenate([np.frombuffer(c, "<i8") + a * 8 for c, a in zip(checkpoints, at)]) if len(payloads) else np.zeros(0, "<i8")
    each = np.concatenate([np.frombuffer(c, "<i4") for c in counts]) if len(payloads) else np.zeros(0, "<i4")
    head = np.array([len(doc_ids), len(blocks), at[-1], width, digest], "<i8").tobytes()
    return b"".join([MAGIC, head, np.asarray(doc_ids, "<i8").tobytes(), np.asarray(n_tokens, "<i8").tobytes(), blocks.astype("<i8").tobytes(), each.tobytes(), *payloads])


def read_file(data: bytes, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc_ids, n_tokens, all ids one after the other) of one file."""
    if data[: len(MAGIC)] != MAGIC:
        raise ValueError("not a token file")
    n, blocks, size, _, digest = np.frombuffer(data, "<i8", 5, len(MAGIC)).tolist()
    if digest != zlib.crc32(lengths.tobytes()):
        raise ValueError("the code table doesn't belong to this file")
    at = len(MAGIC) + 40
    doc = np.frombuffer(data, "<i8", n, at)
    tokens = np.frombuffer(data, "<i8", n, at + 8 * n)
    bits = np.frombuffer(data, "<i8", blocks, at + 16 * n)
    counts = np.frombuffer(data, "<i4", blocks, at + 16 * n + 8 * blocks).astype(np.int64)
    coded = np.frombuffer(data, np.uint8, size, at + 16 * n + 12 * blocks)
    return doc, tokens, decode_blocks(coded, bits, counts, lengths)


def ranges_of(doc: np.ndarray, tie: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """The range of each document. A doc_id that is several cuts at once, as very many rows have it, is spread by ``tie``."""
    low, high = np.searchsorted(cuts, doc, "left"), np.searchsorted(cuts, doc, "right")
    return low + ((tie * (high - low + 1)) >> 32)


def encode_documents(tokens: DataFrame, lengths: np.ndarray, width: int, cuts: np.ndarray) -> DataFrame:
    """(doc_id, n_tokens, payload, checkpoints, counts, tie, range): every document coded on its own; range: of its doc_id and tie."""
    code = tokens.sparkSession.sparkContext.broadcast((canonical(lengths), lengths))

    def run(batches):
        words, size = code.value
        for batch in batches:
            doc, n, ids = (batch.column(c) for c in ("doc_id", "n_tokens", "ids"))
            every = n.to_numpy()
            for a, b in slices((every * 8).tolist(), 8 * SLICE_BYTES):
                count, known = every[a:b], doc.slice(a, b - a)
                bounds = np.concatenate(([0], np.cumsum(count)))
                coded, at, inner = encode_ids(flat_ids(ids.slice(a, b - a), width), bounds, words, size)
                view = memoryview(coded)
                tie = np.array([zlib.crc32(view[i:j]) for i, j in zip(at[:-1].tolist(), at[1:].tolist())], np.int64)
                blocks = -(-count // BLOCK)
                ends = np.concatenate(([0], np.cumsum(blocks)))
                first = np.repeat(bounds[:-1] - BLOCK * ends[:-1], blocks) + BLOCK * np.arange(ends[-1])
                each = np.minimum(BLOCK, np.repeat(bounds[1:], blocks) - first)
                place = ranges_of(known.fill_null(int(NO_ID)).to_numpy(), tie, cuts)
                columns = [known, n.slice(a, b - a), binaries(coded, at), binaries(inner[first].astype("<i8"), ends * 8), binaries(each.astype("<i4"), ends * 4), pa.array(tie), pa.array(place, pa.int32())]
                yield pa.RecordBatch.from_arrays(columns, ["doc_id", "n_tokens", "payload", "checkpoints", "counts", "tie", "range"])

    return tokens.mapInArrow(run, "doc_id long, n_tokens long, payload binary, checkpoints binary, counts binary, tie long, range int")


def write(tokens: DataFrame, folder: str, vocabulary_size: int, width: int, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """Write the token files in ascending doc_id; gives (file, range, docs, tokens), which is materialised.

    The number of ranges follows from the ids' bytes, and each range is one task.
    """
    lengths = code_lengths(count_ids(tokens, width), vocabulary_size)
    files.put(folder, "codes.table", lengths.tobytes())
    digest = zlib.crc32(lengths.tobytes())
    total = tokens.agg(F.sum("n_tokens")).first()[0] or 0
    ranges = max(1, -(-total * width // range_bytes))
    keys = tokens.select(F.coalesce("doc_id", F.lit(int(NO_ID))).alias("doc_id"))
    cuts = keys.stat.approxQuantile("doc_id", [k / ranges for k in range(1, ranges)], 0.2 / ranges) if ranges > 1 else []  # one number for each range
    coded = encode_documents(tokens, lengths, width, np.sort(np.array(cuts, np.float64)).clip(-(2.0**63), 2.0**63 - 1024).astype(np.int64))
    ordered = coded.repartitionById(ranges, "range").sortWithinPartitions("range", F.col("doc_id").asc_nulls_first(), "tie")

    def run(batches):
        names, rows, size, now, k = [], [], 0, None, 0

        def flush():
            nonlocal rows, size, k
            name = f"range-{now:07d}-{k:05d}.gkhf"
            doc, n, pay, marks, each, _ = zip(*rows)
            files.put(folder, name, pack_file([NO_ID if d is None else d for d in doc], n, pay, marks, each, width, digest))
            names.append((name, now, len(rows), sum(n)))
            rows, size, k = [], 0, k + 1

        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "n_tokens", "payload", "checkpoints", "counts", "range"))):
                if rows and (size + len(row[2]) > FILE_BYTES or row[5] != now):
                    flush()
                if row[5] != now:
                    now, k = row[5], 0
                rows.append(row)
                size += len(row[2]) + 64
        if rows:
            flush()
        columns = zip(*names) if names else ((), (), (), ())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, (pa.string(), pa.int32(), pa.int64(), pa.int64()))], ["file", "range", "docs", "tokens"])

    return materialise(ordered.mapInArrow(run, "file string, range int, docs long, tokens long"))


def read(spark: SparkSession, folder: str, vocabulary_size: int, digest: bool = False) -> DataFrame:
    """(file, place, doc_id, n_tokens, before, ids): documents of all files; before: ids that precede it in its file.

    ids are little-endian unsigned 32-bit integers; with ``digest`` their CRC-32 comes instead, as ``ids_crc32``.
    """
    table_bytes = files.read(spark, folder, "codes.table").collect()[0].content  # one byte for each id of the vocabulary
    lengths = spark.sparkContext.broadcast(np.frombuffer(bytes(table_bytes), np.uint8)[:vocabulary_size])
    last = "ids_crc32" if digest else "ids"

    def run(batches):
        for batch in batches:
            for path, content in zip(batch.column("path").to_pylist(), batch.column("content")):
                doc, n, ids = read_file(content.as_buffer().to_pybytes(), lengths.value)
                ids = ids.astype("<u4", copy=False)
                at = np.concatenate(([0], np.cumsum(n)))
                view = memoryview(ids)
                for a, b in slices((4 * n).tolist(), 4 * SLICE_BYTES):
                    if digest:
                        values = pa.array([zlib.crc32(view[i:j]) for i, j in zip(at[a:b].tolist(), at[a + 1 : b + 1].tolist())], pa.int64())
                    else:
                        values = binaries(ids[at[a] : at[b]], 4 * (at[a : b + 1] - at[a]))
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([path.rsplit("/", 1)[1]] * (b - a)), pa.array(np.arange(a, b)), pa.array(doc[a:b], mask=doc[a:b] == NO_ID), pa.array(n[a:b]), pa.array(at[a:b]), values],
                        ["file", "place", "doc_id", "n_tokens", "before", last],
                    )

    return files.read(spark, folder, "*.gkhf").mapInArrow(run, f"file string, place long, doc_id long, n_tokens long, before long, {last} {'long' if digest else 'binary'}")


def with_starts(documents: DataFrame, manifest: DataFrame) -> DataFrame:
    """Adds ``start``: ids of all documents before this one, from the totals of ranges (few) and of the files inside each."""
    earlier = Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    inside = Window.partitionBy("range").orderBy("file").rowsBetween(Window.unboundedPreceding, -1)
    ranges = manifest.groupBy("range").agg(F.sum("tokens").alias("t")).select("range", F.coalesce(F.sum("t").over(earlier), F.lit(0)).alias("_range_base"))
    totals = manifest.select("file", "range", F.coalesce(F.sum("tokens").over(inside), F.lit(0)).alias("_file_base")).join(ranges, "range")
    totals = totals.select("file", (F.col("_range_base") + F.col("_file_base")).alias("_base"))
    return documents.join(totals, "file").withColumn("start", F.col("_base") + F.col("before")).drop("_base")


def run_round_trip(docs: DataFrame, vocabulary: str, end_id: int = 0, digest: bool = False) -> DataFrame:
    """Encode, write, read: (doc_id, start, n_tokens, ids) as the files have them, or ids_crc32 with ``digest``."""
    spark = docs.sparkSession
    enc = encoder(vocabulary)
    folder = shared_dir(spark)
    tokens = materialise(tokenise(docs, vocabulary, end_id))
    manifest = write(tokens, folder, enc.size, enc.dtype.itemsize)
    discard(tokens)
    return with_starts(read(spark, folder, enc.size, digest), manifest).select("doc_id", "start", "n_tokens", "ids_crc32" if digest else "ids")


def op5_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_round_trip(table(spark, sf_dir, "documents"), default_vocabulary(), digest=True)
