"""Nearest neighbours by inner product from randomly rotated one-bit codes (operator 1).

A vector's residual from the mean is rotated by a fixed random orthogonal matrix and kept as its signs (packed bits) with
two scalars: the residual's norm and the inner product of the rotated unit residual with its sign vector. A query is rotated
once and rounded to four bits a component; its inner product with a code is then a few counts of common bits, and with the
scalars an unbiased estimate, with an error bound that holds with a probability set by ``BOUND``. Vectors whose upper bound
reaches the k-th largest lower bound are reranked by the exact inner product, best estimates first so that the bound tightens.

The index is a table of blocks: one row holds the ids, codes, scalars and vectors of up to ``BLOCK_ROWS`` vectors as binary
columns. Blocks of queries meet blocks of the index in pairs that are joined on the pair's numbers, a pair is one task's work,
and the k best of each pair are merged by rank. On vectors of few components the bounds are wide (of 64, about a fifth of all
vectors are reranked), which is why the vectors travel with the codes.

Vectors that are null, empty, zero or hold null or non-finite components take no part, nor do rows without an id. Vectors of
different dimensions are indexed apart and never meet. Equal scores tie by id. Repeated ids are rows of their own: only a
query's own row is left out, and each such query has its own ranking. An empty table gives no rows. Only the key and the vector
are read, so other columns can't clash.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.llm.common import materialise, table

K, EVERY, BOUND, BLOCK_ROWS, QUERY_ROWS, SEED, QUERY_BITS = 20, 20, 3.0, 16_384, 4_096, 7, 4
_ROWS = "row long, vec_id long, vector array<double>"
_BLOCK = "dim int, n long, centre binary, ids binary, row_ids binary, vectors binary, codes binary, norms binary, aligns binary"


@lru_cache(maxsize=8)
def rotation(dim: int, seed: int = SEED) -> np.ndarray:
    """A random orthogonal matrix that depends on the dimension and seed alone."""
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def usable(df: DataFrame, vector: str, key: str) -> DataFrame:
    """Rows that take part."""
    v = F.col(vector)
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return df.where(F.col(key).isNotNull() & v.isNotNull() & (F.size(v) > 0) & finite & F.exists(v, lambda x: x != 0))


def numbered(vectors: DataFrame, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(row, vec_id, vector) of the rows that take part, each with a number of its own, as a written table."""
    rows = usable(vectors, vector, key).select(F.col(key).cast("long").alias("vec_id"), F.transform(vector, lambda x: x.cast("double")).alias("vector"))
    return materialise(rows.select(F.monotonically_increasing_id().alias("row"), "vec_id", "vector"))


def encode(x: np.ndarray, centre: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(packed signs as 64-bit words, residual norms, inner products of rotated unit residuals and their sign vectors)."""
    rest = x - centre
    norm = np.sqrt((rest * rest).sum(axis=1))
    unit = (rest / np.where(norm > 0, norm, 1)[:, None]) @ turn.T
    align = np.abs(unit).sum(axis=1) / np.sqrt(x.shape[1])
    return pack_bits(unit >= 0), norm, np.where(norm > 0, align, 1.0)


def pack_bits(bits: np.ndarray) -> np.ndarray:
    packed = np.packbits(bits, axis=1, bitorder="little")
    return np.pad(packed, ((0, 0), (0, -packed.shape[1] % 8))).view("<u8")


def estimate(codes: np.ndarray, norm: np.ndarray, align: np.ndarray, centre_part: np.ndarray, queries: np.ndarray, turn: np.ndarray, bound: float) -> tuple[np.ndarray, np.ndarray]:
    """Estimated inner products of every query with every coded vector, and half widths of their error bounds."""
    dim = queries.shape[1]
    turned = queries @ turn.T
    low = turned.min(axis=1)
    step = np.maximum(turned.max(axis=1) - low, 1e-30) / ((1 << QUERY_BITS) - 1)
    rounded = np.rint((turned - low[:, None]) / step[:, None]).astype(np.uint8)
    lost = np.sqrt(((turned - low[:, None] - step[:, None] * rounded) ** 2).sum(axis=1))
    planes = [pack_bits(rounded >> j & 1) for j in range(QUERY_BITS)]
    counted = np.uint16 if dim << QUERY_BITS < 1 << 16 else np.uint32
    ones = np.bitwise_count(codes).sum(axis=1, dtype=np.int64).astype(np.float32)
    scale = (norm / align / np.sqrt(dim)).astype(np.float32)
    spread = (norm * np.sqrt(np.maximum(1 - align**2, 0)) / align / np.sqrt(max(dim - 1, 1))).astype(np.float32)
    rest = (low * dim + step * rounded.sum(axis=1, dtype=np.int64)).astype(np.float32)
    guess = np.empty((len(queries), len(codes)), np.float32)
    for r in range(len(queries)):
        common = np.zeros(len(codes), counted)
        for j, plane in enumerate(planes):
            for w in range(codes.shape[1]):
                common += np.left_shift(np.bitwise_count(codes[:, w] & plane[r, w]), j, dtype=counted)
        # a sign is twice its bit less one
        guess[r] = (np.float32(2 * low[r]) * ones + np.float32(2 * step[r]) * common - rest[r]) * scale + np.float32(centre_part[r])
    size = np.sqrt((queries * queries).sum(axis=1))
    return guess, (bound * size).astype(np.float32)[:, None] * spread[None, :] + (bound * lost).astype(np.float32)[:, None] * scale[None, :]


def exact(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Inner products in double precision, added from the first component to the last."""
    return np.add.accumulate(x * q[None, :], axis=1)[:, -1]


def search_block(ids, rows, x, codes, norm, align, centre, query_ids, query_rows, queries, turn, k: int, bound: float):
    """(query row, query id, id, score) of the k best of this block for each query, by codes first and exact reranking after."""
    guess, width = estimate(codes, norm, align, queries @ centre, queries, turn, bound)
    slack = 1e-9 * np.sqrt((queries * queries).sum(axis=1)) * (np.sqrt((x * x).sum(axis=1).max()) if len(x) else 0.0)  # sums in another order
    out = []
    for r, (qid, own, q) in enumerate(zip(query_ids, query_rows, queries)):
        low, high = guess[r] - width[r], guess[r] + width[r]
        itself = np.flatnonzero(rows == own)
        low[itself] = high[itself] = -np.inf
        n = min(k, len(rows) - len(itself))
        if not n:
            continue
        floor = np.partition(low, len(low) - n)[len(low) - n]
        at = np.flatnonzero(high >= floor)
        first = at[np.argpartition(-guess[r, at], 4 * n)[: 4 * n]] if len(at) > 4 * n else at
        reached = np.partition(x[first] @ q, len(first) - n)[len(first) - n]  # n exact values are at least this large
        wanted = high >= reached - slack[r] - 1e-6 * abs(reached)
        wanted[first] = True
        chosen = np.flatnonzero(wanted)
        score = x[chosen] @ q
        chosen = chosen[score >= np.partition(score, len(score) - n)[len(score) - n] - slack[r]]
        score = exact(x[chosen], q)
        best = np.lexsort((ids[chosen], -score))[:n]
        out.append((np.full(n, own), np.full(n, qid), ids[chosen][best], score[best]))
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    return tuple(np.concatenate(c) for c in zip(*out))


def _matrices(batches, key: str, rows_at_once: int):
    """(ids, row numbers, vectors as a matrix) of at most so many rows of one dimension."""
    for batch in batches:
        vector = batch.column("vector")
        sizes, flat = pc.list_value_length(vector).to_numpy(), vector.flatten().to_numpy()
        at = np.cumsum(sizes, dtype=np.int64) - sizes
        ids, rows = batch.column(key).to_numpy(), batch.column("row").to_numpy()
        for dim in np.unique(sizes).tolist():
            own = np.flatnonzero(sizes == dim)
            for s in range(0, len(own), rows_at_once):
                some = own[s : s + rows_at_once]
                yield ids[some], rows[some], flat[at[some][:, None] + np.arange(dim)]


def centres(rows: DataFrame) -> dict[int, np.ndarray]:
    """The mean vector of each dimension: as many numbers as there are components in all dimensions."""

    def run(batches):
        sums: dict[int, list] = {}
        for _, _, x in _matrices(batches, "vec_id", BLOCK_ROWS):
            held = sums.setdefault(x.shape[1], [0, np.zeros(x.shape[1])])
            held[0], held[1] = held[0] + len(x), held[1] + x.sum(axis=0)
        found = [(d, i, n, v) for d, (n, total) in sums.items() for i, v in enumerate(total.tolist())]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found) if found else [()] * 4, (pa.int32(), pa.int32(), pa.int64(), pa.float64()))], ["dim", "i", "n", "s"])

    means = rows.mapInArrow(run, "dim int, i int, n long, s double").groupBy("dim", "i").agg((F.sum("s") / F.sum("n")).alias("m")).collect()
    out: dict[int, list] = {}
    for r in sorted(means, key=lambda r: (r.dim, r.i)):
        out.setdefault(r.dim, []).append(r.m)
    return {d: np.array(m) for d, m in out.items()}


def build(rows: DataFrame, seed: int = SEED) -> DataFrame:
    """The index of ``numbered`` rows as blocks; every row is in it."""
    means = centres(rows)

    def run(batches):
        for ids, row_ids, x in _matrices(batches, "vec_id", BLOCK_ROWS):
            dim = x.shape[1]
            codes, norm, align = encode(x, means[dim], rotation(dim, seed))
            values = [means[dim], ids, row_ids, x, codes, norm, align]
            yield pa.RecordBatch.from_arrays([pa.array([dim], pa.int32()), pa.array([len(ids)], pa.int64()), *(pa.array([v.tobytes()], pa.binary()) for v in values)], [f.split()[0] for f in _BLOCK.split(", ")])

    return rows.mapInArrow(run, _BLOCK)


def search(index: DataFrame, queries: DataFrame, k: int = K, bound: float = BOUND, seed: int = SEED) -> DataFrame:
    """(query_id, rank, vec_id, score): for each query (row, query_id, vector) the k nearest rows of the index but its own.

    ``row`` is the query's number in the index, or null if it isn't part of it.
    """

    def gather(batches):
        for ids, rows, x in _matrices(batches, "query_id", QUERY_ROWS):
            yield pa.RecordBatch.from_arrays([pa.array([x.shape[1]], pa.int32()), *(pa.array([v.tobytes()], pa.binary()) for v in (ids, rows, x))], ["q_dim", "q_ids", "q_rows", "q_vectors"])

    asked = queries.select(F.coalesce("row", F.lit(-1)).alias("row"), "query_id", "vector")
    packs = materialise(asked.mapInArrow(gather, "q_dim int, q_ids binary, q_rows binary, q_vectors binary"))
    blocks, query_blocks = max(1, index.count()), max(1, packs.count())
    left = index.withColumn("b", F.pmod(F.xxhash64("row_ids"), F.lit(blocks))).withColumn("qb", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(query_blocks - 1).cast("long"))))
    right = packs.withColumn("qb", F.pmod(F.xxhash64("q_rows", "q_ids"), F.lit(query_blocks))).withColumn("b", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))

    def run(batches):
        for batch in batches:
            for r in range(batch.num_rows):
                at = {n: batch.column(n)[r] for n in batch.schema.names}
                dim = at["dim"].as_py()
                read = lambda n, kind: np.frombuffer(at[n].as_buffer(), kind)  # noqa: E731, B023
                x, q = read("vectors", "<f8").reshape(-1, dim), read("q_vectors", "<f8").reshape(-1, dim)
                codes, qid, own = read("codes", "<u8").reshape(len(x), -1), read("q_ids", "<i8"), read("q_rows", "<i8")
                for s in range(0, len(q), 128):
                    part = search_block(read("ids", "<i8"), read("row_ids", "<i8"), x, codes, read("norms", "<f8"), read("aligns", "<f8"), read("centre", "<f8"), qid[s : s + 128], own[s : s + 128], q[s : s + 128], rotation(dim, seed), k, bound)
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in part], ["row", "query_id", "vec_id", "score"])

    pairs = left.join(right, (left["b"] == right["b"]) & (left["qb"] == right["qb"]) & (left["dim"] == right["q_dim"])).drop("b", "qb")
    found = pairs.mapInArrow(run, "row long, query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id", "row").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op1_one_bit(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = numbered(table(spark, sf_dir, "embeddings"))
    index = materialise(build(rows), compression="none")
    queries = rows.where(F.col("vec_id") % EVERY == 0).select("row", F.col("vec_id").alias("query_id"), "vector")
    return search(index, queries)


ORACLE = """
with v as (select vec_id, embedding::double[] as e from embeddings
  where vec_id is not null and len(embedding) > 0
    and len(list_filter(embedding, lambda x: x is null or isnan(x) or isinf(x))) = 0 and len(list_filter(embedding, lambda x: x <> 0)) > 0)
select q.vec_id as query_id, row_number() over (partition by q.vec_id order by list_dot_product(q.e, c.e) desc, c.vec_id)::int as rank,
  c.vec_id, list_dot_product(q.e, c.e) as score
from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 20 = 0
qualify rank <= 20
"""
