"""Functions for SQL users: token helpers from built-in expressions, another edit distance, and a rewriting table function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register_functions(spark: SparkSession) -> None:
    """``kw_tokens(text)`` and ``kw_segments(text, longest)``, JVM-only; ``kw_damerau(a, b)``, over Arrow batches."""
    spark.sql(r"create or replace temporary function kw_tokens(t string) returns array<string> return regexp_extract_all(lower(coalesce(t, '')), '[\\p{L}\\p{N}]+', 0)")
    spark.sql(
        r"create or replace temporary function kw_segments(t string, longest int) returns array<string> return "
        r"flatten(transform(sequence(1, longest), k -> transform(filter(sequence(1, greatest(1, size(kw_tokens(t)) - k + 1)), i -> i + k - 1 <= size(kw_tokens(t))), i -> array_join(array_sort(slice(kw_tokens(t), i, k)), ' '))))"
    )

    @F.pandas_udf("int")
    def damerau(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([None if x is None or y is None else transposing_distance(x, y) for x, y in zip(a, b)], dtype="Int32")

    spark.udf.register("kw_damerau", damerau)


def transposing_distance(a: str, b: str) -> int:
    """Edit distance in which swapping two neighbours counts one."""
    before, last = None, list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row = [i]
        for j, y in enumerate(b, 1):
            best = min(row[-1] + 1, last[j] + 1, last[j - 1] + (x != y))
            if before is not None and j > 1 and x == b[j - 2] and a[i - 2] == y:
                best = min(best, before[j - 2] + 1)
            row.append(best)
        before, last = last, row
    return last[-1]


def register_rewriter(spark: SparkSession, rewrites: DataFrame, view: str = "kw_rewrites") -> None:
    """A view over a batch of rewrites and ``kw_rewrite(query_id, k)``, a SQL table function on it."""
    rewrites.createOrReplaceTempView(view)
    spark.sql(f"create or replace temporary function kw_rewrite(q bigint, k int) returns table (rank int, rewrite string, score double) return select rank, rewrite, score from {view} where query_id = q and rank <= k")
