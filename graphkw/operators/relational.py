"""Relational operators around the methods: top-k, ordered joins, skew-safe joins, windows and reports."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def top_k(df: DataFrame, partition: list[str], order: list[Column], k: int) -> DataFrame:
    """The first k rows of each partition; Spark cuts to k rows a task before the shuffle."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*partition).orderBy(*order))).where(F.col("rank") <= k)


def top_k_union(dfs: list[DataFrame], partition: list[str], order: list[Column], k: int) -> DataFrame:
    """The k best rows of each partition over several lists."""
    return top_k(reduce(DataFrame.unionByName, dfs), partition, order, k)


def union_all(dfs: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, dfs)


def take_ordered(df: DataFrame, order: list[Column], k: int, offset: int = 0) -> DataFrame:
    out = df.orderBy(*order)
    return (out.offset(offset) if offset else out).limit(k)


def asof(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, direction: str = "backward") -> DataFrame:
    """Each left row with the ``value`` of the last right row at or before it (``forward``: the first at or after it).

    Both sides are merged into one ordered stream per key, so rows are never paired.
    """
    l = left.withColumns({"_side": F.lit(1), "_v": F.lit(None).cast(right.schema[value].dataType)})
    r = right.select(*by, on, F.lit(0).alias("_side"), F.col(value).alias("_v"))
    missing = [c for c in left.columns if c not in (*by, on)]
    r = r.withColumns({c: F.lit(None).cast(left.schema[c].dataType) for c in missing}) if missing else r
    both = l.unionByName(r.select(*l.columns))
    if direction == "backward":
        w = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
        found = F.last("_v", ignorenulls=True).over(w)
    else:
        w = Window.partitionBy(*by).orderBy(on, F.desc("_side")).rowsBetween(0, Window.unboundedFollowing)
        found = F.first("_v", ignorenulls=True).over(w)
    return both.withColumn(value, found).where("_side = 1").drop("_side", "_v")


def asof_version(left: DataFrame, versions: DataFrame, on: str, value: str, bucket: float = 86_400.0) -> DataFrame:
    """Each left row with the ``value`` of the last version at or before it, where there is no key to split by.

    ``versions`` is short (the window over it is one task); each holds until the next one, at most to the last left row. Rows and
    versions meet in buckets of time, so no task gets all rows.
    """
    at = lambda c: F.unix_micros(F.col(c).cast("timestamp")) / 1e6
    end = left.agg(F.max(at(on)).alias("_end"))
    held = versions.select(at(on).alias("_lo"), F.lead(at(on)).over(Window.orderBy(on)).alias("_next"), F.col(value))
    held = held.crossJoin(F.broadcast(end)).select("_lo", F.least(F.coalesce("_next", F.col("_end") + 1), F.col("_end") + 1).alias("_hi"), value).where("_lo < _hi")  # one row is broadcast
    cells = held.withColumn("_b", F.explode(F.sequence(F.floor(F.col("_lo") / bucket), F.floor(F.col("_hi") / bucket))))
    rows = left.withColumn("_t", at(on)).withColumn("_b", F.floor(F.col("_t") / bucket))
    hit = (rows["_b"] == cells["_b"]) & (rows["_t"] >= cells["_lo"]) & (rows["_t"] < cells["_hi"])
    return rows.join(cells, hit, "left").select(*[rows[c] for c in left.columns], value)


def interval_join(left: DataFrame, right: DataFrame, on: list[str], point: str, lo: str, hi: str, bucket: float) -> DataFrame:
    """Left rows with the right rows of the same key whose interval [lo, hi] holds ``point``; intervals are cut into buckets for an equi-join."""
    l = left.withColumn("_b", F.floor(F.col(point) / bucket))
    r = right.withColumn("_b", F.explode(F.sequence(F.floor(F.col(lo) / bucket), F.floor(F.col(hi) / bucket))))
    return l.join(r, [*on, "_b"]).where((F.col(point) >= F.col(lo)) & (F.col(point) <= F.col(hi))).drop("_b")


def salted_join(left: DataFrame, right: DataFrame, on: str, salt: int, hot: DataFrame) -> DataFrame:
    """An inner join that spreads the left rows of hot keys over ``salt`` parts and repeats only the right rows of these keys."""
    marks = hot.select(F.col(on), F.lit(True).alias("_hot")).distinct()
    l = left.join(marks, on, "left").withColumn("_s", F.when(F.col("_hot"), F.pmod(F.xxhash64(*left.columns), F.lit(salt)).cast("int")).otherwise(0)).drop("_hot")
    r = right.join(marks, on, "left").withColumn("_s", F.explode(F.when(F.col("_hot"), F.sequence(F.lit(0), F.lit(salt - 1))).otherwise(F.array(F.lit(0))))).drop("_hot")
    return l.join(r, [on, "_s"]).drop("_s")


def having(df: DataFrame, keys: list[str], aggregate: Column, condition: Column) -> DataFrame:
    return df.groupBy(*keys).agg(aggregate).where(condition)


def log_product(column: Column | str) -> Column:
    """The logarithm of a product of positive numbers as an aggregate; can't overflow."""
    return F.sum(F.log(column))


def product(column: str) -> Column:
    """A product of positive numbers as an aggregate, through logarithms."""
    return F.exp(log_product(column))


def windowed(df: DataFrame, partition: list[str], order: list[Column], frame: tuple[int, int] | None = None, **exprs: Column) -> DataFrame:
    w = Window.partitionBy(*partition).orderBy(*order)
    w = w if frame is None else w.rowsBetween(*frame)
    return df.withColumns({name: e.over(w) for name, e in exprs.items()})


def best_rows(df: DataFrame, partition: list[str], order: list[Column], columns: list[str], k: int) -> DataFrame:
    """The k first rows of each partition as one array, by a native aggregate."""
    top = top_k(df, partition, order, k)
    return top.groupBy(*partition).agg(F.array_sort(F.collect_list(F.struct("rank", *columns))).alias("rows"))
