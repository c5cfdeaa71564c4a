"""Tables, graphs over tables, and other kinds of data seen as graphs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: Column | None = None) -> DataFrame:
    """A given table, with only the columns and rows asked for read from its files."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if where is not None:
        df = df.where(where)
    return df.select(*columns) if columns else df


def json_edges(df: DataFrame, key: str, column: str, schema: str) -> DataFrame:
    """(src, dst, label): an edge from each row to the value of each field of its JSON column."""
    row = F.from_json(column, schema)
    fields = [f.strip().split()[0].split(":")[0] for f in schema.split(",")]
    pairs = F.array(*[F.struct(F.lit(f).alias("label"), row[f].cast("string").alias("dst")) for f in fields])
    return df.select(F.col(key).cast("string").alias("src"), F.explode(pairs).alias("e")).select("src", "e.dst", "e.label").where("dst is not null")


def html_links(df: DataFrame, key: str = "page_id", column: str = "html") -> DataFrame:
    """(key, href, anchor) of the links of every page."""
    both = F.arrays_zip(
        F.regexp_extract_all(column, F.lit(r'<a href="([^"]*)">[^<]*</a>'), F.lit(1)).alias("href"),
        F.regexp_extract_all(column, F.lit(r'<a href="[^"]*">([^<]*)</a>'), F.lit(1)).alias("anchor"),
    )
    return df.select(key, F.explode(both).alias("l")).select(key, F.col("l.href").alias("href"), F.col("l.anchor").alias("anchor"))


def triples(df: DataFrame, key: str, columns: list[str]) -> DataFrame:
    """(subject, predicate, object) of the given columns; null objects are no triples."""
    pairs = F.array(*[F.struct(F.lit(c).alias("predicate"), F.col(c).cast("string").alias("object")) for c in columns])
    return df.select(F.col(key).cast("string").alias("subject"), F.explode(pairs).alias("t")).select("subject", "t.predicate", "t.object").where("object is not null")


def read_queries(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    """Queries, lexicons or misspellings from csv, json, orc or parquet files."""
    options = {"header": "true"} if fmt == "csv" else {}
    return spark.read.format(fmt).options(**options).schema(schema).load(path)
