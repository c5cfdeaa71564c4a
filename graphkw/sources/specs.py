"""Which tables, keys, text columns and references make up each graph."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.sources import html_links, table


@dataclass(frozen=True)
class Part:
    """A table of resources: key columns, text attributes, and references (column to resource kind)."""

    kind: str
    keys: tuple[str, ...]
    texts: tuple[str, ...]
    refs: tuple[tuple[str, str], ...] = ()


GEO = (
    Part("region", ("r_regionkey",), ("r_name",)),
    Part("nation", ("n_nationkey",), ("n_name",), (("n_regionkey", "region"),)),
    Part("customer", ("c_custkey",), ("c_name", "c_mktsegment"), (("c_nationkey", "nation"),)),
    Part("supplier", ("s_suppkey",), ("s_name",), (("s_nationkey", "nation"),)),
)
RETAIL = GEO + (
    Part("part", ("p_partkey",), ("p_name", "p_brand", "p_type")),
    Part("orders", ("o_orderkey",), ("o_orderpriority", "o_orderstatus"), (("o_custkey", "customer"),)),
)
#: lineitem rows as links; five columns identify one
LINES = Part("lineitem", ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate"), ("l_returnflag", "l_linestatus"), (("l_orderkey", "orders"), ("l_partkey", "part"), ("l_suppkey", "supplier")))
ACTIVITY = (
    Part("nation", ("n_nationkey",), ("n_name",)),
    Part("customer", ("c_custkey",), ("c_mktsegment",), (("c_nationkey", "nation"),)),
    Part("events", ("event_id",), ("event_type", "k"), (("user_id", "customer"),)),
)
CORPUS = (
    Part("source", ("source",), ("source",)),
    Part("documents", ("doc_id",), ("lang",), (("source", "source"),)),
    Part("line", ("doc_id", "line"), ("text",), (("doc_id", "documents"),)),
    Part("labels", ("doc_id",), ("verdict",), (("doc_id", "documents"),)),
)
WEB = (
    Part("host", ("host",), ("host",)),
    Part("anchor", ("href",), ("anchor",)),
    Part("pages", ("page_id",), ("title",), (("host", "host"),)),
    Part("link", ("page_id", "href"), (), (("page_id", "pages"), ("href", "anchor"))),
)
DIALOG = (
    Part("conversation", ("conv_id",), ()),
    Part("turn", ("conv_id", "turn"), ("role", "text"), (("conv_id", "conversation"), ("next_turn", "turn"))),
)
GRAPHS = {"geo": GEO, "retail": RETAIL, "retail_lines": RETAIL + (LINES,), "activity": ACTIVITY, "corpus": CORPUS, "web": WEB, "dialog": DIALOG}


def node_key(kind: str, *columns: Column) -> Column:
    return F.concat_ws(":", F.lit(kind), *[c.cast("string") for c in columns])


def inferred(kind: str, df: DataFrame) -> Part:
    """A part from a table's schema alone: ``*_key``/``*key``/``*_id`` columns are keys and references, strings are texts."""
    keys = [f.name for f in df.schema if f.name.endswith(("key", "_id"))]
    texts = tuple(f.name for f in df.schema if f.dataType.simpleString() == "string" and f.name not in keys)
    return Part(kind, tuple(keys[:1]), texts, tuple((k, k.split("_")[-1].removesuffix("key").removesuffix("id") or k) for k in keys[1:]))


def resources(spark: SparkSession, sf_dir: str, kind: str) -> DataFrame:
    """The rows of a resource kind; those that no table holds are derived."""
    t = lambda name: table(spark, sf_dir, name)
    if kind == "events":
        return t("events").withColumn("k", F.get_json_object("props", "$.k"))
    if kind == "documents":
        return t("documents").drop("text")
    if kind == "line":  # whole texts, a resource for each line
        return t("documents").where("text is not null").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "text"))
    if kind == "source":
        return t("documents").select("source").where("source is not null").distinct()
    if kind == "labels":
        return t("labels").withColumn("verdict", F.concat(F.when(F.col("quality") == 1, "good").otherwise("poor"), F.when(F.col("toxic") == 1, F.lit(" toxic")).otherwise(F.lit(" harmless"))))
    if kind in ("pages", "host"):
        pages = t("pages").withColumn("host", F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1)).withColumn("title", F.regexp_extract("html", r"<title>([^<]*)</title>", 1)).drop("html")
        return pages if kind == "pages" else pages.select("host").distinct()
    if kind in ("anchor", "link"):
        links = html_links(t("pages"))
        return links.groupBy("href").agg(F.min("anchor").alias("anchor")) if kind == "anchor" else links.select("page_id", "href").distinct()
    if kind == "conversation":
        return t("conversations").select("conv_id").distinct()
    if kind == "turn":
        c = t("conversations")
        following = c.select("conv_id", (F.col("turn") - 1).alias("turn"), F.concat_ws(":", "conv_id", "turn").alias("next_turn"))
        return c.join(following, ["conv_id", "turn"], "left")
    return t(kind)
