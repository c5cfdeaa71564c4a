"""Query sets over the given tables, from arithmetic on ids alone, with targets and judged answers.

``clean`` queries put labels of linked resources side by side; ``rand`` edits each keyword of more than four letters once;
``rule`` replaces keywords by listed misspellings.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphkw.functions.text import random_edit, segments_of, tokens
from graphkw.operators import search
from graphkw.operators.candidates import query_tokens
from graphkw.plans.index import Index
from graphkw.sources import table

# fixed values: common misspellings of the tables' words
MISSPELLINGS = (
    ("furniture", "furnature"), ("machinery", "machinary"), ("household", "houshold"), ("automobile", "automoble"), ("building", "bulding"),
    ("economy", "econmy"), ("standard", "standerd"), ("medium", "meduim"), ("specified", "specifed"), ("urgent", "urgant"), ("europe", "eurpoe"),
    ("africa", "affrica"), ("america", "amercia"), ("middle", "midle"), ("widget", "widgit"), ("purchase", "purchace"), ("customer", "custommer"),
    ("nation", "naton"), ("supplier", "suplier"), ("brand", "brannd"),
)
QUERIES = 50


def _joined(*labels):
    """(text, target) of labels: words side by side; words of a label joined, labels cut."""
    words = [tokens(c) for c in labels]
    text = F.array_join(F.concat(*words), " ")
    target = F.concat_ws("/", *[F.array_join(w, "+") for w in words])
    return text, target


def _pick(df: DataFrame, key: str, first_id: int, count: int, text, target, stride: int = 1) -> DataFrame:
    """Up to ``count`` rows at even distances of an integer key (whose values are ``stride`` apart), numbered from ``first_id``.

    By arithmetic on the key alone: no table is sorted or numbered.
    """
    ends = df.agg(F.min(key), F.max(key)).first()
    low, high = ends if ends[0] is not None else (0, -1)
    width = max(1, ((high - low) // stride + 1) // count) * stride
    away = F.col(key) - F.lit(low)
    chosen = df.where((away % width == 0) & (away < width * count))
    return chosen.select((F.lit(first_id) + F.floor(away / width)).cast("long").alias("query_id"), text.alias("text"), target.alias("target"))


def clean(spark: SparkSession, sf_dir: str, graph: str = "geo", count: int = QUERIES) -> DataFrame:
    """(query_id, text, target): one label, two labels of one tuple, two of linked tuples, three labels."""
    t = lambda name: table(spark, sf_dir, name)
    parts = []
    if graph in ("geo", "retail"):
        nation, region, customer = t("nation"), t("region"), t("customer")
        near = nation.join(region, nation["n_regionkey"] == region["r_regionkey"])
        fk = customer.join(nation, customer["c_nationkey"] == nation["n_nationkey"])
        share = count // 5
        half = share // 2
        parts.append(_pick(region, "r_regionkey", 0, half, *_joined(F.col("r_name"))).unionByName(_pick(t("supplier"), "s_suppkey", half, share - half, *_joined(F.col("s_name")))))
        parts.append(_pick(near, "n_nationkey", share, share, *_joined(F.col("n_name"), F.col("r_name"))))
        parts.append(_pick(fk, "c_custkey", 2 * share, share, *_joined(F.col("c_name"), F.col("n_name"))))
        parts.append(_pick(customer, "c_custkey", 3 * share, share, *_joined(F.col("c_mktsegment"), F.col("c_name"))))
        parts.append(_pick(fk.where("c_custkey % 3 = 1"), "c_custkey", 4 * share, count - 4 * share, *_joined(F.col("c_mktsegment"), F.col("c_name"), F.col("n_name")), stride=3))
        if graph == "retail":
            part = t("part")
            parts[0] = _pick(part, "p_partkey", 0, share, *_joined(F.col("p_brand"), F.col("p_name")))
            orders = t("orders").join(customer, F.col("o_custkey") == F.col("c_custkey"))
            parts[1] = _pick(orders, "o_orderkey", share, share, *_joined(F.col("o_orderpriority"), F.col("c_name")))
    elif graph == "web":
        pages = t("pages").withColumn("title", F.regexp_extract("html", r"<title>([^<]*)</title>", 1)).withColumn("host", F.regexp_extract("url", r"^[a-z]+://([^/?#]+)", 1))
        words = tokens(F.col("title"))
        two = F.array_join(F.slice(words, 2, 2), " ")
        rich = pages.where(F.size(words) >= 3)
        host = F.array_join(F.slice(tokens(F.col("host")), -2, 2), " ")
        parts.append(_pick(rich, "page_id", 0, count // 2, *_joined(two)))
        parts.append(_pick(rich.where("page_id % 2 = 1"), "page_id", count // 2, count - count // 2, *_joined(F.element_at(words, 1), host), stride=2))
    elif graph == "corpus":
        docs = t("documents")
        words = tokens(F.col("text"))
        rich = docs.select("doc_id", "source", words.alias("ws")).where(F.size("ws") >= 6)
        two = F.array_join(F.slice("ws", 3, 2), " ")
        parts.append(_pick(rich, "doc_id", 0, count // 2, *_joined(two)))
        parts.append(_pick(rich.where("doc_id % 2 = 1"), "doc_id", count // 2, count - count // 2, *_joined(two, F.col("source")), stride=2))
    else:
        raise ValueError(graph)
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    return out


def long_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four long queries (9, 11, 11 and 26 keywords) chained along customers, nations and orders."""
    t = lambda name: table(spark, sf_dir, name)
    c = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).where("c_custkey < 40")
    o = t("orders").join(c, F.col("o_custkey") == F.col("c_custkey")).where("o_orderkey % 7 = 1")
    text, _ = _joined(F.col("o_orderpriority"), F.col("c_mktsegment"), F.col("c_name"), F.col("n_name"))
    rows = o.select("o_orderkey", text.alias("line")).orderBy("o_orderkey").limit(8)
    words = rows.agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("o_orderkey", "line"))), lambda r: F.split(r["line"], " "))).alias("ws"))  # eight rows
    cut = F.array(*[F.struct(F.lit(i).cast("long").alias("query_id"), F.lit(a).alias("a"), F.lit(n).alias("n")) for i, (a, n) in enumerate([(1, 9), (3, 11), (9, 11), (1, 26)], 900)])
    return words.select("ws", F.explode(cut).alias("c")).select("c.query_id", F.array_join(F.slice("ws", F.col("c.a"), F.col("c.n")), " ").alias("text"), F.lit("").alias("target"))


def rand(queries: DataFrame) -> DataFrame:
    """Every keyword of more than four letters with one random edit."""
    words = query_tokens(queries).withColumn("e", random_edit(F.col("q"), F.col("query_id"), F.col("pos")))
    text = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "e"))), lambda r: r["e"]), " ")
    return words.groupBy("query_id").agg(text.alias("text")).join(queries.select("query_id", "target"), "query_id")


def misspellings(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(MISSPELLINGS), "correct string, wrong string")


def rule(queries: DataFrame) -> DataFrame:
    """Keywords with a listed misspelling replaced by it."""
    wrong = misspellings(queries.sparkSession)
    words = query_tokens(queries).join(F.broadcast(wrong), F.col("q") == F.col("correct"), "left")  # a fixed short list
    text = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("wrong", "q").alias("e")))), lambda r: r["e"]), " ")
    return words.groupBy("query_id").agg(text.alias("text")).join(queries.select("query_id", "target"), "query_id")


def variant(queries: DataFrame, name: str) -> DataFrame:
    return {"clean": lambda q: q, "rand": rand, "rule": rule}[name](queries)


def judgments(queries: DataFrame, index: Index, reach: DataFrame) -> DataFrame:
    """(query_id, elements): all answers of the target rewrites, found without limits."""
    targets = queries.select("query_id", F.lit(1).alias("rank"), F.col("target").alias("rewrite"), segments_of(F.col("target")).alias("segments"))
    found = search.path_join(search.match(targets, index.occurrences, limit=2**31 - 1), reach)
    return found.select("query_id", "elements").distinct()


def query_log(spark: SparkSession, sf_dir: str, queries: DataFrame) -> DataFrame:
    """(query_id, session_id, ts, text): queries given the times and users of events, round robin."""
    n = queries.count()
    numbered = queries.withColumn("slot", F.row_number().over(Window.orderBy("query_id")) - 1)
    events = table(spark, sf_dir, "events", ["event_id", "ts", "user_id"]).withColumn("slot", F.pmod("event_id", F.lit(n)).cast("int"))
    return events.join(F.broadcast(numbered), "slot").select("query_id", F.col("user_id").alias("session_id"), "ts", "text")  # as many rows as queries


__all__ = ["clean", "long_queries", "rand", "rule", "variant", "judgments", "query_log", "misspellings"]
