"""Streams of queries: rewriting against a static index, rates, sessions, repeats, clicks."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from graphkw.operators import rewrite as R
from graphkw.params import RewriteParams
from graphkw.plans.index import Index

LOG = "query_id long, session_id long, ts timestamp, text string"


def read_log(spark: SparkSession, folder: str, schema: str = LOG, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def rewrite_queries(log: DataFrame, index: Index, p: RewriteParams, path: str, checkpoint: str, mode: str = "connected"):
    """A started query that appends the best rewrites of each arriving batch to ``path``; a batch that is repeated overwrites itself."""

    def batch(df: DataFrame, number: int) -> None:
        if df.isEmpty():
            return
        out = R.top_k(df.select("query_id", "text").distinct(), index, p, mode=mode)
        out.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return log.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def rates(log: DataFrame, kind: str = "tumbling", size: str = "1 hour", slide: str = "30 minutes", gap: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """(start, end, queries) per tumbling or sliding window, or (session_id, ...) per session; late rows fall to the watermark."""
    marked = log.withWatermark("ts", late)
    if kind == "session":
        grouped = marked.groupBy("session_id", F.session_window("ts", gap).alias("w"))
    else:
        grouped = marked.groupBy((F.window("ts", size) if kind == "tumbling" else F.window("ts", size, slide)).alias("w"))
    out = grouped.agg(F.count(F.lit(1)).alias("queries"))
    keys = ["session_id"] if kind == "session" else []
    return out.select(*keys, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "queries")


def dedup(log: DataFrame, late: str = "1 hour") -> DataFrame:
    """The first of equal queries of a session within the watermark."""
    return log.withWatermark("ts", late).dropDuplicatesWithinWatermark(["session_id", "text"])


def clicks(log: DataFrame, events: DataFrame, within: str = "10 minutes", late: str = "1 hour") -> DataFrame:
    """Queries with the clicks of the same user in the time after them: an interval join of two streams."""
    q = log.withWatermark("ts", late).alias("q")
    c = events.where("event_type = 'click'").withWatermark("ts", late).alias("c")
    near = F.expr(f"c.user_id = q.session_id and c.ts >= q.ts and c.ts <= q.ts + interval {within}")
    return q.join(c, near).select("q.query_id", "q.session_id", F.col("q.ts").alias("asked"), "c.event_id", F.col("c.ts").alias("clicked"))


def session_context(log: DataFrame, keep: int = 5, idle_ms: int = 3_600_000) -> DataFrame:
    """(session_id, ts, text, recent): each query with the last ``keep`` keywords of its session before it, by custom state.

    A session that gets nothing for ``idle_ms`` of processing time loses its state.
    """

    def update(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        recent = list(state.get[0]) if state.exists else []
        rows = pd.concat(list(frames)).sort_values(["ts", "query_id"])
        out = []
        for r in rows.itertuples():
            out.append((key[0], r.ts, r.text, " ".join(recent)))
            recent = (recent + str(r.text or "").lower().split())[-keep:]
        state.update((recent,))
        state.setTimeoutDuration(idle_ms)
        yield pd.DataFrame(out, columns=["session_id", "ts", "text", "recent"])

    return log.groupBy("session_id").applyInPandasWithState(update, "session_id long, ts timestamp, text string, recent string", "recent array<string>", "append", GroupStateTimeout.ProcessingTimeTimeout)
