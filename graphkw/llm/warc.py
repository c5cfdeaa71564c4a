"""WARC archives: write captures, read them back, assemble transactions (operator 6).

A capture is three records: a request, a response (or, where an earlier page has the same payload, a revisit) and a
metadata record; the latter two point at the first through WARC-Concurrent-To, and a revisit names the response that it
repeats by its record id in WARC-Refers-To. Every record is a gzip member of its own. Reading goes over whole archive files,
bounded in size when written; assembly joins the three kinds of records on the concurrent-to identifier and gives one nested
row a capture.

Null and empty html counts as an empty payload; long ones are written whole. Payloads under ``LEAST_BYTES`` are always
responses. Of equal payloads the smallest page_id is the original; ties of it are all responses. Equal page_ids and equal rows
stay separate captures, as request ids carry the writing task's numbers; responses of equal page_id and payload share a record
id. A null page_id is never an original unless all are null. Malformed records (no id, or a truncated member at a file's end)
are skipped. An empty table gives an empty folder and no rows. Only page_id, url and html are read, so other columns can't clash.
"""

from __future__ import annotations

import gzip
import io
import zlib

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkw.llm import files
from graphkw.llm.common import shared_dir, table

LEAST_BYTES, FILE_BYTES, LEVEL = 100, 8 << 20, 4
DATE = "2024-01-01T00:00:00Z"
_HTTP = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
_RECORDS = "record_id string, kind string, concurrent_to string, target string, refers_to string, payload_digest string, payload binary, fields map<string,string>"


def plan_captures(pages: DataFrame) -> DataFrame:
    """Adds ``digest`` (lower-case hex SHA-256), and ``original``: the smallest page_id with an equal long payload, else null."""
    html = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    marked = pages.select("page_id", "url", html.alias("payload")).withColumn("digest", F.sha2("payload", 256))
    long_ = F.octet_length("payload") >= LEAST_BYTES
    first = marked.where(long_).groupBy("digest").agg(F.min("page_id").alias("original"), F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n")
    return marked.join(first.withColumnRenamed("digest", "_d"), long_ & (F.col("digest") == F.col("_d")), "left").drop("_d")


def record(kind: str, record_id: str, target: str, block: bytes, fields: list[tuple[str, str]]) -> bytes:
    """One gzip member with a WARC/1.1 record."""
    head = [("WARC-Type", kind), ("WARC-Record-ID", f"<urn:gkw:{record_id}>"), ("WARC-Date", DATE), ("WARC-Target-URI", target), *fields, ("Content-Length", str(len(block)))]
    clean = lambda v: v.replace("\r", "%0D").replace("\n", "%0A")
    text = "WARC/1.1\r\n" + "".join(f"{k}: {clean(v)}\r\n" for k, v in head) + "\r\n"
    raw = text.encode("utf-8") + block + b"\r\n\r\n"
    pack = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)
    return pack.compress(raw) + pack.flush()


def response_id(page_id, digest: str) -> str:
    """The record id of a response, known without having seen it; short payloads are never referred to."""
    return f"page-{'' if page_id is None else page_id}-{digest}"


def capture(page_id, url, payload: bytes, digest: str, original, mark: str) -> bytes:
    """The records of one page."""
    url = url or ""
    ask, about = f"{mark}-q", f"{mark}-m"
    link = [("WARC-Concurrent-To", f"<urn:gkw:{ask}>")]
    seal = [("WARC-Payload-Digest", f"sha256:{digest}")]
    out = [record("request", ask, url, b"GET " + url.encode("utf-8", "replace") + b" HTTP/1.1\r\n\r\n", [("Content-Type", "application/http; msgtype=request")])]
    if original is None or original == page_id:
        out.append(record("response", response_id(page_id, digest), url, _HTTP + payload, [*link, *seal, ("Content-Type", "application/http; msgtype=response")]))
    else:
        out.append(record("revisit", f"{mark}-v", url, _HTTP, [*link, *seal, ("WARC-Refers-To", f"<urn:gkw:{response_id(original, digest)}>"), ("WARC-Profile", "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")]))
    facts = f"page-id: {'' if page_id is None else page_id}\r\npayload-bytes: {len(payload)}\r\n".encode()
    out.append(record("metadata", about, url, facts, [*link, ("Content-Type", "application/warc-fields")]))
    return b"".join(out)


def write(captures: DataFrame, folder: str) -> int:
    """Write all captures as archives below ``folder``; gives their number. A retried task writes the same files again."""
    files.make(folder)

    def run(batches):
        part, files_, size, held, n = TaskContext.get().partitionId(), 0, 0, [], 0

        def flush():
            nonlocal files_, size, held
            files.put(folder, f"part-{part:07d}-{files_:05d}.warc.gz", b"".join(held))
            files_, size, held = files_ + 1, 0, []

        for batch in batches:
            for page in zip(*(batch.column(c).to_pylist() for c in ("page_id", "url", "payload", "digest", "original"))):
                data = capture(*page, f"{part}-{n}")
                if held and size + len(data) > FILE_BYTES:
                    flush()
                held.append(data)
                size, n = size + len(data), n + 1
        if held:
            flush()
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], ["n"])

    done = captures.select("page_id", "url", "payload", "digest", "original").mapInArrow(run, "n long")
    return done.agg(F.sum("n")).first()[0] or 0


def parse(data: bytes):
    """(headers, block) of every whole record of an archive."""
    stream = gzip.GzipFile(fileobj=io.BytesIO(data))
    try:
        while True:
            line = stream.readline()
            if not line:
                return
            if not line.startswith(b"WARC/"):
                continue
            fields = {}
            while (line := stream.readline().rstrip(b"\r\n")) and b":" in line:
                k, v = line.split(b":", 1)
                fields[k.decode("utf-8", "replace").strip().lower()] = v.decode("utf-8", "replace").strip()
            block = stream.read(int(fields.get("content-length", "0")))
            if "warc-record-id" in fields:
                yield fields, block
    except (EOFError, OSError, zlib.error, ValueError):
        return


def read(spark: SparkSession, folder: str) -> DataFrame:
    """All records: one row each, with the payload of responses (without the HTTP head)."""
    names = ["record_id", "kind", "concurrent_to", "target", "refers_to", "payload_digest", "payload", "fields"]
    kinds = [pa.string()] * 6 + [pa.binary(), pa.map_(pa.string(), pa.string())]
    bare = lambda v: v.strip("<>").removeprefix("urn:gkw:") if v else None

    def run(batches):
        for batch in batches:
            for content in batch.column("content"):
                rows, size = [], 0
                for f, block in parse(content.as_buffer().to_pybytes()):
                    kind, payload, more = f.get("warc-type"), None, {}
                    if kind == "response":
                        payload = block.split(b"\r\n\r\n", 1)[-1]
                    elif kind == "metadata":
                        more = dict(x.split(": ", 1) for x in block.decode("utf-8", "replace").split("\r\n") if ": " in x)
                    rows.append((bare(f["warc-record-id"]), kind, bare(f.get("warc-concurrent-to")), f.get("warc-target-uri"), bare(f.get("warc-refers-to")), f.get("warc-payload-digest"), payload, list(more.items())))
                    size += len(payload or b"") + 200
                    if size > FILE_BYTES:
                        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names)
                        rows, size = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names)

    return files.read(spark, folder, "*.warc.gz").mapInArrow(run, _RECORDS)


def with_payload_facts(records: DataFrame) -> DataFrame:
    """Replaces payloads by their length and SHA-256, computed from the bytes that were read."""
    return records.withColumns({"payload_bytes": F.octet_length("payload").cast("long"), "payload_sha256": F.when(F.col("payload").isNotNull(), F.sha2("payload", 256))}).drop("payload")


def assemble(records: DataFrame) -> DataFrame:
    """One nested row a capture: (capture_id, request, response, metadata), joined on concurrent-to."""
    body = F.struct(*[c for c in records.columns if c != "concurrent_to"])
    key = F.when(F.col("kind") == "request", F.col("record_id")).otherwise(F.col("concurrent_to")).alias("capture_id")
    slots = records.select(key, "kind", body.alias("r")).where(F.col("capture_id").isNotNull())
    pick = lambda *kinds: F.first(F.when(F.col("kind").isin(*kinds), F.col("r")), ignorenulls=True)
    return slots.groupBy("capture_id").agg(pick("request").alias("request"), pick("response", "revisit").alias("response"), pick("metadata").alias("metadata"))


def op6_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = shared_dir(spark)
    write(plan_captures(table(spark, sf_dir, "pages")), folder)
    whole = assemble(with_payload_facts(read(spark, folder)))
    facts = F.col("metadata.fields")
    return whole.select(
        facts["page-id"].cast("long").alias("page_id"),
        F.coalesce("response.payload_bytes", facts["payload-bytes"].cast("long")).alias("payload_bytes"),
        F.coalesce("response.payload_sha256", F.regexp_replace("response.payload_digest", "^sha256:", "")).alias("payload_digest"),
        F.col("response.kind").alias("record_type"),
        F.regexp_extract("response.refers_to", "^page-(-?[0-9]+)-", 1).try_cast("long").alias("refers_to"),
    )


ORACLE = """
with p as (select page_id, coalesce(html, '') as html, strlen(coalesce(html, '')) as n, sha256(coalesce(html, '')) as d from pages),
f as (select d, min(page_id) as o from p where n >= 100 group by d)
select page_id, n as payload_bytes, p.d as payload_digest,
  case when n >= 100 and f.o <> page_id then 'revisit' else 'response' end as record_type,
  case when n >= 100 and f.o <> page_id then f.o end as refers_to
from p left join f on p.d = f.d
"""
