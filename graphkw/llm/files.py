"""Binary files in the shared folder: written from tasks through ``pyarrow.fs``, read back with Spark's binaryFile source."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def put(folder: str, name: str, data: bytes) -> None:
    """Write one whole file; a repeated attempt of the same task replaces it with equal content."""
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(folder)
    store.create_dir(path, recursive=True)
    draft = f"{path}/_{name}.{uuid.uuid4().hex}"
    with store.open_output_stream(draft) as out:
        out.write(data)
    store.move(draft, f"{path}/{name}")


def make(folder: str) -> None:
    """Make the folder, so that it can be read even if no task has anything to put there."""
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(folder)
    store.create_dir(path, recursive=True)


def read(spark: SparkSession, folder: str, pattern: str) -> DataFrame:
    """(path, content) of the files whose names match; drafts of failed attempts begin with _ and are skipped."""
    return spark.read.format("binaryFile").option("pathGlobFilter", pattern).load(folder).select("path", "content")
