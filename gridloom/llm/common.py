"""Helpers shared by the corpus operators: shared folders, materialised tables, null-safe columns."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

_OWN_ROOTS: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``.

    Only where the session names none (tests on one machine) a folder of our own is made and set.
    """
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _OWN_ROOTS:
        _OWN_ROOTS[app] = "file://" + tempfile.mkdtemp(prefix="gridloom-")
        spark.sparkContext.setCheckpointDir(_OWN_ROOTS[app])
    return _OWN_ROOTS[app]


def workspace(spark: SparkSession, name: str) -> str:
    """A fresh sub-folder of the shared folder; the driver removes it when it ends."""
    path = f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"
    jvm = spark.sparkContext._jvm
    hadoop_path = jvm.org.apache.hadoop.fs.Path(path)
    fs = hadoop_path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    fs.mkdirs(hadoop_path)
    fs.deleteOnExit(hadoop_path)
    return path


def materialize(df: DataFrame, path: str) -> DataFrame:
    """Write to the shared folder and read back: cuts lineage, survives lost executors."""
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def run_tasks(df: DataFrame) -> None:
    """Runs all tasks of a frame whose rows nobody reads: they write shared files. No table is written, so on a
    mounted folder Hadoop starts no process (chmod) for each of its files."""
    df.write.format("noop").mode("overwrite").save()


def shuffle_partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def id_and_text(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Only the two columns an operator reads, null text as empty text, under fixed names."""
    return docs.select(
        F.col(f"`{id_col}`").cast("long").alias("doc_id"),
        F.coalesce(F.col(f"`{text_col}`").cast("string"), F.lit("")).alias("text"),
    )


#: Fetched copies that a worker process keeps mapped, in bytes.
KEPT_COPIES = 256 << 20
_COPIES: dict[tuple[str, str], np.ndarray] = {}


class SharedFiles:
    """Raw files in a shared folder, written whole by tasks and memory-mapped by workers.

    Local (or mounted) folders are mapped in place. From other stores a file is fetched once per worker
    process; the copy is unlinked as soon as it is mapped, and the least recently fetched ones are let
    go beyond KEPT_COPIES bytes, so nothing stays behind on a machine.
    """

    def __init__(self, uri: str):
        self.uri = uri

    def _fs(self):
        from pyarrow import fs

        return fs.FileSystem.from_uri(self.uri if "://" in self.uri or self.uri.startswith("/") else "/" + self.uri)

    def _local(self) -> str | None:
        if self.uri.startswith("file:"):
            return "/" + self.uri.removeprefix("file:").lstrip("/")
        return self.uri if "://" not in self.uri else None

    def put(self, name: str, data: bytes) -> None:
        """Atomic on a local folder: a retried or speculative task only replaces equal bytes."""
        local = self._local()
        if local is not None:
            os.makedirs(local, exist_ok=True)
            part = f"{local}/.{name}.{uuid.uuid4().hex}"
            with open(part, "wb") as out:
                out.write(data)
            os.replace(part, f"{local}/{name}")
            return
        store, base = self._fs()
        store.create_dir(base, recursive=True)
        part = f"{base}/.{name}.{uuid.uuid4().hex}"
        with store.open_output_stream(part) as out:
            out.write(data)
        store.move(part, f"{base}/{name}")

    def map(self, name: str) -> np.ndarray:
        """The bytes of a file; FileNotFoundError if no task has written it. An empty file is an empty array."""
        local = self._local()
        if local is not None:
            return _mapped(f"{local}/{name}")
        key = self.uri, name
        if key not in _COPIES:
            store, base = self._fs()
            with tempfile.TemporaryDirectory(prefix="gridloom-map-") as folder:
                with store.open_input_stream(f"{base}/{name}") as src, open(f"{folder}/copy", "wb") as out:
                    while block := src.read(1 << 24):
                        out.write(block)
                copy = _mapped(f"{folder}/copy")
            while _COPIES and len(copy) + sum(map(len, _COPIES.values())) > KEPT_COPIES:
                _COPIES.pop(next(iter(_COPIES)))
            _COPIES[key] = copy
        return _COPIES[key]


def _mapped(path: str) -> np.ndarray:
    return np.memmap(path, dtype=np.uint8, mode="r") if os.path.getsize(path) else np.zeros(0, np.uint8)


def without(docs: DataFrame, id_col: str, gone: DataFrame) -> DataFrame:
    """``docs`` less the rows whose id is in the one column of ``gone``; any other names may clash."""
    name = "gone"
    while name in docs.columns:
        name += "_"
    return docs.join(gone.toDF(name), F.col(f"`{id_col}`").eqNullSafe(F.col(name)), "left_anti")


def release_memory() -> None:
    """Hands freed memory back to the system at the end of a task: the worker lives on beside the executor."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def batch(schema: pa.Schema, **columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], type=f.type) for f in schema], schema=schema)
