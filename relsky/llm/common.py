"""Helpers shared by the training-data operators."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The folder every executor can reach, ``spark.checkpoint.dir`` of the session. Only where that is not set and the
    session runs on this machine alone (tests) a temporary folder takes its place; on a cluster it must be set."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        jdir = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = jdir.get() if jdir.isDefined() else None
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="relsky-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def _files(spark: SparkSession, path: str):
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    return jpath.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), jpath


_MADE: list[str] = []


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path below the shared folder. It is removed when the application ends, or by ``discard``."""
    path = f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
    files, jpath = _files(spark, path)
    files.deleteOnExit(jpath) or (files.mkdirs(jpath) and files.deleteOnExit(jpath))
    _MADE.append(path)
    return path


def made() -> int:
    """How many scratch paths there are; a mark for ``discard``."""
    return len(_MADE)


def discard(spark: SparkSession, since: int, keep: int = 1) -> None:
    """Removes the scratch paths made after the mark but for the last ``keep``. Frames that read them must be done with."""
    for path in _MADE[since : len(_MADE) - keep]:
        files, jpath = _files(spark, path)
        files.delete(jpath, True)
    del _MADE[since : len(_MADE) - keep]


def saved(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: the lineage ends there, and a lost
    executor costs no more than a re-read."""
    path = scratch(df.sparkSession, tag)
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class SharedFiles:
    """Plain files below a URI, from any executor: the local API for ``file:`` and bare paths,
    Arrow's file systems for the rest."""

    def __init__(self, root: str):
        self.root = root
        scheme = root.split(":", 1)[0] if "://" in root or root.startswith("file:") else "file"
        self.local = scheme == "file"
        if self.local:
            self.base = "/" + root.removeprefix("file:").lstrip("/") if root.startswith("file:") else root
        else:
            from pyarrow import fs

            self.fs, self.base = fs.FileSystem.from_uri(root)

    def write(self, name: str, parts) -> int:
        """Write the byte strings of ``parts`` as one file; the name appears only when complete,
        so a task that is run again replaces it as a whole."""
        path, size = f"{self.base}/{name}", 0
        tmp = f"{path}.{uuid.uuid4().hex}.tmp"
        if self.local:
            os.makedirs(os.path.dirname(path), exist_ok=True)
            with open(tmp, "wb") as out:
                for part in parts:
                    size += out.write(part)
            os.replace(tmp, path)
            return size
        self.fs.create_dir(os.path.dirname(path), recursive=True)
        with self.fs.open_output_stream(tmp) as out:
            for part in parts:
                out.write(part)
                size += len(part)
        self.fs.move(tmp, path)
        return size

    def read(self, name: str) -> bytes:
        path = f"{self.base}/{name}"
        if self.local:
            with open(path, "rb") as src:
                return src.read()
        with self.fs.open_input_file(path) as src:
            return src.read()


def release_memory() -> None:
    """Hands memory that is free within this Python worker back to the system: workers outlive their stage, and what
    they keep is missing in the next one."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        return


def words_pattern() -> str:
    """Runs of anything but the six ASCII white-space characters."""
    return "[^\\x20\\x09-\\x0D]+"


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(words_pattern())).cast("long")


def by_bytes(batch, column: str, limit: int = 8 << 20):
    """Slices of an Arrow batch whose ``column`` (strings) holds about ``limit`` bytes at most; a
    single longer row is a slice of its own."""
    import numpy as np
    import pyarrow.compute as pc

    if batch.num_rows == 0:
        return
    size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    part = (np.cumsum(size) - size) // limit
    cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
    for a, b in zip(cuts, cuts[1:], strict=False):
        yield batch.slice(a, b - a)
