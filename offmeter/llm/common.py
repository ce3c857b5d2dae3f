"""What the training-data operators share: tables, the shared folder, words and hashes."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A-Z to a-z, every other byte as it is.
LOWER_ASCII = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))

#: Rows (of a few dozen bytes each) up to which a counted table of keys is broadcast; beyond it the join shuffles.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's spark.checkpoint.dir; where it is unset, one of ours on a single machine, and an error on a cluster."""
    context = spark.sparkContext
    found = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not found:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        found = tempfile.mkdtemp(prefix="offmeter-shared-")
    if not context.getCheckpointDir():
        context.setCheckpointDir(found)
    return found.rstrip("/")


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path in the shared folder."""
    return f"{shared_folder(spark)}/offmeter-{tag}-{uuid.uuid4().hex}"


def _file_system(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    hadoop = jvm.org.apache.hadoop.fs.Path(path)
    return hadoop.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), hadoop


def delete(spark: SparkSession, path: str) -> None:
    fs, hadoop = _file_system(spark, path)
    fs.delete(hadoop, True)


def exists(spark: SparkSession, path: str) -> bool:
    fs, hadoop = _file_system(spark, path)
    return bool(fs.exists(hadoop))


def names(spark: SparkSession, path: str) -> list[str]:
    """What a folder holds; nothing if there is none."""
    fs, hadoop = _file_system(spark, path)
    return sorted(f.getPath().getName() for f in fs.listStatus(hadoop)) if fs.exists(hadoop) else []


def mark(spark: SparkSession, path: str) -> None:
    """An empty file."""
    fs, hadoop = _file_system(spark, path)
    fs.create(hadoop, True).close()


def cut(df: DataFrame) -> DataFrame:
    """Materialise small rows in the shared folder, so that a lost executor costs no recomputation of what came before.

    A checkpoint keeps the size that Spark estimated for its plan, and a join's estimate is the product of its sides'.  In
    a loop of joins and checkpoints that number gets as long as some megabytes, and each plan on the driver computes with
    it.  So the rows come back as a table of unknown size.
    """
    session = df.sparkSession
    shared_folder(session)
    done = df.checkpoint()._jdf
    return DataFrame(session._jsparkSession.internalCreateDataFrame(done.queryExecution().analyzed().rdd(), done.schema(), False), session)


def keyed(small: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """The materialised table, marked for broadcast when its counted rows allow it."""
    return F.broadcast(small) if small.count() <= most else small


def texts_of(batch, column: str) -> list[bytes]:
    """UTF-8 bytes of an Arrow string column; null gives b''."""
    import pyarrow as pa

    found = batch.column(batch.schema.get_field_index(column))
    return [x or b"" for x in found.cast(pa.large_binary()).to_pylist()]


def words(text: bytes, lower: bool = False) -> list[bytes]:
    """Maximal runs of bytes other than blank, tab, line feed, vertical tab, form feed and carriage return."""
    return (text.translate(LOWER_ASCII) if lower else text).split()


def word_hashes(parts: list[bytes], seed: int = 0) -> np.ndarray:
    digest = xxhash.xxh3_64_intdigest
    return np.fromiter((digest(w, seed) for w in parts), np.uint64, len(parts))


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit values (multiply and shift)."""
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def window_hashes(hashes: np.ndarray, width: int, seed: int = 1) -> np.ndarray:
    """A 64-bit value for each run of `width` consecutive word hashes (order counts); empty when there are fewer."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    odd = np.random.default_rng(seed * 1_000_003 + width).integers(1, 2**63, width, np.uint64) * np.uint64(2) + np.uint64(1)
    total = np.zeros(n, np.uint64)
    for k in range(width):
        total += hashes[k : k + n] * odd[k]
    return mixed(total)


def chunks_by_bytes(ids: list, texts: list[bytes], most: int):
    """Slices of a batch holding about `most` bytes each (one text may exceed it)."""
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= most:
            yield ids[start : i + 1], texts[start : i + 1]
            start, size = i + 1, 0
    if start < len(texts):
        yield ids[start:], texts[start:]


def unused(df: DataFrame, name: str) -> str:
    """The name, or one like it, that no column of df has (in any case)."""
    taken = {c.lower() for c in df.columns}
    return next(n for n in (name, *(f"{name}_{k}" for k in range(len(taken) + 1))) if n.lower() not in taken)
