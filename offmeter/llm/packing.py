"""Packing token runs into fixed-length sequences, shortest pack first over the histogram of lengths.

Documents are encoded whole and end in id 1; runs beyond the sequence length are cut.  The histogram has at most
`size` rows whatever the corpus, so the plan is made on the driver from counts alone: lengths go from longest to
shortest, each into the pattern that holds least so far, and only the counts of patterns change.  Pieces then find
their place by rank within their length; ranks come from per-bucket counts, so no length meets in one task.

Nulls: a null text is empty (the end id alone).  A null doc_id is kept.  Equal doc_ids are separate documents.
"""

from __future__ import annotations

import base64
import zlib
from bisect import insort
from collections import defaultdict
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common

SIZE = 2048
END_ID = 1
BUCKETS = 256


@lru_cache(maxsize=4)
def encoder(path: str):
    """The byte-level BPE of a `tokenizers` file, run from its rank table beside it (same ids, about four times as fast)."""
    import tiktoken
    from offmeter._tokenizer_assets import PATTERN

    with open(path.removesuffix(".json") + ".tiktoken", "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("byte_bpe", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={"<|endoftext|>": len(ranks)})


def encode(path: str, text: str) -> np.ndarray:
    return np.asarray(encoder(path).encode_to_numpy(text, allowed_special="all"), np.uint32)


def vocabulary() -> str:
    from offmeter import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.json"))


def pieces(documents: DataFrame, size: int = SIZE, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens (and ids) of every piece."""
    path = path or vocabulary()
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long" + ", ids array<int>" * with_ids

    def cut(batches):
        for batch in batches:
            out = [[] for _ in range(5 + with_ids)]
            for doc, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist()):
                ids = np.append(encode(path, text or ""), np.uint32(END_ID)).astype("<u4")
                for start in range(0, len(ids), size):
                    part = ids[start : start + size]
                    for column, x in zip(out, (doc, start, len(part), zlib.crc32(part.tobytes()), len(ids), part.astype(np.int32) if with_ids else None)):
                        column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out[:5]] + [pa.array(c, pa.list_(pa.int32())) for c in out[5:]], names=[x.split()[0] for x in schema.split(", ")])

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(cut, schema)


def plan(histogram: dict[int, int], size: int = SIZE) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, end rank, run, first sequence, offset): pieces of that length and rank go `run` to a sequence from there."""
    open_packs: dict[int, list[list]] = defaultdict(list)  # by room left: [count, runs], runs as (length, times)
    rooms: list[int] = []  # ascending
    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left:
            room = rooms[-1] if rooms and rooms[-1] >= length else size
            if room == size and not (rooms and rooms[-1] == size):
                packs, runs = left, []
            else:
                packs, runs = open_packs[room].pop()
                if not open_packs[room]:
                    rooms.pop()
                if packs > left:
                    if not open_packs[room]:
                        rooms.append(room)
                    open_packs[room].append([packs - left, runs])
                    packs = left
            runs = [*runs[:-1], (length, runs[-1][1] + 1)] if runs and runs[-1][0] == length else [*runs, (length, 1)]
            rest = room - length
            if not open_packs[rest]:
                insort(rooms, rest)
            open_packs[rest].append([packs, runs])
            left -= packs
    rows, used, sequence = [], defaultdict(int), 0
    for room in sorted(open_packs):
        for packs, runs in open_packs[room]:
            offset = 0
            for length, times in runs:
                rows.append((length, used[length], used[length] + packs * times, times, sequence, offset))
                used[length] += packs * times
                offset += length * times
            sequence += packs
    return rows


def ranked(rows: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """Adds rank (from 0) within each length, by bucket, doc_id and start."""
    spread = rows.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(buckets)).cast("int"))
    counts = spread.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = common.cut(counts.select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead")))
    own = Window.partitionBy("length", "bucket").orderBy("doc_id", "start", "ids_crc32")
    numbered = spread.withColumn("own", F.row_number().over(own) - 1)
    # offsets has at most size x buckets rows, whatever the corpus
    return numbered.join(F.broadcast(offsets), ["length", "bucket"]).withColumn("rank", F.col("ahead") + F.col("own")).drop("bucket", "own", "ahead")


def pack(documents: DataFrame, size: int = SIZE, path: str | None = None) -> DataFrame:
    """Every piece with its sequence_id and offset."""
    spark = documents.sparkSession
    rows = common.cut(pieces(documents, size, path))
    histogram = {r["length"]: r["n"] for r in rows.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `size` rows
    slots = spark.createDataFrame(plan(histogram, size) or [(0, 0, 0, 1, 0, 0)], "at long, low long, high long, run long, first long, base long")
    place = ranked(rows).join(F.broadcast(slots), (F.col("length") == F.col("at")) & (F.col("rank") >= F.col("low")) & (F.col("rank") < F.col("high")))
    within = F.col("rank") - F.col("low")
    return place.select(
        "doc_id", "start", "length", "ids_crc32", "doc_tokens",
        (F.col("first") + F.floor(within / F.col("run"))).cast("long").alias("sequence_id"), (F.col("base") + F.pmod(within, F.col("run")) * F.col("length")).alias("offset"),
    )


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's tokens in sequences of at most 2048, one row a piece."""
    return pack(common.table(spark, sf_dir, "documents"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline: what is left, packed."""
    return pack(docs)
