"""Token counts of a document's sections, from one encoding of the whole document.

A document is encoded once.  Its byte-level tokens tile its bytes, so their offsets are running sums of token widths;
sections (lines by default, each with its line end) tile them too.  Tokens join sections by interval: a token inside one
section counts there; one that crosses a boundary goes by the rule
  'first'  to the section that holds its first byte,
  'most'   to the section that holds most of its bytes, the earlier one on a tie (default).
So counts over a document's sections always add up to its tokens.

Nulls: a null text is empty; an empty document has one section without tokens.  A null doc_id is kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .packing import encode, encoder, vocabulary

RULES = ("first", "most")
_WIDTHS: dict[str, np.ndarray] = {}


def widths(path: str) -> np.ndarray:
    """Bytes of each token id."""
    if path not in _WIDTHS:
        table = encoder(path)
        _WIDTHS[path] = np.fromiter((len(table.decode_single_token_bytes(k)) for k in range(table.n_vocab)), np.int64, table.n_vocab)
    return _WIDTHS[path]


def line_starts(data: bytes) -> np.ndarray:
    """Start of each section, 0 first: a section ends after its line feed."""
    breaks = np.flatnonzero(np.frombuffer(data, np.uint8) == 10) + 1
    return np.concatenate(([0], breaks[breaks < len(data)]))


def attribute(token_ends: np.ndarray, starts: np.ndarray, size: int, rule: str = "most") -> tuple[np.ndarray, np.ndarray]:
    """Tokens counted in each section, and how many of those cross a boundary."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    begins = np.concatenate(([0], token_ends[:-1])) if len(token_ends) else token_ends
    first = np.searchsorted(starts, begins, "right") - 1
    last = np.searchsorted(starts, token_ends - 1, "right") - 1
    crossing = np.flatnonzero(first != last)
    owner = first.copy()
    if rule == "most":
        edges = np.append(starts, size)
        for k in crossing:  # few: tokens that hold a line end and what follows
            parts = np.arange(first[k], last[k] + 1)
            held = np.minimum(edges[parts + 1], token_ends[k]) - np.maximum(edges[parts], begins[k])
            owner[k] = parts[int(np.argmax(held))]
    return np.bincount(owner, minlength=len(starts)), np.bincount(owner[crossing], minlength=len(starts))


def section_tokens(documents: DataFrame, rule: str = "most", path: str | None = None) -> DataFrame:
    """doc_id, section, start_byte, end_byte, n_tokens, n_crossing, doc_tokens of every section."""
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    path = path or vocabulary()
    schema = "doc_id long, section int, start_byte long, end_byte long, n_tokens long, n_crossing long, doc_tokens long"

    def count(batches):
        width = widths(path)
        for batch in batches:
            ids = pa.array(batch.column("doc_id"))
            rows, counts = [], []
            for text in batch.column("text").to_pylist():
                data = (text or "").encode()
                tokens = encode(path, text or "")
                ends = np.cumsum(width[tokens])
                starts = line_starts(data)
                if len(ends) and ends[-1] != len(data):
                    raise ValueError("tokens don't tile the text")
                got, crossing = attribute(ends, starts, len(data), rule)
                rows.append(np.stack((np.arange(len(starts)), starts, np.append(starts[1:], len(data)), got, crossing, np.full(len(starts), len(tokens)))))
                counts.append(len(starts))
            flat = np.concatenate(rows, axis=1) if rows else np.empty((6, 0), np.int64)
            take = pa.array(np.repeat(np.arange(len(counts)), counts))
            columns = [ids.take(take), pa.array(flat[0].astype(np.int32)), *(pa.array(c.astype(np.int64)) for c in flat[1:])]
            yield pa.RecordBatch.from_arrays(columns, names=[x.split()[0] for x in schema.split(", ")])

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(count, schema)


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every section of every document."""
    return section_tokens(common.table(spark, sf_dir, "documents"))
