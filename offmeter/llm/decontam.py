"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, exact weighted shingles.

Words are lower-cased (A-Z), ASCII punctuation parts them.  An item of L words meets the windows of L words of each
whole document; a shorter document is one window.  A window that shares no five-word shingle with any item has similarity 0 to all, so fingerprints
are made only where shingles of the benchmark occur; there every window that holds one is fingerprinted.  Fingerprints
have 256 bits in 16 blocks.  The index holds each item under its 16 block values and all values at one error, a window
looks up its block values and all at one error, so the two meet wherever a block differs in at most two bits: by the
pigeonhole principle all pairs within RADIUS = 47 meet, and of pairs farther apart all but a few.  Candidates within FAR
bits then need exact weighted Jaccard similarity of their distinct shingles, at least 0.8; a shingle weighs
1 + ln(items / items that hold it).  At similarity 0.8 the expected distance is 39 bits with deviation 6: FAR lies six
deviations off, and all 16 blocks differ in three bits or more for 2 pairs in a million.  Of random pairs 3 % meet.

An item of one to four words has no shingle; it matches wherever exactly its words follow one another.

Items go out in slices of about SLICE, so that the tables of one slice are bounded.  Weights are of the whole benchmark:
items are counted, and the shingles that two or more items hold, with their holders, go whole to every slice; a shingle
of one item weighs what an unknown one does.  The union over slices is thus what one slice would give.

Nulls: a null text or item is empty and matches nothing; a null doc_id or item_id is carried.  Items with equal
texts all match.  Empty tables give no rows.
"""

from __future__ import annotations


import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

SHINGLE, BLOCKS, WIDTH = 5, 16, 16
BITS = BLOCKS * WIDTH
#: Errors allowed in a block by the index and by the query.
ERRORS = 1 + 1
RADIUS, FAR = BLOCKS * (ERRORS + 1) - 1, 73
SIMILARITY = 0.8
SLICE, PART = 32_768, 512
CHUNK_BYTES = 8 << 20
#: A-Z to a-z, ASCII punctuation and control bytes to blanks.
_PLAIN = bytes(b if b >= 128 or 48 <= b <= 57 or 97 <= b <= 122 else b + 32 if 65 <= b <= 90 else 32 for b in range(256))
_POPCOUNT = np.array([bin(b).count("1") for b in range(256)], np.uint8)
#: No error, or one in any bit.
_FLIPS = np.array([0, *(1 << b for b in range(WIDTH))], np.uint16)


def item_words(text: bytes) -> list[bytes]:
    return text.translate(_PLAIN).split()


def signs(shingles: np.ndarray) -> np.ndarray:
    """+1 and -1 for each bit of each shingle hash."""
    parts = [common.mixed(shingles ^ np.uint64(0xA0761D6478BD642F * (2 * k + 1) & (1 << 64) - 1)) for k in range(BITS // 64)]
    bits = np.unpackbits(np.stack(parts, axis=1).view(np.uint8).reshape(len(shingles), -1), axis=1)
    return bits.astype(np.float32) * 2 - 1


def fingerprint(sums: np.ndarray) -> np.ndarray:
    """Rows of 16-bit blocks from rows of weighted sums."""
    return np.packbits(sums > 1e-9, axis=1).view(np.uint16)


def near_values(prints: np.ndarray) -> np.ndarray:
    """rows x flips x blocks: the table places of a fingerprint's block values and of all values at one error."""
    return (prints[:, None, :] ^ _FLIPS[None, :, None]).astype(np.int64) + np.arange(BLOCKS) * (1 << WIDTH)


def distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return _POPCOUNT[np.ascontiguousarray(a ^ b).view(np.uint8)].sum(axis=1, dtype=np.int64)


class Benchmark:
    """Shingles, weights and the fingerprint index of a slice of items.

    total: (items, shingles of two or more items in order, their holders) of the whole benchmark, where this is a part.
    """

    def __init__(self, ids: list, texts: list[bytes], total: tuple[int, np.ndarray, np.ndarray] | None = None):
        self.ids = ids
        parts = [item_words(t) for t in texts]
        self.short: dict[bytes, list[int]] = {}
        sets = {}
        for k, p in enumerate(parts):
            if len(p) >= SHINGLE:
                sets[k] = common.window_hashes(common.word_hashes(p), SHINGLE)
            elif p:
                self.short.setdefault(b" ".join(p), []).append(k)
        self.short_hashes = {n: np.unique([common.window_hashes(common.word_hashes(x.split()), n)[0] for x in self.short if x.count(b" ") == n - 1]) for n in {x.count(b" ") + 1 for x in self.short}}
        self.distinct = {k: np.unique(s) for k, s in sets.items()}
        self.shingles, counts = np.unique(np.concatenate([*self.distinct.values(), np.empty(0, np.uint64)]), return_counts=True)
        size, self.common, held = total or (len(ids), self.shingles[counts > 1], counts[counts > 1])
        self.top = 1 + np.log(max(1, size))
        self.weights = 1 + np.log(max(1, size) / held)
        self.gate = np.zeros(1 << 20, bool)
        self.gate[(self.shingles >> np.uint64(44)).astype(np.int64)] = True
        self.items = np.array(sorted(sets), np.int64)
        self.lengths = np.array([len(parts[k]) for k in self.items], np.int64)
        self.prints = np.empty((0, BLOCKS), np.uint16)
        if len(self.items):
            self.prints = fingerprint(np.stack([(signs(sets[k]) * self.weight(sets[k])[:, None]).sum(axis=0) for k in self.items.tolist()]))
        places = near_values(self.prints).ravel()
        order = np.argsort(places, kind="stable")
        self.first = np.concatenate(([0], np.cumsum(np.bincount(places, minlength=BLOCKS << WIDTH)))).astype(np.int32)
        self.held = np.repeat(np.arange(len(self.items), dtype=np.int32), len(_FLIPS) * BLOCKS)[order]
        holders: dict[int, set[int]] = {}
        for k, length in zip(self.items.tolist(), self.lengths.tolist()):
            for s in np.searchsorted(self.shingles, self.distinct[k]).tolist():
                holders.setdefault(s, set()).add(length)
        self.holders = [sorted(holders[s]) for s in range(len(self.shingles))]

    def find(self, shingles: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(positions, which benchmark shingle) of the shingles that some item holds."""
        at = np.flatnonzero(self.gate[(shingles >> np.uint64(44)).astype(np.int64)]) if len(self.shingles) else np.empty(0, np.int64)
        where = np.searchsorted(self.shingles, shingles[at])
        ok = where < len(self.shingles)
        at, where = at[ok], where[ok]
        ok = self.shingles[where] == shingles[at]
        return at[ok], where[ok]

    def weight(self, shingles: np.ndarray) -> np.ndarray:
        out = np.full(len(shingles), self.top)
        if len(self.common):
            where = np.minimum(np.searchsorted(self.common, shingles), len(self.common) - 1)
            known = self.common[where] == shingles
            out[known] = self.weights[where[known]]
        return out

    def similarity(self, window: np.ndarray, item: int) -> float:
        a, b = np.unique(window), self.distinct[item]
        both = self.weight(np.intersect1d(a, b, assume_unique=True)).sum()
        return float(both / (self.weight(a).sum() + self.weight(b).sum() - both))

    def match(self, shingles: np.ndarray, at: np.ndarray, which: np.ndarray, least: float) -> dict[int, tuple[float, int]]:
        """Items that some window of a document matches: similarity and first word of the best window."""
        starts: dict[int, list] = {}
        for i, s in zip(at.tolist(), which.tolist()):
            for length in self.holders[s]:
                starts.setdefault(length, []).append(i)
        found: dict[int, tuple[float, int]] = {}
        for length, hits in starts.items():
            span = length - SHINGLE + 1
            if len(shingles) < span:
                self._runs(shingles, np.zeros(1, np.int64), len(shingles), length, least, found)
                continue
            mark = np.zeros(len(shingles) + 1, np.int64)
            hits = np.array(hits)
            np.add.at(mark, np.maximum(0, hits - span + 1), 1)
            np.add.at(mark, hits + 1, -1)
            begin = np.flatnonzero((np.cumsum(mark[:-1]) > 0)[: len(shingles) - span + 1])
            for run in np.split(begin, np.flatnonzero(np.diff(begin) > span) + 1):
                for at_ in range(0, len(run), PART):
                    self._runs(shingles, run[at_ : at_ + PART], span, length, least, found)
        return found

    def meeting(self, prints: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
        """(rows of prints, positions in self.items) of the pairs of this length that meet in a block and lie within FAR."""
        places = near_values(prints).reshape(len(prints), -1)
        lengths = self.first[places + 1] - self.first[places]
        each = lengths.sum(axis=1)
        ends = np.cumsum(lengths.ravel())
        spread = np.repeat(self.first[places].ravel() - ends + lengths.ravel(), lengths.ravel()) + np.arange(ends[-1])
        item, row = self.held[spread], np.repeat(np.arange(len(prints)), each)
        own = self.lengths[item] == length
        pairs = np.unique(row[own] * len(self.items) + item[own])
        row, item = np.divmod(pairs, max(1, len(self.items)))
        close = distance(prints[row], self.prints[item]) <= FAR
        return row[close], item[close]

    def _runs(self, shingles, begin, span, length, least, found) -> None:
        low, high = begin[0], begin[-1] + span
        area = shingles[low:high]
        sums = np.cumsum(np.concatenate((np.zeros((1, BITS)), signs(area) * self.weight(area)[:, None])), axis=0)
        rows, items = self.meeting(fingerprint(sums[begin - low + span] - sums[begin - low]), length)
        for x, y in zip(rows.tolist(), items.tolist()):
            item, start = int(self.items[y]), int(begin[x])
            value = self.similarity(shingles[start : start + span], item)
            if value >= least and value > found.get(item, (0, 0))[0]:
                found[item] = (value, start)


def _shared_shingles(items: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that two or more items hold, in order, and how many hold each."""

    def distinct(batches):
        for batch in batches:
            found = [np.unique(common.window_hashes(common.word_hashes(item_words(t)), SHINGLE)) for t in common.texts_of(batch, "text")]
            yield pa.RecordBatch.from_pydict({"shingle": pa.array(np.concatenate([*found, np.empty(0, np.uint64)]).view(np.int64))})

    found = items.select("text").mapInArrow(distinct, "shingle long").groupBy("shingle").count().where("count > 1").toArrow()
    shingles, counts = (found.column(c).to_numpy().astype(np.int64) for c in ("shingle", "count"))
    order = np.argsort(shingles.view(np.uint64))
    return shingles.view(np.uint64)[order], counts[order]


def _slices(benchmark: DataFrame):
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = items.count()
    slices = -(-size // SLICE)
    total = (size, *_shared_shingles(items)) if slices > 1 else None
    for k in range(slices):
        part = items if slices == 1 else items.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(2 * slices)).isin(2 * k, 2 * k + 1))
        rows = part.collect()
        yield Benchmark([r["item_id"] for r in rows], [r["text"].encode() for r in rows], total)


def hits(texts: list[bytes], items: Benchmark, least: float) -> dict[int, dict[int, tuple[float, int]]]:
    """For each text that matches: its items."""
    parts = [item_words(t) for t in texts]
    counts = np.array([len(p) for p in parts], np.int64)
    hashes = common.word_hashes([w for p in parts for w in p])
    shingles = common.window_hashes(hashes, SHINGLE)
    owner = np.repeat(np.arange(len(parts)), counts)
    ends = np.cumsum(counts)
    at, which = items.find(shingles)
    if len(at):
        inside = owner[at] == owner[at + SHINGLE - 1]
        at, which = at[inside], which[inside]
    out: dict[int, dict[int, tuple[float, int]]] = {}
    for a, b in zip(*(lambda c: (c, np.append(c[1:], len(at))))(np.flatnonzero(np.diff(owner[at], prepend=-1)))) if len(at) else ():
        k = int(owner[at[a]])
        first = ends[k] - counts[k]
        found = items.match(shingles[first : ends[k] - SHINGLE + 1], at[a:b] - first, which[a:b], least)
        if found:
            out[k] = found
    for n, short in items.short_hashes.items():
        windows = common.window_hashes(hashes, n)
        for i in np.flatnonzero(np.isin(windows, short)).tolist():
            k = int(owner[i])
            start = i - int(ends[k] - counts[k])
            for item in items.short.get(b" ".join(parts[k][start : start + n]), ()):  # a window over a document's end has too few words
                if start + n <= counts[k]:
                    out.setdefault(k, {}).setdefault(item, (1.0, start))
    return out


def contaminated(documents: DataFrame, benchmark: DataFrame, least: float = SIMILARITY) -> DataFrame:
    """doc_id, item_id, similarity, start_word (of the best window) for every document and item that match."""
    schema = "doc_id long, item_id long, similarity double, start_word long"
    text = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    result = documents.sparkSession.createDataFrame([], schema)

    for items in _slices(benchmark):

        def scan(batches, items=items):
            for batch in batches:
                ids, texts = batch.column("doc_id").to_pylist(), common.texts_of(batch, "text")
                for some, parts in common.chunks_by_bytes(ids, texts, CHUNK_BYTES):
                    rows = [(some[k], items.ids[i], *v) for k, found in hits(parts, items, least).items() for i, v in sorted(found.items())]
                    if rows:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.float64(), pa.int64()))], names=["doc_id", "item_id", "similarity", "start_word"])

        result = result.unionByName(text.mapInArrow(scan, schema))
    return result


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every match of a document and a benchmark item."""
    return contaminated(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline: documents with a benchmark item go."""
    text = F.col(next(c for c in docs.columns if c.lower() == "text")).cast("string")
    for items in _slices(common.table(spark, sf_dir, "benchmark")):

        def clean(texts: pd.Series, items=items) -> pd.Series:
            data, bad, at = [(t or "").encode() for t in texts], set(), 0
            for _, parts in common.chunks_by_bytes(list(range(len(data))), data, CHUNK_BYTES):
                bad |= {at + k for k in hits(parts, items, SIMILARITY)}
                at += len(parts)
            return pd.Series([k not in bad for k in range(len(data))], dtype=bool)

        docs = docs.where(F.pandas_udf(lambda texts, clean=clean: clean(texts), "boolean")(text))
    return docs
