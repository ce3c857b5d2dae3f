"""Substring dedup over a log-structured fingerprint index of word windows.

A window is WIDTH consecutive words of one document.  A word goes if a window over it also starts in an earlier document:
one of an earlier batch, or one with a smaller doc_id in its own batch; windows are judged on the input.

Fingerprints are the hashes of windows of half that width, thinned out: of the short windows inside a window the one with
the least hash is its anchor, so equal windows have equal anchors, and neighbouring windows mostly share one.  The index
holds two kinds of sorted immutable runs by bucket of the hash space:
  anchors: each anchor met, with the document that holds it, or a mark that several do;
  windows: 128-bit digests, from two independent hashes of every word, of the windows under anchors that several hold.
A batch adds its own run of each kind, no more, and what history knows already is not written again.  A batch is judged in
two merge joins with history.  The first finds the anchors that several documents hold; the windows under those, of the
batch and of the one earlier document that until now held the anchor alone, are then verified: their digests meet each
other and the historical ones.  When a level holds FAN runs they are merged into one run of the next level; a merged run
supersedes those whose batches it covers, so a crash between writing it and deleting them does no harm.

Inside a chunk repeats are found before anything is shuffled, so a passage that a third of all documents share costs
each chunk one entry for each of its windows, not one for each document.

Nulls: a null text has no words.  Documents with a null doc_id keep all words and shadow nobody.  Rows of one batch that
share a doc_id do not shadow one another; a doc_id that comes again in a later batch is a later document.  Empty tables
give empty results.
"""

from __future__ import annotations

import hashlib
import re
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

WIDTH = 13
BATCHES, FAN = 3, 2
CHUNK_BYTES = 4 << 20
BUCKET_BYTES = 8 << 20
MIN_BUCKETS, MAX_BUCKETS = 16, 1 << 20
RUN, LOCAL, HISTORY = 0, 1, 2
_HEAD = struct.Struct("<qqB")


def _planes(x: np.ndarray, width: int) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.uint8).reshape(len(x), 8)[:, :width]


def _pack_hashes(hashes: np.ndarray) -> bytes:
    """Sorted hashes: the low five bytes of each, and deflated steps of the rest."""
    steps = np.diff(hashes >> np.uint64(40), prepend=np.uint64(0)).astype("<u4")
    high = zlib.compress(steps.view(np.uint8).reshape(-1, 4).T.tobytes(), 1)
    return struct.pack("<i", len(high)) + high + _planes(hashes, 5).tobytes()


def _unpack_hashes(data: bytes, at: int, n: int) -> tuple[np.ndarray, int]:
    (size,) = struct.unpack_from("<i", data, at)
    at += 4
    steps = np.frombuffer(zlib.decompress(data[at : at + size]), np.uint8).reshape(4, n).T.copy().view("<u4").ravel()
    low = _wide(np.frombuffer(data, np.uint8, 5 * n, at + size), n, 5)
    return (np.cumsum(steps.astype(np.uint64)) << np.uint64(40)) | low, at + size + 5 * n


def _wide(raw: np.ndarray, n: int, width: int) -> np.ndarray:
    out = np.zeros((n, 8), np.uint8)
    out[:, :width] = raw.reshape(n, width)
    return out.view(np.uint64).ravel()


def pack_run(hashes: np.ndarray, counts: np.ndarray, docs: np.ndarray) -> bytes:
    """A sorted run as bytes: hashes, whether a count is over 1 (a bit each), doc_ids in as few bytes as they need."""
    base = int(docs.min())
    width = max(1, (int(docs.max()) - base).bit_length() + 7 >> 3)
    return _HEAD.pack(len(hashes), base, width) + _pack_hashes(hashes) + np.packbits(counts > 1).tobytes() + _planes((docs - base).astype(np.uint64), width).tobytes()


def unpack_run(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(hashes, counts of 1 or 2, doc_ids)."""
    n, base, width = _HEAD.unpack_from(data)
    hashes, at = _unpack_hashes(data, _HEAD.size, n)
    bits = -(-n // 8)
    counts = np.unpackbits(np.frombuffer(data, np.uint8, bits, at), count=n) + 1
    return hashes, counts, _wide(np.frombuffer(data, np.uint8, width * n, at + bits), n, width).astype(np.int64) + base


def pack_pairs(docs: np.ndarray, hashes: np.ndarray) -> bytes:
    """Pairs sorted by doc_id, the doc_ids deflated as steps."""
    order = np.argsort(docs, kind="stable")
    steps = zlib.compress(np.diff(docs[order], prepend=0).astype(np.int64).view(np.uint8).reshape(-1, 8).T.tobytes(), 1)
    return struct.pack("<qq", len(docs), len(steps)) + steps + hashes[order].tobytes()


def unpack_pairs(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    n, size = struct.unpack_from("<qq", data)
    steps = np.frombuffer(zlib.decompress(data[16 : 16 + size]), np.uint8).reshape(8, n).T.copy().view(np.int64).ravel()
    return np.cumsum(steps), np.frombuffer(data[16 + size :], np.uint64)


def pack_digests(first: np.ndarray, second: np.ndarray, docs: np.ndarray | None) -> bytes:
    """Sorted 128-bit digests, with doc_ids or (history) without."""
    base = int(docs.min()) if docs is not None else 0
    width = max(1, (int(docs.max()) - base).bit_length() + 7 >> 3) if docs is not None else 0
    tail = _planes((docs - base).astype(np.uint64), width).tobytes() if docs is not None else b""
    return _HEAD.pack(len(first), base, width) + _pack_hashes(first) + second.tobytes() + tail


def unpack_digests(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray | None]:
    n, base, width = _HEAD.unpack_from(data)
    first, at = _unpack_hashes(data, _HEAD.size, n)
    second = np.frombuffer(data[at : at + 8 * n], np.uint64)
    return first, second, _wide(np.frombuffer(data, np.uint8, width * n, at + 8 * n), n, width).astype(np.int64) + base if width else None


def _rows(buckets, kinds, data) -> pa.RecordBatch:
    return pa.RecordBatch.from_pydict({"bucket": pa.array(buckets, pa.int64()), "kind": pa.array(kinds, pa.int32()), "data": pa.array(data, pa.binary())})


def shard_of(docs: np.ndarray, shards: int) -> np.ndarray:
    return (common.mixed(docs.view(np.uint64)) % np.uint64(shards)).astype(np.int64)


def _stretches(keys: np.ndarray) -> list[tuple[int, int]]:
    """(from, to) of each stretch of equal keys."""
    cuts = np.flatnonzero(np.diff(keys, prepend=keys[0] - 1)) if len(keys) else np.empty(0, np.int64)
    return list(zip(cuts.tolist(), [*cuts[1:].tolist(), len(keys)]))


def _pairs_by_shard(docs: np.ndarray, values: np.ndarray, shards: int, kind: int) -> list[tuple[int, int, bytes]]:
    where = shard_of(docs, shards)
    order = np.argsort(where, kind="stable")
    return [(int(where[order[a]]), kind, pack_pairs(docs[order[a:b]], values[order[a:b]])) for a, b in _stretches(where[order])]


class Words:
    """The words of some texts in a row, with their windows: owner (text), anchor and digests of each."""

    def __init__(self, texts: list[bytes], width: int):
        self.width = width
        self.parts = [common.words(t) for t in texts]
        self.hashes = common.word_hashes([w for p in self.parts for w in p])
        owner = np.repeat(np.arange(len(self.parts), dtype=np.int32), [len(p) for p in self.parts])
        n = max(0, len(owner) - width + 1)
        self.inside = np.flatnonzero(owner[:n] == owner[width - 1 :]) if n else np.empty(0, np.int64)
        self.owner = owner[self.inside]

    def anchors(self) -> np.ndarray:
        """The least hash of a short window in each window."""
        short = (self.width + 1) // 2
        grams = common.window_hashes(self.hashes, short)
        n = len(self.hashes) - self.width + 1
        if n <= 0:
            return np.empty(0, np.uint64)
        least = grams[:n].copy()
        for k in range(1, self.width - short + 1):
            np.minimum(least, grams[k : k + n], out=least)
        return common.mixed(least[self.inside])  # least hashes lie low: mixed again, they spread over buckets

    def digests(self, some: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Two hashes of windows, of which the second knows words by other hashes."""
        first = common.window_hashes(self.hashes, self.width, 3)[self.inside]
        other = common.word_hashes([w for p in self.parts for w in p], seed=1_000_003)
        second = common.window_hashes(other, self.width, 4)[self.inside]
        return (first, second) if some is None else (first[some], second[some])


def flush(documents: DataFrame, buckets: int, width: int) -> DataFrame:
    """bucket, kind, data: each chunk's anchors as runs, and the (doc_id, anchor) pairs that several documents of it hold."""
    shift = np.uint64(64 - (buckets.bit_length() - 1))

    def runs(batches):
        for batch in batches:
            ids, texts = batch.column("doc_id").to_pylist(), common.texts_of(batch, "text")
            for some, parts in common.chunks_by_bytes(ids, texts, CHUNK_BYTES):
                words = Words(parts, width)
                hashes, docs = words.anchors(), np.array(some, np.int64)[words.owner]
                if not len(hashes):
                    continue
                fresh = np.concatenate(([True], (hashes[1:] != hashes[:-1]) | (docs[1:] != docs[:-1])))
                hashes, docs = hashes[fresh], docs[fresh]
                order = np.lexsort((docs, hashes))
                hashes, docs = hashes[order], docs[order]
                new = np.concatenate(([True], hashes[1:] != hashes[:-1]))
                again = np.concatenate(([False], docs[1:] == docs[:-1])) & ~new
                hashes, docs, new = hashes[~again], docs[~again], new[~again]
                group = np.cumsum(new) - 1
                several = np.bincount(group) > 1
                out_b, out_k, out_d = [], [], []
                if several.any():
                    told = several[group]
                    out_b.append(int(np.bitwise_xor.reduce(hashes[told]) >> shift))  # any bucket will do, but not one for all
                    out_k.append(LOCAL)
                    out_d.append(pack_pairs(docs[told], hashes[told]))
                hashes, docs = hashes[new], docs[new]
                for a, b in _stretches((hashes >> shift).astype(np.int64)):
                    out_b.append(int(hashes[a] >> shift))
                    out_k.append(RUN)
                    out_d.append(pack_run(hashes[a:b], 1 + several[a:b], docs[a:b]))
                yield _rows(out_b, out_k, out_d)

    return documents.where("doc_id is not null").mapInArrow(runs, "bucket long, kind int, data binary")


def merge_anchors(runs: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Every entry of the runs in order of hash: (hashes, counts, docs, whether several documents hold the hash)."""
    parts = [unpack_run(r) for r in runs]
    hashes, counts, docs = (np.concatenate([p[k] for p in parts]) for k in range(3))
    order = np.argsort(hashes, kind="stable")
    hashes, counts, docs = hashes[order], counts[order], docs[order]
    first = np.flatnonzero(np.concatenate(([True], hashes[1:] != hashes[:-1])))
    several = (np.maximum.reduceat(counts, first) > 1) | (np.maximum.reduceat(docs, first) != np.minimum.reduceat(docs, first))
    return hashes, counts, docs, np.repeat(several, np.diff(first, append=len(hashes)))


def judge_anchors(flushed: DataFrame, shards: int) -> DataFrame:
    """bucket, kind, data: the batch's own run (RUN), and (doc_id, anchor) pairs that several hold, by shard of doc_id: the batch's (LOCAL) and those of documents of HISTORY."""

    def judge(group: pa.Table) -> pa.Table:
        bucket = group.column("bucket")[0].as_py()
        of = {k: [d for x, d in zip(group.column("kind").to_pylist(), group.column("data").to_pylist()) if x == k] for k in (RUN, LOCAL, HISTORY)}
        out, told = [], [unpack_pairs(d) for d in of[LOCAL]]
        if of[RUN]:
            hashes, counts, docs, several = merge_anchors([*of[RUN], *of[HISTORY]])
            old = np.zeros(len(hashes), bool)
            if of[HISTORY]:
                past = [unpack_run(d) for d in of[HISTORY]]
                past_hashes, past_counts, past_docs = (np.concatenate([p[k] for p in past]) for k in range(3))
                order = np.argsort(past_hashes, kind="stable")
                past_hashes, past_counts, past_docs = past_hashes[order], past_counts[order], past_docs[order]
                first = np.flatnonzero(np.concatenate(([True], past_hashes[1:] != past_hashes[:-1])))
                known_several = np.maximum.reduceat(past_counts, first) > 1
                own = np.sort(np.concatenate([unpack_run(d)[0] for d in of[RUN]]))
                past_hashes, past_docs = past_hashes[first], past_docs[first]
                met = own[np.minimum(np.searchsorted(own, past_hashes), len(own) - 1)] == past_hashes
                new = met & ~known_several  # held by one earlier document alone until now
                if new.any():
                    out += _pairs_by_shard(past_docs[new], past_hashes[new], shards, HISTORY)
                seen = past_hashes[met]
                at = np.minimum(np.searchsorted(seen, hashes), max(0, len(seen) - 1))
                old = (seen[at] == hashes) if len(seen) else old
                known = past_hashes[met & known_several]
                at = np.minimum(np.searchsorted(known, hashes), max(0, len(known) - 1))
                skip = (known[at] == hashes) if len(known) else np.zeros(len(hashes), bool)
            else:
                skip = old
            several = several | old
            mine = [unpack_run(d) for d in of[RUN]]
            own_hashes, own_counts, own_docs = (np.concatenate([p[k] for p in mine]) for k in range(3))
            order = np.argsort(own_hashes, kind="stable")
            own_hashes, own_counts, own_docs = own_hashes[order], own_counts[order], own_docs[order]
            at = np.searchsorted(hashes, own_hashes)
            single = (own_counts == 1) & several[at]  # pairs of larger counts were told where they were found
            told.append((own_docs[single], own_hashes[single]))
            first = np.concatenate(([True], own_hashes[1:] != own_hashes[:-1])) & ~skip[at]
            if first.any():
                out.append((bucket, RUN, pack_run(own_hashes[first], 1 + several[at][first], own_docs[first])))
        docs, hashes = np.concatenate([t[0] for t in told] or [np.empty(0, np.int64)]), np.concatenate([t[1] for t in told] or [np.empty(0, np.uint64)])
        out += _pairs_by_shard(docs, hashes, shards, LOCAL)
        return pa.table({"bucket": pa.array([x[0] for x in out], pa.int64()), "kind": pa.array([x[1] for x in out], pa.int32()), "data": pa.array([x[2] for x in out], pa.binary())})

    return flushed.groupBy("bucket").applyInArrow(judge, "bucket long, kind int, data binary")


def by_shard(repeats: DataFrame) -> DataFrame:
    """bucket (now a shard), data: all pairs of the shard's documents in one row, so each document is named once."""

    def unite(group: pa.Table) -> pa.Table:
        pairs = [unpack_pairs(d) for d in group.column("data").to_pylist()]
        docs, hashes = (np.concatenate([p[k] for p in pairs]) for k in range(2))
        return pa.table({"bucket": group.column("bucket")[:1], "data": pa.array([pack_pairs(docs, hashes)], pa.binary())})

    return repeats.select("bucket", "data").groupBy("bucket").applyInArrow(unite, "bucket long, data binary")


def _ids(batches):
    for batch in batches:
        for data in batch.column("data").to_pylist():
            yield pa.RecordBatch.from_pydict({"gone_id": pa.array(np.unique(unpack_pairs(data)[0]))})


def _gone(table: pa.Table) -> dict[int, np.ndarray]:
    """The values of each document of a shard."""
    pairs = [unpack_pairs(d) for d in table.column("data").to_pylist()]
    if not pairs:
        return {}
    docs, hashes = (np.concatenate([p[k] for p in pairs]) for k in range(2))
    order = np.argsort(docs, kind="stable")
    docs, hashes = docs[order], hashes[order]
    return {int(docs[a]): hashes[a:b] for a, b in _stretches(docs)}


def _sharded(text: DataFrame, shards: int):
    """text (doc_id, text) by shard of doc_id; a null doc_id goes with -1, which touches nothing."""

    def shard(batches):
        for batch in batches:
            docs = batch.column("doc_id").fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(shard_of(docs, shards)), batch.column("doc_id"), batch.column("text")], names=["shard", "doc_id", "text"])

    return text.mapInArrow(shard, "shard long, doc_id long, text string").groupBy("shard")


def _touched(text: DataFrame, pairs: DataFrame) -> tuple[DataFrame, DataFrame, bool]:
    """(the ids that pairs name, the rows of text with them, whether the ids were few enough to be broadcast)."""
    ids = common.cut(pairs.mapInArrow(_ids, "gone_id long").distinct())
    few = ids.count() <= common.BROADCAST_ROWS
    return ids, text.join(F.broadcast(ids) if few else ids, F.col("doc_id") == F.col("gone_id"), "left_semi"), few


def verify_windows(text: DataFrame, pairs: DataFrame, buckets: int, shards: int, width: int, past: bool) -> DataFrame:
    """bucket, kind, data: digests (with doc_id, or HISTORY's without) of the windows under these (doc_id, anchor) pairs, and a chunk's own repeats (LOCAL)."""
    shift = np.uint64(64 - (buckets.bit_length() - 1))
    schema = "bucket long, kind int, data binary"

    def windows(left: pa.Table, right: pa.Table) -> pa.Table:
        wanted, out = _gone(right), []
        rows = [(d, t) for d, t in zip(left.column("doc_id").to_pylist(), left.column("text").to_pylist()) if d in wanted]
        ids, texts = [d for d, _ in rows], [t.encode() for _, t in rows]
        for some, parts in common.chunks_by_bytes(ids, texts, CHUNK_BYTES):
            words = Words(parts, width)
            anchors, keep = words.anchors(), np.zeros(len(words.owner), bool)
            for a, b in _stretches(words.owner):
                keep[a:b] = np.isin(anchors[a:b], wanted[some[words.owner[a]]])
            first, second = words.digests(np.flatnonzero(keep))
            docs = np.array(some, np.int64)[words.owner[keep]]
            if not len(first):
                continue
            order = np.lexsort((docs, second, first))
            first, second, docs = first[order], second[order], docs[order]
            new = np.concatenate(([True], (first[1:] != first[:-1]) | (second[1:] != second[:-1])))
            if not past:
                later = docs > docs[np.maximum.accumulate(np.where(new, np.arange(len(docs)), 0))]
                if later.any():
                    out.append((int(np.bitwise_xor.reduce(first[later]) >> shift), LOCAL, pack_pairs(docs[later], first[later])))
            first, second, docs = first[new], second[new], docs[new]
            for a, b in _stretches((first >> shift).astype(np.int64)):
                out.append((int(first[a] >> shift), HISTORY if past else RUN, pack_digests(first[a:b], second[a:b], None if past else docs[a:b])))
        return pa.table({"bucket": pa.array([x[0] for x in out], pa.int64()), "kind": pa.array([x[1] for x in out], pa.int32()), "data": pa.array([x[2] for x in out], pa.binary())})

    return _sharded(text, shards).cogroup(pairs.select(F.col("bucket").alias("shard"), "data").groupBy("shard")).applyInArrow(windows, schema)


def judge_windows(digests: DataFrame, shards: int) -> DataFrame:
    """bucket, kind, data: the repeats (doc_id, digest) by shard of doc_id (LOCAL), and the digests that history did not have (RUN; kind HISTORY entries marked old are known)."""

    def judge(group: pa.Table) -> pa.Table:
        bucket = group.column("bucket")[0].as_py()
        kinds, data = group.column("kind").to_pylist(), group.column("data").to_pylist()
        told, parts = [unpack_pairs(d) for k, d in zip(kinds, data) if k == LOCAL], []
        for k, d in zip(kinds, data):
            if k != LOCAL:
                first, second, docs = unpack_digests(d)
                # 0: in the index, 1: of an earlier document just verified, 2: of the batch
                rank = 2 if k == RUN else 1 if k == HISTORY else 0
                parts.append((first, second, docs if docs is not None else np.zeros(len(first), np.int64), np.full(len(first), rank, np.int8)))
        out = []
        if parts:
            first, second, docs, rank = (np.concatenate([p[k] for p in parts]) for k in range(4))
            order = np.lexsort((docs, rank, second, first))
            first, second, docs, rank = first[order], second[order], docs[order], rank[order]
            new = np.concatenate(([True], (first[1:] != first[:-1]) | (second[1:] != second[:-1])))
            lead = np.maximum.accumulate(np.where(new, np.arange(len(first)), 0))
            gone = (rank == 2) & ((rank[lead] < 2) | (docs > docs[lead]))
            told.append((docs[gone], first[gone]))
            own = new & (rank > 0)
            if own.any():
                out.append((bucket, RUN, pack_digests(first[own], second[own], None)))
        if told:
            out += _pairs_by_shard(np.concatenate([t[0] for t in told]), np.concatenate([t[1] for t in told]), shards, LOCAL)
        return pa.table({"bucket": pa.array([x[0] for x in out], pa.int64()), "kind": pa.array([x[1] for x in out], pa.int32()), "data": pa.array([x[2] for x in out], pa.binary())})

    return digests.groupBy("bucket").applyInArrow(judge, "bucket long, kind int, data binary")


def removal(words: Words, gone: np.ndarray) -> np.ndarray:
    """Which words of a single text go: those under a window whose digest is in `gone`."""
    n, width = len(words.parts[0]), words.width
    covered = np.zeros(n + 1, np.int64)
    starts = np.flatnonzero(np.isin(common.window_hashes(words.hashes, width, 3), gone))
    np.add.at(covered, starts, 1)
    np.add.at(covered, np.minimum(starts + width, n), -1)
    return np.cumsum(covered[:-1]) > 0


def _text(documents: DataFrame) -> DataFrame:
    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def bucket_count(text: DataFrame) -> int:
    size = text.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return min(MAX_BUCKETS, max(MIN_BUCKETS, 1 << max(0, (size // BUCKET_BYTES)).bit_length()))


SCHEMA = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string"


def _result(ids, texts: list[bytes], gone: dict, width: int, with_text: bool) -> pa.Table:
    out = ([], [], [], [], [])
    for doc, text in zip(ids, texts):
        if doc in gone:
            words = Words([text], width)
            parts = words.parts[0]
            drop = removal(words, gone[doc])
            kept, n, removed = [w for w, x in zip(parts, drop) if not x], len(parts), int(drop.sum())
        else:
            kept = common.words(text)
            n, removed = len(kept), 0
        joined = b" ".join(kept)
        for column, x in zip(out, (doc, n, removed, hashlib.sha256(joined).hexdigest(), joined.decode() if with_text and removed else None)):
            column.append(x)
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string())
    return pa.table([pa.array(c, k) for c, k in zip(out, kinds)], names=[x.split()[0] for x in SCHEMA.split(", ")])


def apply(text: DataFrame, repeats: DataFrame, shards: int, width: int, with_text: bool = False) -> DataFrame:
    """The result of every row of text (doc_id, text), from materialised repeats (bucket, data)."""
    touched, hit, few = _touched(text, repeats)

    def plain(batches):
        for batch in batches:
            yield from _result(batch.column("doc_id").to_pylist(), common.texts_of(batch, "text"), {}, width, with_text).to_batches()

    def reduce(left: pa.Table, right: pa.Table) -> pa.Table:
        gone = _gone(right)
        if not left.num_rows:
            return _result([], [], {}, width, with_text)
        return _result(left.column("doc_id").to_pylist(), [x.encode() for x in left.column("text").to_pylist()], gone, width, with_text)

    def cogrouped(rows: DataFrame) -> DataFrame:
        return _sharded(rows, shards).cogroup(repeats.select(F.col("bucket").alias("shard"), "data").groupBy("shard")).applyInArrow(reduce, SCHEMA)

    if not few:
        return cogrouped(text)
    # only documents that lose words travel
    return text.join(F.broadcast(touched), F.col("doc_id") == F.col("gone_id"), "left_anti").mapInArrow(plain, SCHEMA).unionByName(cogrouped(hit))


class FingerprintIndex:
    """Runs in a folder of the shared store, named by the batches they cover.

    ingest() judges a batch and adds its run; later batches never change what an earlier one was told.  The texts of earlier
    documents are read again when an anchor of theirs turns up a second time: from `store`, a table of (doc_id, text) that
    holds them, or from the index's own copy.
    """

    KINDS = ("anchors", "windows")

    def __init__(self, spark: SparkSession, path: str, buckets: int = 256, width: int = WIDTH, store: DataFrame | None = None):
        if buckets & (buckets - 1):
            raise ValueError("buckets must be a power of two")
        self.spark, self.path, self.buckets, self.width, self.store = spark, path, buckets, width, store

    def runs(self) -> list[tuple[int, int]]:
        """(first batch, last batch) of the runs that count: finished ones that no wider run covers."""
        found = [tuple(map(int, m.groups())) for m in (re.fullmatch(r"run-(\d+)-(\d+)", n) for n in common.names(self.spark, self.path)) if m]
        found = [r for r in found if common.exists(self.spark, f"{self._folder(*r)}/done")]
        return sorted(r for r in found if not any(o != r and o[0] <= r[0] and r[1] <= o[1] for o in found))

    def _folder(self, first: int, last: int) -> str:
        return f"{self.path}/run-{first:06d}-{last:06d}"

    def _history(self, kind: str) -> DataFrame | None:
        paths = [f"{self._folder(*r)}/{kind}" for r in self.runs()]
        return self.spark.read.schema("bucket long, data binary").parquet(*paths) if paths else None

    def _put(self, first: int, last: int, parts: dict[str, DataFrame]) -> None:
        """Write a run; it counts once it is marked done."""
        for kind, rows in parts.items():
            rows.select("bucket", "data").write.mode("overwrite").parquet(f"{self._folder(first, last)}/{kind}")
        common.mark(self.spark, f"{self._folder(first, last)}/done")

    def find(self, documents: DataFrame) -> DataFrame:
        """Ingest a batch; bucket, data: its repeated windows by shard of doc_id, materialised."""
        text, b, w = _text(documents), self.buckets, self.width
        batch = max((r[1] for r in self.runs()), default=-1) + 1
        anchors, windows = self._history("anchors"), self._history("windows")
        flushed = flush(text, b, w)
        if anchors is not None:
            flushed = flushed.unionByName(anchors.select("bucket", F.lit(HISTORY).alias("kind"), "data"))
        judged = self._scratch("anchors", judge_anchors(flushed, b))
        pairs = common.cut(by_shard(judged.where(F.col("kind") == LOCAL)))
        digests = verify_windows(_touched(text, pairs)[1], pairs, b, b, w, False)
        if anchors is not None:
            earlier = common.cut(by_shard(judged.where(F.col("kind") == HISTORY)))
            store = _text(self.store if self.store is not None else self.spark.read.parquet(f"{self.path}/texts"))
            digests = digests.unionByName(verify_windows(_touched(store, earlier)[1], earlier, b, b, w, True))
            digests = digests.unionByName(windows.select("bucket", F.lit(HISTORY + 1).alias("kind"), "data"))
        seen = self._scratch("windows", judge_windows(digests, b))
        self._put(batch, batch, {"anchors": judged.where(F.col("kind") == RUN), "windows": seen.where(F.col("kind") == RUN)})
        if self.store is None:
            text.where("doc_id is not null").write.mode("append").parquet(f"{self.path}/texts")
        repeats = common.cut(by_shard(seen.where(F.col("kind") == LOCAL)))
        for name in ("anchors", "windows"):
            common.delete(self.spark, f"{self.path}/judged-{name}")
        self._level()
        return repeats

    def _scratch(self, name: str, rows: DataFrame) -> DataFrame:
        rows.write.mode("overwrite").parquet(f"{self.path}/judged-{name}")
        return self.spark.read.schema(rows.schema).parquet(f"{self.path}/judged-{name}")

    def ingest(self, documents: DataFrame, with_text: bool = False) -> DataFrame:
        """Ingest a batch; its rows' results."""
        return apply(_text(documents), self.find(documents), self.buckets, self.width, with_text)

    def _level(self) -> None:
        """While the last FAN runs cover equally many batches, make one run of them."""
        while len(runs := self.runs()) >= FAN and len({b - a for a, b in runs[-FAN:]}) == 1:
            self._merge(runs[-FAN:])

    def compact(self) -> None:
        """Merge all runs into one."""
        if len(runs := self.runs()) > 1:
            self._merge(runs)

    def _merge(self, runs: list[tuple[int, int]]) -> None:
        def anchors(group: pa.Table) -> pa.Table:
            hashes, _, docs, several = merge_anchors(group.column("data").to_pylist())
            first = np.concatenate(([True], hashes[1:] != hashes[:-1]))
            return pa.table({"bucket": group.column("bucket")[:1], "data": pa.array([pack_run(hashes[first], 1 + several[first], docs[first])], pa.binary())})

        def windows(group: pa.Table) -> pa.Table:
            parts = [unpack_digests(d) for d in group.column("data").to_pylist()]
            first, second = (np.concatenate([p[k] for p in parts]) for k in range(2))
            order = np.lexsort((second, first))
            first, second = first[order], second[order]
            new = np.concatenate(([True], (first[1:] != first[:-1]) | (second[1:] != second[:-1])))
            return pa.table({"bucket": group.column("bucket")[:1], "data": pa.array([pack_digests(first[new], second[new], None)], pa.binary())})

        read = lambda kind: self.spark.read.schema("bucket long, data binary").parquet(*[f"{self._folder(*r)}/{kind}" for r in runs]).groupBy("bucket")
        self._put(runs[0][0], runs[-1][1], {"anchors": read("anchors").applyInArrow(anchors, "bucket long, data binary"), "windows": read("windows").applyInArrow(windows, "bucket long, data binary")})
        for r in runs:
            common.delete(self.spark, self._folder(*r))


def batches_of(text: DataFrame, n: int = BATCHES) -> list[DataFrame]:
    """The documents in n batches of rising doc_ids, about equally many each; rows of one doc_id stay together."""
    at = text.where("doc_id is not null").agg(F.percentile_approx("doc_id", [k / n for k in range(1, n)], 10_000)).first()[0] or []
    cuts = sorted(set(at))
    bounds = list(zip([None, *cuts], [*cuts, None]))
    test = lambda a, b: (F.lit(True) if a is None else F.col("doc_id") > a) & (F.lit(True) if b is None else F.col("doc_id") <= b)
    return [text.where(F.col("doc_id").isNotNull() & test(a, b)) for a, b in bounds]


def find_repeats(text: DataFrame) -> tuple[DataFrame, int]:
    """(bucket, data of the repeated windows of every document, number of shards): all batches through one index, which goes afterwards."""
    spark, buckets = text.sparkSession, bucket_count(text)
    index = FingerprintIndex(spark, common.scratch(spark, "index"), buckets, WIDTH, store=text)
    found = None
    for batch in batches_of(text):
        repeats = index.find(batch)
        found = repeats if found is None else found.unionByName(repeats)
    common.delete(spark, index.path)
    return found, buckets


def remove_repeats(documents: DataFrame, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 (and kept_text where words went) of every row: the documents in batches of rising doc_ids."""
    text = _text(documents)
    repeats, shards = find_repeats(text)
    return apply(text, repeats, shards, WIDTH, with_text)


def rewrite(documents: DataFrame) -> DataFrame:
    """The documents, all columns, with repeated words taken out of text (kept words joined by one blank; n_chars follows).

    Texts that lose nothing stay as they are, white space included; rows stay even if no word is left.
    """
    names = {c.lower(): c for c in reversed(documents.columns)}
    doc, text_name, chars = names["doc_id"], names["text"], names.get("n_chars")
    extra, gone_id = common.unused(documents, "shard"), common.unused(documents, "gone_id")
    text = _text(documents.select(F.col(doc).alias("doc_id"), F.col(text_name).alias("text")))
    repeats, buckets = find_repeats(text)
    touched = common.cut(repeats.mapInArrow(_ids, "gone_id long").distinct()).withColumnRenamed("gone_id", gone_id)
    match = F.col(doc) == F.col(gone_id)
    few = touched.count() <= common.BROADCAST_ROWS
    rows = documents.join(F.broadcast(touched), match, "left_semi") if few else documents
    schema = T.StructType([*documents.schema.fields, T.StructField(extra, T.LongType())])

    def shard(batches):
        for batch in batches:
            ids = batch.column(batch.schema.get_field_index(doc)).cast(pa.int64()).fill_null(-1).to_numpy(zero_copy_only=False)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(shard_of(ids, buckets))], names=[*batch.schema.names, extra])

    def reduce(left: pa.Table, right: pa.Table) -> pa.Table:
        left = left.drop_columns([extra])
        gone = _gone(right)
        ids, texts = left.column(doc).to_pylist(), left.column(text_name).to_pylist()
        lengths = left.column(chars).to_pylist() if chars else []
        for k, (d, t) in enumerate(zip(ids, texts)):
            if d in gone and t is not None:
                words = Words([t.encode()], WIDTH)
                drop = removal(words, gone[d])
                if drop.any():
                    texts[k] = b" ".join(w for w, x in zip(words.parts[0], drop) if not x).decode()
                    if chars:
                        lengths[k] = len(texts[k])
        for name, values in ((text_name, texts), *([(chars, lengths)] if chars else [])):
            at = left.schema.get_field_index(name)
            left = left.set_column(at, left.schema.field(at), pa.array(values, left.schema.field(at).type))
        return left

    sharded = rows.mapInArrow(shard, schema).groupBy(extra)
    changed = sharded.cogroup(repeats.select(F.col("bucket").alias(extra), "data").groupBy(extra)).applyInArrow(reduce, documents.schema)
    return documents.join(F.broadcast(touched), match, "left_anti").unionByName(changed) if few else changed


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline: repeated words go, documents stay."""
    return rewrite(docs)


def op4_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without the words under windows that a smaller doc_id has."""
    return remove_repeats(common.table(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", "kept_sha256")
