"""Removal of byte strings that occur twice, from suffix arrays of shards built by external induced sorting.

A string of WIDTH bytes has one anchor: the leftmost least hash among its 100 substrings of 101 bytes.  Equal strings
have equal anchors at the same place in them, so
  1. anchors are counted over the corpus (sorted runs by bucket of the hash, as few bytes as they need); strings whose
     anchor occurs once occur once, and texts without a repeated anchor are done;
  2. of the others, each anchor's stretch of consecutive windows becomes a piece (the windows' bytes), sent to the shard
     of its anchor; equal pieces of one task travel as one, and count for what they are.  An anchor that very many chunks
     hold (HOT_CHUNKS) is split: its windows go by tens of their places round the anchor, each ten to a shard of its
     own by the bytes that all windows of the ten share, so windows that are equal still meet, and a passage among ever other neighbours
     is spread by those;
  3. a shard sorts the suffixes of its distinct pieces by induced sorting with common prefixes carried along
     (`inducedsort`); an interval of common prefixes of at least WIDTH whose pieces occur twice or more is a repeat;
  4. repeats come back by document, and every byte under one goes.
The anchor only decides where strings meet and what can't repeat; equality is decided on bytes in the suffix order.

Nulls: a null text is empty.  doc_id plays no part but to be returned, so null and equal doc_ids are like any other;
rows with equal doc_id and text are still two rows, each repeating the other.  Bytes kept may not be UTF-8.
"""

from __future__ import annotations

import hashlib
import struct
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .inducedsort import CAP, sort_pieces
from .substring import LOCAL, RUN, _ids, by_shard, pack_pairs, pack_run, shard_of, unpack_pairs, unpack_run

WIDTH = CAP
HOT = 2
SPAN = WIDTH // 2  # substrings to a window
GRAM = WIDTH - SPAN + 1
CHUNK_BYTES = 2 << 20
BUCKET_BYTES, PIECE_BYTES = 4 << 20, 1 << 20
MIN_BUCKETS, MAX_BUCKETS = 16, 1 << 20
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_BACK = np.uint64(pow(0x9E3779B97F4A7C15 | 1, -1, 1 << 64))
_PLACE = 26  # bits for the place in a chunk


def _grams(data: np.ndarray) -> np.ndarray:
    """A 64-bit value of every substring of GRAM bytes."""
    n = len(data)
    sums = np.empty(n + 1, np.uint64)
    sums[0] = 0
    up = np.cumprod(np.full(n, _BASE, np.uint64))
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up, out=sums[1:])
    found = sums[GRAM:] - sums[:-GRAM]
    return common.mixed(found * np.cumprod(np.full(len(found), _BACK, np.uint64)))


def anchors(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash of the anchor, first window, last window, place of the anchor) of each stretch of windows with one anchor, in order; data below 64 MB a call."""
    if len(data) < WIDTH:
        return np.empty(0, np.uint64), np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0, np.int64)
    hashes = _grams(np.frombuffer(data, np.uint8))
    n = len(hashes)
    low = np.uint64((1 << _PLACE) - 1)
    value = (hashes & ~low) | np.arange(n, dtype=np.uint64)
    blocks = -(-n // SPAN)
    padded = np.full(blocks * SPAN, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = value
    grid = padded.reshape(blocks, SPAN)
    ahead = np.minimum.accumulate(grid, axis=1).ravel()
    behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    windows = n - SPAN + 1
    place = (np.minimum(behind[:windows], ahead[SPAN - 1 : SPAN - 1 + windows]) & low).astype(np.int64)
    first = np.flatnonzero(np.diff(place, prepend=-1))
    last = np.append(first[1:], windows) - 1
    return common.mixed(hashes[place[first]]), first, last, place[first]  # least hashes lie low: mixed again, they spread over shards


def stretches(data: bytes, size: int = 1 << (_PLACE - 2)) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """anchors() of a text of any length: parts overlap by WIDTH - 1 bytes, and a stretch cut by a part's end is two."""
    if len(data) <= size:
        return anchors(data)
    out = []
    for at in range(0, len(data) - WIDTH + 1, size - WIDTH + 1):
        h, a, b, p = anchors(data[at : at + size])
        out.append((h, a + at, b + at, p + at))
    return tuple(np.concatenate(x) for x in zip(*out))


def _keyed(documents: DataFrame) -> DataFrame:
    """doc_id, text and row, a 64-bit name that only rows of equal doc_id and text share: rows whose first hashes collide take a second one."""
    rows = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    rows = rows.withColumn("row", _first_name())
    second = F.xxhash64(F.lit("again"), "text", "doc_id")
    odd = common.cut(rows.select("row", second.alias("second")).groupBy("row").agg(F.min("second").alias("low"), F.max("second").alias("high")).where("low <> high").select(F.col("row").alias("odd")))
    if odd.isEmpty():
        return rows
    return rows.join(common.keyed(odd), F.col("row") == F.col("odd"), "left").select("doc_id", "text", F.when(F.col("odd").isNotNull(), second).otherwise(F.col("row")).alias("row"))


def _first_name():
    return F.xxhash64("doc_id", "text")


def flush(rows: DataFrame, buckets: int) -> DataFrame:
    """bucket, kind, data: anchors as runs (hash, count cut at 2, row), and (row, anchor) pairs already known to repeat."""
    shift = np.uint64(64 - (buckets.bit_length() - 1))

    def runs(batches):
        for batch in batches:
            keys, texts = batch.column("row").to_pylist(), common.texts_of(batch, "text")
            for some, parts in common.chunks_by_bytes(keys, texts, CHUNK_BYTES):
                found = [stretches(t)[0] for t in parts]
                hashes = np.concatenate(found)
                if not len(hashes):
                    continue
                owners = np.repeat(np.array(some, np.int64), [len(f) for f in found])
                order = np.argsort(hashes, kind="stable")
                hashes, owners = hashes[order], owners[order]
                fresh = np.concatenate(([True], hashes[1:] != hashes[:-1]))
                group = np.cumsum(fresh) - 1
                counts = np.bincount(group)
                again = counts[group] > 1
                buckets_, kinds, data = [], [], []
                if again.any():
                    buckets_.append(int(np.bitwise_xor.reduce(hashes[again]) >> shift))
                    kinds.append(LOCAL)
                    data.append(pack_pairs(owners[again], hashes[again]))
                hashes, owners = hashes[fresh], owners[fresh]
                where = (hashes >> shift).astype(np.int64)
                cuts = np.flatnonzero(np.diff(where, prepend=-1))
                for a, b in zip(cuts, np.append(cuts[1:], len(hashes))):
                    buckets_.append(int(where[a]))
                    kinds.append(RUN)
                    data.append(pack_run(hashes[a:b], np.minimum(counts[a:b], 2), owners[a:b]))
                yield pa.RecordBatch.from_pydict({"bucket": pa.array(buckets_, pa.int64()), "kind": pa.array(kinds, pa.int32()), "data": pa.array(data, pa.binary())})

    return rows.select("row", "text").mapInArrow(runs, "bucket long, kind int, data binary")


HOT_CHUNKS, HOT_BITS, STEP = 1000, 20, 10


def hot_place(hashes: np.ndarray) -> np.ndarray:
    """Where an anchor's mark lies in the table of hot ones; another anchor with the same place is split too, which does no harm."""
    return (hashes >> np.uint64(8)) & np.uint64((1 << HOT_BITS) - 1)


def sub_pieces(data: bytes, anchor: int, first: int, last: int, place: int):
    """(key, first window, bytes) for each STEP places of the anchor in the windows of a stretch.

    In a window the anchor has `left` bytes before it and SPAN - 1 - left after.  Of windows whose left lies in one step, the
    bytes that all of them have before and after the anchor are the key.
    """
    low, high = place - last, place - first
    for step in range(low // STEP, high // STEP + 1):
        before, after = step * STEP, SPAN - 1 - min(SPAN - 1, step * STEP + STEP - 1)
        a, b = place - min(high, step * STEP + STEP - 1), place - max(low, before)
        shared = data[place - before : place + GRAM + after]
        yield xxhash.xxh3_64_intdigest(struct.pack("<Qi", anchor, step) + shared), a, data[a : b + WIDTH]


def _to_shards(rows: np.ndarray, values: np.ndarray, shards: int) -> tuple[list[int], list[bytes]]:
    where = shard_of(rows, shards)
    order = np.argsort(where, kind="stable")
    cuts = np.flatnonzero(np.diff(where[order], prepend=-1))
    spans = [order[a:b] for a, b in zip(cuts, np.append(cuts[1:], len(order)))]
    return [int(where[x[0]]) for x in spans], [pack_pairs(rows[x], values[x]) for x in spans]


def repeated_anchors(flushed: DataFrame, shards: int) -> DataFrame:
    """bucket, kind, data: pairs (row, anchor) of anchors that occur twice or more, by shard of row (LOCAL), and the hot ones' places in their table (HOT)."""

    def judge(group: pa.Table) -> pa.Table:
        pairs, runs = [], []
        for kind, data in zip(group.column("kind").to_pylist(), group.column("data").to_pylist()):
            (runs if kind == RUN else pairs).append(data)
        known = [unpack_pairs(d) for d in pairs]
        if runs:
            parts = [unpack_run(d) for d in runs]
            hashes, counts, owners = (np.concatenate([p[k] for p in parts]) for k in range(3))
            order = np.argsort(hashes, kind="stable")
            hashes, counts, owners = hashes[order], counts[order], owners[order]
            fresh = np.concatenate(([True], hashes[1:] != hashes[:-1]))
            group_ = np.cumsum(fresh) - 1
            total = np.bincount(group_, weights=counts)
            told = (counts == 1) & (total[group_] > 1)
            known.append((owners[told], hashes[told]))
            hot = np.unique(hot_place(hashes[fresh][np.bincount(group_) >= HOT_CHUNKS]))
        else:
            hot = np.empty(0, np.uint64)
        where, data = _to_shards(np.concatenate([k[0] for k in known]), np.concatenate([k[1] for k in known]), shards)
        kinds = [LOCAL] * len(where)
        if len(hot):
            where, kinds, data = [*where, 0], [*kinds, HOT], [*data, hot.astype("<i4").tobytes()]
        return pa.table({"bucket": pa.array(where, pa.int64()), "kind": pa.array(kinds, pa.int32()), "data": pa.array(data, pa.binary())})

    return flushed.groupBy("bucket").applyInArrow(judge, "bucket long, kind int, data binary")


def hot_table(judged: DataFrame) -> np.ndarray:
    """Which places hold a hot anchor: a table of fixed size, whatever the corpus."""

    def places(batches):
        for batch in batches:
            for data in batch.column("data").to_pylist():
                yield pa.RecordBatch.from_pydict({"place": pa.array(np.frombuffer(data, "<i4"))})

    found = judged.where(F.col("kind") == HOT).mapInArrow(places, "place int").distinct().toArrow()  # at most 2 ** HOT_BITS rows
    table = np.zeros(1 << HOT_BITS, bool)
    table[found.column("place").to_numpy()] = True
    return table


def _by_row(table: pa.Table) -> dict[int, np.ndarray]:
    pairs = [unpack_pairs(d) for d in table.column("data").to_pylist()]
    if not pairs:
        return {}
    rows, values = (np.concatenate([p[k] for p in pairs]) for k in range(2))
    order = np.argsort(rows, kind="stable")
    rows, values = rows[order], values[order]
    cuts = np.flatnonzero(np.concatenate(([True], rows[1:] != rows[:-1]))) if len(rows) else []
    return {int(rows[a]): values[a:b] for a, b in zip(cuts, np.append(cuts[1:], len(rows)))}


_PIECE = struct.Struct("<iQBqq")  # bytes, anchor, count cut at 2, row, first window


def pack_pieces(pieces: list[tuple[bytes, int, int, int, int]]) -> bytes:
    heads = b"".join(_PIECE.pack(len(p), h, c, r, a) for p, h, c, r, a in pieces)
    return struct.pack("<i", len(pieces)) + heads + b"".join(p for p, *_ in pieces)


def unpack_pieces(data: bytes):
    (n,) = struct.unpack_from("<i", data)
    at = 4 + n * _PIECE.size
    for size, anchor, count, row, first in _PIECE.iter_unpack(data[4:at]):
        yield data[at : at + size], anchor, count, row, first
        at += size


def _spans(first: int, last: int) -> int:
    """A stretch of windows in one number: 40 bits for its start, 24 for its length."""
    return (first << 24) | (last - first)


def pieces(rows: DataFrame, pairs: DataFrame, buckets: int, shards: int, hot: np.ndarray) -> DataFrame:
    """bucket, kind, data: distinct pieces for the shards of anchors (RUN), and (row, stretch) pairs that repeat for certain (LOCAL)."""
    shift = np.uint64(64 - (buckets.bit_length() - 1))
    packed = np.packbits(hot).tobytes() if hot.any() else None

    def cut(left: pa.Table, right: pa.Table) -> pa.Table:
        marks = np.unpackbits(np.frombuffer(packed, np.uint8)).astype(bool) if packed else None
        wanted = _by_row(right)
        seen: dict[tuple[int, bytes], list] = {}
        known: list[tuple[int, int]] = []
        for row, text in zip(left.column("row").to_pylist(), left.column("text").to_pylist()):
            if row not in wanted:
                continue
            data = text.encode()
            hashes, first, last, place = stretches(data)
            split = marks[hot_place(hashes).astype(np.int64)] if marks is not None else np.zeros(len(hashes), bool)
            for k in np.flatnonzero(np.isin(hashes, wanted[row])).tolist():
                a, b = int(first[k]), int(last[k])
                parts = sub_pieces(data, int(hashes[k]), a, b, int(place[k])) if split[k] else ((int(hashes[k]), a, data[a : b + WIDTH]),)
                for key, a, piece in parts:
                    held = seen.get((key, piece))
                    if held is None:
                        seen[key, piece] = [row, a, 1]
                        continue
                    known.append((row, _spans(a, a + len(piece) - WIDTH)))
                    if held[2] == 1:
                        known.append((held[0], _spans(held[1], held[1] + len(piece) - WIDTH)))
                    held[2] = 2
        by_bucket = defaultdict(list)
        for (anchor, piece), (row, a, count) in seen.items():
            by_bucket[anchor >> int(shift)].append((piece, anchor, count, row, a))
        out_b, out_k, out_d = list(by_bucket), [RUN] * len(by_bucket), [pack_pieces(v) for v in by_bucket.values()]
        if known:
            told, spans = np.array([r for r, _ in known], np.int64), np.array([s for _, s in known], np.uint64)
            out_b.append(int(np.bitwise_xor.reduce(common.mixed(told.view(np.uint64))) >> shift))  # any bucket, but not one for all
            out_k.append(LOCAL)
            out_d.append(pack_pairs(told, spans))
        return pa.table({"bucket": pa.array(out_b, pa.int64()), "kind": pa.array(out_k, pa.int32()), "data": pa.array(out_d, pa.binary())})

    return _sharded(rows, shards).cogroup(pairs.select(F.col("bucket").alias("shard"), "data").groupBy("shard")).applyInArrow(cut, "bucket long, kind int, data binary")


def _sharded(rows: DataFrame, shards: int):
    def shard(batches):
        for batch in batches:
            keys = batch.column("row").to_numpy(zero_copy_only=False).astype(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(shard_of(keys, shards)), *batch.columns], names=["shard", *batch.schema.names])

    return rows.mapInArrow(shard, "shard long, doc_id long, text string, row long").groupBy("shard")


def repeats_of(found: list[bytes], counts: list[int]) -> list[np.ndarray]:
    """For each distinct piece which of its windows occur twice or more, by the suffix order of all pieces."""
    size, times = np.array([len(p) - WIDTH + 1 for p in found], np.int64), np.array(counts, np.int64)
    starts = np.concatenate(([0], np.cumsum(size)))
    flat = np.zeros(int(starts[-1]), bool)
    def judge(piece: np.ndarray, offset: np.ndarray, group: np.ndarray) -> None:
        """Mark the windows of whole intervals of the suffix array whose pieces occur twice or more."""
        inside = piece < len(found)
        inside[inside] = offset[inside] < size[piece[inside]]
        g, p, o = group[inside], piece[inside], offset[inside]
        if len(g):
            total = np.bincount(g, weights=times[p])
            flat[starts[p] + o] = total[g] > 1

    open_ = [np.empty(0, np.int64), np.empty(0, np.int64)]  # the interval that a block's end may have cut
    for piece, offset, lcp in sort_pieces(found):
        low = np.concatenate((np.full(len(open_[0]), WIDTH), lcp)) < WIDTH
        piece, offset = np.concatenate((open_[0], piece)), np.concatenate((open_[1], offset))
        group = np.cumsum(low)
        last = int(np.searchsorted(group, group[-1]))
        judge(piece[:last], offset[:last], group[:last])
        open_ = [piece[last:], offset[last:]]
    judge(*open_, np.zeros(len(open_[0]), np.int64))
    return [flat[a:b] for a, b in zip(starts[:-1], starts[1:])]


def judge_pieces(cut: DataFrame, shards: int) -> DataFrame:
    """bucket (a shard of rows), data: pairs (row, stretch of repeated windows)."""

    def judge(group: pa.Table) -> pa.Table:
        distinct: dict[tuple[int, bytes], list] = {}
        rows, spans = [np.empty(0, np.int64)], [np.empty(0, np.uint64)]
        for kind, data in zip(group.column("kind").to_pylist(), group.column("data").to_pylist()):
            if kind == LOCAL:
                told = unpack_pairs(data)
                rows.append(told[0])
                spans.append(told[1])
                continue
            for piece, anchor, count, row, first in unpack_pieces(data):
                held = distinct.setdefault((anchor, piece), [0, []])
                held[0] += count
                if count == 1:  # counts of 2 were told where they were found
                    held[1].append((row, first))
        variants = Counter(h for h, _ in distinct)
        names = [p for p in distinct if variants[p[0]] > 1]
        marks = repeats_of([p for _, p in names], [distinct[p][0] for p in names]) if names else []
        # the only piece of its anchor meets no other: it repeats as a whole or not at all
        alone = [p for p in distinct if variants[p[0]] == 1]
        more_rows, more_spans = [], []
        for p, mark in [*zip(names, marks), *((p, np.full(len(p[1]) - WIDTH + 1, distinct[p][0] > 1)) for p in alone)]:
            if distinct[p][1] and mark.any():
                edge = np.flatnonzero(np.diff(np.concatenate(([0], mark.view(np.int8), [0]))))
                for row, first in distinct[p][1]:
                    for a, b in zip(edge[::2].tolist(), edge[1::2].tolist()):
                        more_rows.append(row)
                        more_spans.append(_spans(first + a, first + b - 1))
        rows, spans = np.concatenate([*rows, np.array(more_rows, np.int64)]), np.concatenate([*spans, np.array(more_spans, np.uint64)])
        where, data = _to_shards(rows, spans, shards) if len(rows) else ([], [])
        return pa.table({"bucket": pa.array(where, pa.int64()), "data": pa.array(data, pa.binary())})

    return cut.groupBy("bucket").applyInArrow(judge, "bucket long, data binary")


SCHEMA = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary, spans array<struct<first:long,last:long>>"


def _result(ids, texts: list[bytes], spans: list[np.ndarray | None], full: bool) -> pa.Table:
    out = [[] for _ in range(7)]
    for doc, data, found in zip(ids, texts, spans):
        runs, kept = [], data
        if found is not None and len(found):
            cover = np.zeros(len(data) + 1, np.int64)
            first = (found >> np.uint64(24)).astype(np.int64)
            np.add.at(cover, first, 1)
            np.add.at(cover, first + (found & np.uint64((1 << 24) - 1)).astype(np.int64) + WIDTH, -1)
            gone = np.cumsum(cover[:-1]) > 0
            edge = np.flatnonzero(np.diff(np.concatenate(([0], gone.view(np.int8), [0]))))
            runs = list(zip(edge[::2].tolist(), (edge[1::2] - 1).tolist()))
            kept = np.frombuffer(data, np.uint8)[~gone].tobytes()
        for column, x in zip(out, (doc, len(data), len(data) - len(kept), len(runs), hashlib.sha256(kept).hexdigest(), kept if full else None, [{"first": a, "last": b} for a, b in runs] if full else None)):
            column.append(x)
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.list_(pa.struct([("first", pa.int64()), ("last", pa.int64())])))
    return pa.table([pa.array(c, k) for c, k in zip(out, kinds)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", "spans"])


def remove_repeats(documents: DataFrame, full: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row; with full also the kept bytes and removed spans."""
    rows = _keyed(documents)
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets, sorters = (min(MAX_BUCKETS, max(MIN_BUCKETS, 1 << (size // b).bit_length())) for b in (BUCKET_BYTES, PIECE_BYTES))
    judged = common.cut(repeated_anchors(flush(rows, buckets), buckets))
    hot, anchored = hot_table(judged), common.cut(by_shard(judged.where(F.col("kind") == LOCAL)))
    touched = common.cut(anchored.mapInArrow(_ids, "gone_id long").distinct())
    few = touched.count() <= common.BROADCAST_ROWS
    match = F.col("row") == F.col("gone_id")
    some = rows.join(F.broadcast(touched), match, "left_semi") if few else rows
    spans = common.cut(judge_pieces(pieces(some, anchored, sorters, buckets, hot), buckets))

    def plain(batches):
        for batch in batches:
            yield from _result(batch.column("doc_id").to_pylist(), common.texts_of(batch, "text"), [None] * batch.num_rows, full).to_batches()

    def reduce(left: pa.Table, right: pa.Table) -> pa.Table:
        found = _by_row(right)
        keys = left.column("row").to_pylist()
        return _result(left.column("doc_id").to_pylist(), [x.encode() for x in left.column("text").to_pylist()], [found.get(k) for k in keys], full)

    done = _sharded(some, buckets).cogroup(spans.select(F.col("bucket").alias("shard"), "data").groupBy("shard")).applyInArrow(reduce, SCHEMA)
    if few:
        done = rows.join(F.broadcast(touched), match, "left_anti").mapInArrow(plain, SCHEMA).unionByName(done)
    return done


def op8_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without the bytes under 200-byte strings that start elsewhere too."""
    return remove_repeats(common.table(spark, sf_dir, "documents")).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")

