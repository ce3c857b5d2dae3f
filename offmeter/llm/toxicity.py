"""Toxicity by nearest labelled examples: exact TF-IDF cosine over a block-max inverted index.

Terms are lower-case words (ASCII punctuation dropped) and their first four and six bytes; a term that a document
repeats twice or four times also counts as a term of its own.  The vocabulary is every term of every example: none is
chosen or dropped.  A term weighs (1 + ln count) x idf x |log odds|: idf from its document frequency over all documents,
the log odds from how often toxic and clean examples hold it, smoothed, so that words which tell the labels apart in
either direction lead and common ones hardly count.  Terms are 64-bit hashes.

Examples lie in blocks of BLOCK, kindred ones together.  The inverted index holds, for each term, its examples and its
largest weight in each block where it occurs.  A query adds up its terms' block maxima and opens every
block whose bound can reach the K-th best of what is known exactly: the K nearest are exact.  Votes weigh neighbours
by cosine; a logistic fit on leave-one-out votes makes them probabilities; the neighbours are the evidence.  A document
that shares no term with any example has no neighbour and scores the smoothed rate of toxic examples.

SAMPLE bounds the labelled rows used (the smallest hashes of doc_id); of those with the same plain words in the same
order and the same label one counts, so copies with differing labels both stay.  Labels are taken only from rows that
`learn` admits; lang, source and doc_id never enter a score.

Nulls: a null text is empty, a null label or doc_id is no example, a null doc_id is scored like any other row.  Of
several labels of one doc_id the largest counts.  Without examples every score is EMPTY_RATE.
"""

from __future__ import annotations

import hashlib
import math
import pickle
import zlib
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark import Broadcast, TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

SAMPLE = 3000
K, BLOCK = 15, 128
SPARSE, BATCH, QUERIES = 20, 64, 256
FEW = 4
THRESHOLD, EMPTY_RATE = 0.3, 0.1
STEMS = (4, 6)
REPEATS = (2, 4)
STRETCH, SALTS = 8192, 64
_PAIR = np.dtype([("example", "<i4"), ("value", "<f4")])
_PART = 1 << 20
_UP = np.cumprod(np.full(_PART, 0x9E3779B97F4A7C15, np.uint64))
_BACK = np.cumprod(np.full(_PART, pow(0x9E3779B97F4A7C15, -1, 1 << 64), np.uint64))
#: ASCII bytes other than letters and digits become blanks.
_PLAIN = bytes(b if b >= 128 or chr(b).isalnum() else 32 for b in range(256))


def plain(text: str) -> bytes:
    """Lower-case UTF-8 with blanks for ASCII punctuation."""
    return text.lower().encode().translate(_PLAIN)


def plain_words(text: str) -> list[bytes]:
    """Lower-case words without ASCII punctuation."""
    return plain(text).split()


def terms_of(word: bytes) -> list[bytes]:
    """The word and its stems ('~' occurs in no word)."""
    return [word, *(word[:n] + b"~" for n in STEMS if len(word) > n)]


def _word_terms(data: bytes) -> np.ndarray:
    """The hashes of all words and stems in plain text, repeats included: polynomials in the bytes, by differences of running sums."""
    codes = np.frombuffer(data, np.uint8)
    inside = np.zeros(len(codes) + 2, np.bool_)
    np.not_equal(codes, 32, out=inside[1:-1])
    edge = np.flatnonzero(inside[1:] != inside[:-1])
    first, size = edge[::2], edge[1::2] - edge[::2]
    sums = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum((codes.astype(np.uint64) + np.uint64(1)) * _UP[: len(codes)], out=sums[1:])
    out = [(sums[first + size] - sums[first]) * _BACK[first]]
    for n in STEMS:
        some = first[size > n]
        out.append(((sums[some + n] - sums[some]) * _BACK[some]) ^ np.uint64(0xD6E8FEB86659FD93 * n & (1 << 64) - 1))
    return common.mixed(np.concatenate(out))


def terms_and_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """A text's terms as (sorted hashes, counts)."""
    data, parts, at = plain(text), [], 0
    while at < len(data):  # long texts in parts that end between words
        stop = data.rfind(b" ", at, at + _PART) if len(data) - at > _PART else len(data)
        stop = stop if stop > at else min(len(data), at + _PART)
        parts.append(_word_terms(data[at:stop]))
        at = stop
    terms = np.sort(np.concatenate([np.empty(0, np.uint64), *parts]))
    if not len(terms):
        return terms, np.empty(0, np.int64)
    first = np.flatnonzero(np.concatenate(([True], terms[1:] != terms[:-1])))
    terms, counts = terms[first], np.diff(first, append=len(terms))
    if (counts >= REPEATS[0]).any():
        again = [terms[counts >= n] ^ np.uint64(0x5851F42D4C957F2D * n & (1 << 64) - 1) for n in REPEATS]
        terms = np.concatenate([terms, common.mixed(np.concatenate(again))])
        counts = np.concatenate([counts, np.ones(len(terms) - len(counts), np.int64)])
        order = np.argsort(terms)
        terms, counts = terms[order], counts[order]
    return terms, counts


def _spread(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The places start, start + 1, ... of many ranges, one after the other."""
    ends = np.cumsum(lengths)
    return np.repeat(starts - ends + lengths, lengths) + np.arange(ends[-1] if len(ends) else 0)


class Index:
    """Postings by term and example, with each (term, block)'s largest weight; rows are unit vectors.

    A term that at least one in SPARSE examples holds has its postings as a whole row of `dense`: such rows are multiplied for a
    batch of queries at once, and only the other terms' blocks are opened by their bounds.  What is derived from the postings
    does not travel: a pickled index is its terms and postings.
    """

    def __init__(self, terms, weight, held, example, value, labels, ids, empty_rate=EMPTY_RATE):
        """terms: sorted hashes; held: how many examples hold each; example, value: their places and weights, by term."""
        self.whole = terms, weight, held, example, value, labels, ids
        self.terms, self.weight, self.empty_rate = terms, weight, empty_rate
        n = len(labels)
        width = -(-n // BLOCK) * BLOCK
        self.labels, self.ids = (np.concatenate((x, np.full(width - n, -1, x.dtype))) for x in (labels, ids))
        often = np.flatnonzero(held * SPARSE >= max(1, n)) if n > BLOCK else np.empty(0, np.int64)
        self.row = np.full(len(terms), -1, np.int32)
        self.row[often] = np.arange(len(often))
        self.dense = np.zeros((len(often), width), np.float32)
        term = np.repeat(np.arange(len(terms), dtype=np.int32), held)
        common_ = self.row[term] >= 0
        self.dense[self.row[term[common_]], example[common_]] = value[common_]
        term = term[~common_]
        # a posting's example and weight lie in the same eight bytes, so a search gathers once and from few cache lines
        self.pairs = np.empty(len(term), _PAIR)
        self.example, self.value = self.pairs["example"], self.pairs["value"]
        self.example[:], self.value[:] = example[~common_], value[~common_]
        block = self.example // BLOCK
        fresh = np.flatnonzero(np.concatenate(([True], (term[1:] != term[:-1]) | (block[1:] != block[:-1])))) if len(term) else np.empty(0, np.int64)
        self.entries = np.searchsorted(term[fresh], np.arange(len(terms) + 1)).astype(np.int64)  # each term's first (term, block), and the end
        self.block = block[fresh]
        self.most = np.maximum.reduceat(self.value, fresh) if len(fresh) else self.value
        self.postings = np.append(fresh, len(term)).astype(np.int64)  # each entry's first posting, and the end
        self.first = self.postings[self.entries]  # each term's first posting, and the end

    def __reduce__(self):
        return _opened, (*self.whole, self.empty_rate)

    def query(self, terms: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(positions in the vocabulary, unit weights) of a document's terms that examples hold."""
        if not len(self.terms) or not len(terms):
            return np.empty(0, np.int64), np.empty(0, np.float32)
        at = np.minimum(np.searchsorted(self.terms, terms), len(self.terms) - 1)
        held = self.terms[at] == terms
        at, q = at[held], ((1 + np.log(counts[held])) * self.weight[at[held]]).astype(np.float32)
        norm = np.sqrt((q * q).sum())
        return (at, q / norm) if norm > 0 else (at[:0], q[:0])

    def common_part(self, queries: list[tuple[np.ndarray, np.ndarray]]) -> np.ndarray:
        """The share of the dense terms in each query's cosines with all examples."""
        q = np.zeros((len(queries), len(self.dense)), np.float32)
        for k, (at, weights) in enumerate(queries):
            rows = self.row[at]
            q[k, rows[rows >= 0]] = weights[rows >= 0]
        return q @ self.dense

    def bounds(self, at: np.ndarray, q: np.ndarray) -> np.ndarray:
        """What these terms add to a cosine at most, by block."""
        starts = self.entries[at]
        lengths = self.entries[at + 1] - starts
        entry = _spread(starts, lengths)
        return np.bincount(self.block[entry], weights=np.repeat(q, lengths) * self.most[entry], minlength=len(self.labels) // BLOCK)

    def nearest(self, at: np.ndarray, q: np.ndarray, k: int = K, without: int = -1, base: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(examples, cosines) of the k nearest with a positive cosine, nearest first, ties by position; exact."""
        if not len(at):
            return np.empty(0, np.int64), np.empty(0, np.float32)
        base = (self.common_part([(at, q)])[0] if base is None else base).copy()
        if without >= 0:
            base[without] = 0
        rare = self.row[at] < 0
        at, q = at[rare], q[rare].astype(np.float64)
        tops = base.reshape(-1, BLOCK).max(axis=1)
        # weights aren't negative: the K-th best of the dense part is a floor for the K-th best of all
        floor = np.partition(base, len(base) - k)[len(base) - k] if len(base) >= k else 0.0
        # and a sum over every FEW-th term is at most the sum over all: often it shows already that every block must be opened
        for step in (FEW, 1):
            bound = tops + self.bounds(at[::step], q[::step])
            opened = (bound >= floor - 1e-6) & (bound > 0)
            if opened.all():
                starts, ends = self.first[at], self.first[at + 1]
                break
        else:
            base = np.where(np.repeat(opened, BLOCK), base, 0)
            lengths = self.entries[at + 1] - self.entries[at]
            entry, q = _spread(self.entries[at], lengths), np.repeat(q, lengths)
            some = opened[self.block[entry]]
            entry, q = entry[some], q[some]
            starts, ends = self.postings[entry], self.postings[entry + 1]
        lengths = ends - starts
        pairs = self.pairs.view(np.int64)[_spread(starts, lengths)].view(_PAIR)
        score = base + np.bincount(pairs["example"], weights=np.repeat(q, lengths) * pairs["value"], minlength=len(base))
        if without >= 0:
            score[without] = 0
        least = np.partition(score, len(score) - k)[len(score) - k] if len(score) >= k else 0.0
        found = np.flatnonzero(score >= least) if least > 0 else np.flatnonzero(score > 0)
        top = found[np.lexsort((found, -score[found]))[:k]]
        return top, score[top].astype(np.float32)

    def vote(self, near: np.ndarray, cosines: np.ndarray) -> float:
        return float((cosines * self.labels[near]).sum() + 0.5 * self.empty_rate) / float(cosines.sum() + 0.5)

    def score(self, at: np.ndarray, q: np.ndarray, slope: tuple[float, float], base: np.ndarray | None = None) -> tuple[float, list[int], list[float]]:
        """Calibrated score, and the neighbours' doc_ids and cosines."""
        near, cosines = self.nearest(at, q, base=base)
        if not len(near):
            return self.empty_rate, [], []
        a, b = slope
        return 1 / (1 + math.exp(-max(-30.0, min(30.0, a * self.vote(near, cosines) + b)))), self.ids[near].tolist(), cosines.astype(float).tolist()


def _opened(*parts) -> Index:
    """An index that has arrived; it need not be sent on."""
    index = Index(*parts)
    index.whole = None
    return index


def fit_logistic(x: np.ndarray, y: np.ndarray, steps: int = 60, ridge: float = 1e-2) -> tuple[float, float]:
    """Slope and intercept by Newton's method, lightly ridged."""
    w, z = np.zeros(2), np.stack((x, np.ones_like(x)), axis=1)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + ridge * np.eye(2), z.T @ (y - p) - ridge * w)
        w += np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-9:
            break
    return float(w[0]), float(w[1])


def term_weights(n_docs: int, frequency: np.ndarray, toxic: np.ndarray, clean: np.ndarray, n1: int, n0: int) -> np.ndarray:
    """idf x |log odds| from document frequency and the examples of either label that hold a term."""
    idf = np.log((1 + n_docs) / (1 + frequency)) + 1
    rate = n1 / max(1, n1 + n0)
    if not 0 < rate < 1:
        return idf.astype(np.float32)  # one label only: plain TF-IDF
    odds = np.log((toxic + rate) / (n1 + 1)) - np.log((clean + 1 - rate) / (n0 + 1))
    return (idf * np.abs(odds)).astype(np.float32)


def vocabulary(vectors: list[tuple[int, int, np.ndarray, np.ndarray]]) -> np.ndarray:
    return np.unique(np.concatenate([np.empty(0, np.uint64), *(v[2] for v in vectors)]))


def build(vectors: list[tuple[int, int, np.ndarray, np.ndarray]], n_docs: int, frequency: np.ndarray) -> Index:
    """The index of examples (doc_id, label, term hashes, counts); frequency is by vocabulary(vectors)."""
    terms = vocabulary(vectors)
    n1 = sum(v[1] for v in vectors)
    n0 = len(vectors) - n1
    at = [np.searchsorted(terms, v[2]) for v in vectors]
    held = [np.zeros(len(terms), np.int64), np.zeros(len(terms), np.int64)]
    for a, v in zip(at, vectors):
        held[v[1]][a] += 1
    weight = term_weights(n_docs, frequency, held[1], held[0], n1, n0)
    rows = []
    for a, v in zip(at, vectors):
        q = ((1 + np.log(v[3])) * weight[a]).astype(np.float32)
        norm = np.sqrt((q * q).sum())
        rows.append((v, a, q / norm if norm > 0 else q))
    # examples whose heaviest term is the same lie together, so that block maxima are tight
    rows.sort(key=lambda r: (r[0][1], int(r[1][r[2].argmax()]) if len(r[1]) else -1, r[0][0]))
    example = np.repeat(np.arange(len(rows)), [len(r[1]) for r in rows])
    term = np.concatenate([np.empty(0, np.int64), *(r[1] for r in rows)])
    value = np.concatenate([np.empty(0, np.float32), *(r[2] for r in rows)])
    order = np.argsort(term, kind="stable")
    index = Index(
        terms, weight, np.bincount(term, minlength=len(terms)).astype(np.int32), example[order].astype(np.int16 if len(rows) < 1 << 15 else np.int32), value[order],
        np.array([r[0][1] for r in rows], np.float32), np.array([r[0][0] for r in rows], np.int64),
    )
    index.empty_rate = (n1 + EMPTY_RATE) / (len(vectors) + 1)
    return index


def _some_texts(column: pa.Array):
    """The texts of a batch, BATCH at a time: a whole batch of them as Python strings takes twice its bytes."""
    for at in range(0, len(column), BATCH):
        yield [t or "" for t in column.slice(at, BATCH).to_pylist()]


def _text(documents: DataFrame) -> DataFrame:
    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))


def copy_key(text: str) -> bytes:
    """Equal for texts of the same plain words in the same order, and for no others."""
    return hashlib.blake2b(b" ".join(plain_words(text)), digest_size=16).digest()


def _examples(documents: DataFrame, labels: DataFrame, learn: Column, sample: int) -> DataFrame:
    """doc_id, toxic, terms, counts of up to `sample` rows, one of each group of copies (equal copy_key) with one label."""
    chosen = labels.where(learn & F.col("doc_id").isNotNull() & F.col("toxic").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max((F.col("toxic").cast("int") > 0).cast("int")).alias("toxic"))
    chosen = chosen.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def vectors(batches):
        for batch in batches:
            texts = batch.column("text").to_pylist()
            found = [terms_and_counts(t) for t in texts]
            yield pa.RecordBatch.from_pydict({
                "doc_id": batch.column("doc_id"), "toxic": batch.column("toxic"), "copy": pa.array([copy_key(t) for t in texts], pa.binary()),
                "terms": pa.array([t.tobytes() for t, _ in found], pa.binary()), "counts": pa.array([c.astype("<i4").tobytes() for _, c in found], pa.binary()),
            })

    rows = _text(documents).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "toxic").mapInArrow(vectors, "doc_id long, toxic int, copy binary, terms binary, counts binary")
    first = F.min_by(F.struct("doc_id", "terms", "counts"), "doc_id").alias("r")
    return rows.groupBy("copy", "toxic").agg(first).select("r.doc_id", "toxic", "r.terms", "r.counts")


def _vector(terms: bytes, counts: bytes) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(terms, np.uint64), np.frombuffer(counts, "<i4").astype(np.int64)


def _frequencies(documents: DataFrame, known: np.ndarray) -> tuple[int, np.ndarray]:
    """The number of all documents, and how many of them hold each known term.

    A task's counts travel as one deflated row for each stretch of terms, and are added in two rounds, so that no group
    grows with the number of tasks alone.
    """
    schema = "salt int, stretch int, data binary"

    def rows(salt: int, total: np.ndarray):
        for at in range(0, len(total), STRETCH):
            if total[at : at + STRETCH].any():
                yield salt, at // STRETCH, zlib.compress(total[at : at + STRETCH].astype("<i8").view(np.uint8).reshape(-1, 8).T.tobytes(), 1)

    def counts(data: bytes) -> np.ndarray:
        return np.frombuffer(zlib.decompress(data), np.uint8).reshape(8, -1).T.copy().view("<i8").ravel()

    def tally(batches):
        total = np.zeros(len(known) + 1, np.int64)
        for batch in batches:
            total[-1] += batch.num_rows
            for texts in _some_texts(batch.column("text")) if len(known) else ():
                for text in texts:
                    own = terms_and_counts(text)[0]
                    at = np.searchsorted(known, own)
                    at[at == len(known)] = 0
                    total[at[known[at] == own]] += 1
        for row in rows(TaskContext.get().partitionId() % SALTS, total):
            yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, (pa.int32(), pa.int32(), pa.binary()))], names=["salt", "stretch", "data"])

    def add(group: pa.Table) -> pa.Table:
        total = sum(counts(d) for d in group.column("data").to_pylist())
        data = zlib.compress(total.astype("<i8").view(np.uint8).reshape(-1, 8).T.tobytes(), 1)
        return pa.table([pa.array([0], pa.int32()), group.column("stretch")[:1], pa.array([data], pa.binary())], names=["salt", "stretch", "data"])

    parts = _text(documents).select("text").mapInArrow(tally, schema).groupBy("salt", "stretch").applyInArrow(add, schema).groupBy("stretch").applyInArrow(add, schema)
    total = np.zeros(len(known) + 1, np.int64)
    for r in parts.collect():  # one row for STRETCH terms of the examples
        found = counts(r["data"])
        total[r["stretch"] * STRETCH : r["stretch"] * STRETCH + len(found)] = found
    return int(total[-1]), total[:-1].astype(np.float64)


class Packed:
    """A pickled index: it opens where a broadcast of it arrives, so the driver holds its bytes only."""

    def __init__(self, data: bytes):
        self.data = data

    def __reduce__(self):
        return pickle.loads, (self.data,)


def _in_one_task(examples: DataFrame, make) -> bytes:
    """make(vectors) of all examples, at most `sample`, in a task: what it takes to build stays off the driver."""

    def work(batches):
        rows = [r for b in batches for r in zip(*(b.column(c).to_pylist() for c in ("doc_id", "toxic", "terms", "counts")))]
        vectors = sorted(((d, y, *_vector(t, c)) for d, y, t, c in rows), key=lambda v: v[:2])
        yield pa.RecordBatch.from_pydict({"data": pa.array([make(vectors)], pa.binary())})

    return bytes(examples.coalesce(1).mapInArrow(work, "data binary").first()[0])


def train(documents: DataFrame, labels: DataFrame, learn: Column | None = None, sample: int = SAMPLE) -> Model:
    """The index of the labelled rows, sent out once; statistics from all documents."""
    examples = common.cut(_examples(documents, labels, F.lit(True) if learn is None else learn, sample))
    n_docs, frequency = _frequencies(documents, np.frombuffer(_in_one_task(examples, lambda v: vocabulary(v).tobytes()), np.uint64))
    packed = _in_one_task(examples, lambda v: pickle.dumps(build(v, n_docs, frequency), protocol=5))
    sent, slope = documents.sparkSession.sparkContext.broadcast(Packed(packed)), (4.0, -2.0)  # bounded by `sample`
    if examples.select("toxic").distinct().count() == 2:

        def left_out(batches):
            index = sent.value
            place = {(d, int(y)): k for k, (d, y) in enumerate(zip(index.ids.tolist(), index.labels.tolist()))}
            for batch in batches:
                rows, votes = list(zip(*(batch.column(c).to_pylist() for c in ("doc_id", "toxic", "terms", "counts")))), []
                for at in range(0, len(rows), QUERIES):
                    some = rows[at : at + QUERIES]
                    queries = [index.query(*_vector(t, c)) for _, _, t, c in some]
                    votes += [index.vote(*index.nearest(*q, without=place[d, y], base=base)) for (d, y, _, _), q, base in zip(some, queries, index.common_part(queries))]
                yield pa.RecordBatch.from_pydict({"toxic": batch.column("toxic"), "vote": pa.array(votes, pa.float64())})

        votes = examples.repartition(32, "doc_id").mapInArrow(left_out, "toxic int, vote double").toArrow()  # at most `sample` rows
        vote, toxic = votes.column("vote").to_numpy(), votes.column("toxic").to_numpy().astype(np.float64)
        order = np.lexsort((toxic, vote))  # here, since a sort in Spark would compute all votes twice
        slope = fit_logistic(vote[order], toxic[order])
    return Model(sent, slope)


class Model(NamedTuple):
    """The broadcast index and the calibration of its votes."""

    index: Broadcast
    slope: tuple[float, float]


class Scorer:
    """Scores texts in batches; copies of one met lately aren't scored again."""

    def __init__(self, model: Model):
        self.index, self.slope, self.known = model.index.value, model.slope, {}

    def __call__(self, column: pa.Array) -> list[tuple[float, list[int], list[float]]]:
        out = []
        for at in range(0, len(column), QUERIES):  # texts are short-lived, their terms meet the dense rows in one product
            if len(self.known) >= 5000:
                self.known.clear()
            keys, fresh = [], {}
            for some in _some_texts(column.slice(at, QUERIES)):
                keys += [hashlib.blake2b(t.encode(), digest_size=16).digest() for t in some]
                for k, t in zip(keys[-len(some) :], some):
                    if k not in self.known and k not in fresh:
                        fresh[k] = self.index.query(*terms_and_counts(t))
            for (k, q), base in zip(fresh.items(), self.index.common_part(list(fresh.values()))):
                self.known[k] = self.index.score(*q, self.slope, base)
            out += [self.known[k] for k in keys]
        return out


def score(documents: DataFrame, model: Model) -> DataFrame:
    """doc_id, score, evidence (doc_ids of the neighbours that voted, nearest first) and their cosines, of every row."""

    def scores(batches):
        scorer = Scorer(model)
        for batch in batches:
            out = scorer(batch.column("text"))
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "score": pa.array([x[0] for x in out], pa.float64()), "evidence": pa.array([x[1] for x in out], pa.list_(pa.int64())), "cosines": pa.array([x[2] for x in out], pa.list_(pa.float64()))})

    return _text(documents).mapInArrow(scores, "doc_id long, score double, evidence array<long>, cosines array<double>")


def held_out(column: str = "doc_id") -> Column:
    return F.crc32(F.col(column).cast("string")) % 4 == 2


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document scored by its nearest labelled rows that aren't held out."""
    documents, labels = common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels")
    found = score(documents, train(documents, labels, ~held_out()))
    return found.select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "evidence")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline: documents that score at or above the threshold go."""
    model = train(docs, common.table(spark, sf_dir, "labels"), ~held_out())

    def clean(parts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        scorer = Scorer(model)
        for texts in parts:
            yield pa.array([x[0] < THRESHOLD for x in scorer(texts)], pa.bool_())

    # only texts travel to Python, only answers come back
    return docs.where(F.arrow_udf(clean, "boolean")(F.col(next(c for c in docs.columns if c.lower() == "text")).cast("string")))
