"""Near-duplicates by MinHash and a multi-index Hamming join of b-bit signatures.

A document's set holds its distinct five-word shingles (A-Z lowered); a document with fewer words has its whole word
sequence as one shingle, one without words has an empty set and no links.  Equal sets are one class from the start.
A signature has CHUNKS x SLOTS slots of 16 bits.  By the pigeonhole principle, signatures that differ in at most
RADIUS = CHUNKS x (ERRORS + 1) - 1 slots agree in some chunk but for ERRORS slots, so a class is indexed under each chunk
with each choice of ERRORS slots blanked, and all pairs within the radius meet under some key.  Pairs that meet beyond
it are kept as far as five deviations of what sets of the wanted similarity differ in.  At similarity 0.85 a pair of sets
fails to meet with probability 6e-6; nothing that meets within that distance is capped.

Pairs that meet are filtered by signature distance and then confirmed on full sets, in two rounds, and never listed for a
whole group.  First each class meets one class of each of its keys, the one whose own keys are the most crowded (in a group
of edited copies that is the text they were made from), and the confirmed links are closed to components.  Then, only
under keys whose classes still lie in several components, pairs across components are compared; pairs inside one would add
nothing.  A key with many classes is cut into blocks of TILE classes, every pair of blocks is one task, and a task returns
links that span what it found, fewer than its classes.  Ids that many pairs name are salted before their sets are joined.

Nulls: a null text has no words.  Rows with a null doc_id have no component and are kept.  Rows that share a doc_id
share its links.  Empty tables give empty results.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .components import components

SHINGLE = 5
CHUNKS, SLOTS, ERRORS = 8, 6, 1
#: Slots that may differ in pairs that are sure to meet.
RADIUS = CHUNKS * (ERRORS + 1) - 1
TILE, SALT_ROWS = 1400, 400
CHUNK_BYTES = 8 << 20

_rng = np.random.default_rng(20240101)
_ODD = _rng.integers(1, 2**63, CHUNKS * SLOTS, np.uint64) * np.uint64(2) + np.uint64(1)
_XOR = _rng.integers(1, 2**63, CHUNKS * SLOTS, np.uint64)
_KEY = _rng.integers(1, 2**63, SLOTS, np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(texts: list[bytes], width: int = SHINGLE) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    parts = [common.words(t, lower=True) for t in texts]
    counts = np.array([len(p) for p in parts], np.int64)
    hashes = common.word_hashes([w for p in parts for w in p])
    windows = common.window_hashes(hashes, width)
    out, at = [], 0
    for p, n in zip(parts, counts):
        if n >= width:
            out.append(np.unique(windows[at : at + n - width + 1]))
        else:
            out.append(common.word_hashes([b" ".join(p)], seed=7) if n else np.empty(0, np.uint64))
        at += n
    return out


def signatures(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(slots as uint16 rows, two 64-bit fingerprints) of sets that aren't empty."""
    flat = np.concatenate(sets)
    starts = np.cumsum([0] + [len(s) for s in sets[:-1]])
    slots = np.empty((len(sets), len(_ODD)), np.uint16)
    for k in range(len(_ODD)):
        least = np.minimum.reduceat((flat ^ _XOR[k]) * _ODD[k], starts)
        slots[:, k] = (common.mixed(least) & np.uint64(0xFFFF)).astype(np.uint16)
    return slots, np.add.reduceat(common.mixed(flat ^ np.uint64(0x5851F42D4C957F2D)), starts), np.bitwise_xor.reduceat(common.mixed(flat * np.uint64(3)), starts)


def sketches(documents: DataFrame) -> DataFrame:
    """doc_id, n_shingles, p1, p2, slots of every row; without shingles the last three are null."""
    schema = "doc_id long, n_shingles long, p1 long, p2 long, slots binary"

    def sketch(batches):
        for batch in batches:
            ids, texts = batch.column("doc_id").to_pylist(), common.texts_of(batch, "text")
            for some, parts in common.chunks_by_bytes(ids, texts, CHUNK_BYTES):
                sets = shingle_sets(parts)
                full = [k for k, s in enumerate(sets) if len(s)]
                p1, p2, slots = [None] * len(sets), [None] * len(sets), [None] * len(sets)
                if full:
                    rows, a, b = signatures([sets[k] for k in full])
                    a, b = a.view(np.int64).tolist(), b.view(np.int64).tolist()
                    for at, k in enumerate(full):
                        p1[k], p2[k], slots[k] = a[at], b[at], rows[at].tobytes()
                yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(p1, pa.int64()), pa.array(p2, pa.int64()), pa.array(slots, pa.binary())], names=["doc_id", "n_shingles", "p1", "p2", "slots"])

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(sketch, schema)


def index_keys(slots: np.ndarray) -> np.ndarray:
    """A row of keys for each signature: every chunk with every choice of blanked slots."""
    wide = common.mixed(slots.astype(np.uint64) + np.uint64(1)).reshape(len(slots), CHUNKS, SLOTS) * _KEY
    out = []
    for blank in combinations(range(SLOTS), ERRORS):
        left = [k for k in range(SLOTS) if k not in blank]
        tag = np.uint64(sum(1 << k for k in blank)) + np.arange(CHUNKS, dtype=np.uint64) * np.uint64(1 << SLOTS)
        out.append(common.mixed(wide[:, :, left].sum(axis=2, dtype=np.uint64) + common.mixed(tag + np.uint64(99))))
    return np.concatenate(out, axis=1)


def indexed(classes: DataFrame) -> DataFrame:
    """key, id for every class (id, slots) under each of its keys."""

    def expand(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            slots = np.frombuffer(b"".join(batch.column("slots").to_pylist()), np.uint16).reshape(batch.num_rows, -1)
            keys = index_keys(slots)
            ids = np.repeat(batch.column("id").to_numpy(), keys.shape[1])
            yield pa.RecordBatch.from_arrays([pa.array(keys.reshape(-1).view(np.int64)), pa.array(ids)], names=["key", "id"])

    return classes.select("id", "slots").mapInArrow(expand, "key long, id long")


def with_sides(pairs: DataFrame, table: DataFrame, value: str) -> DataFrame:
    """pairs (a, b) with the value of table (id, value) for each end: a_value, b_value.  An end that many pairs name is salted."""
    named = pairs
    top = pairs.groupBy("a").count().agg(F.max("count").alias("n")).unionByName(pairs.groupBy("b").count().agg(F.max("count").alias("n"))).collect()  # two rows
    for (end, other), most in zip((("a", "b"), ("b", "a")), top):
        side = table.select(F.col("id").alias(f"{end}_id"), F.col(value).alias(f"{end}_value"))
        if (most["n"] or 0) <= SALT_ROWS:
            pairs = pairs.join(side, F.col(end) == F.col(f"{end}_id")).drop(f"{end}_id")
            continue
        many = named.groupBy(end).agg(F.count("*").alias("n")).where(F.col("n") > SALT_ROWS)
        many = common.cut(many.select(F.col(end).alias("hot"), F.ceil(F.col("n") / SALT_ROWS).cast("int").alias("salts")))
        salted = pairs.join(common.keyed(many), F.col(end) == F.col("hot"), "left").withColumn("salt", F.pmod(F.xxhash64(other), F.coalesce("salts", F.lit(1))).cast("int")).drop("hot", "salts")
        spread = side.join(common.keyed(many), F.col(f"{end}_id") == F.col("hot"), "left").withColumn("of", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1))).drop("hot", "salts")
        pairs = salted.join(spread, (F.col(end) == F.col(f"{end}_id")) & (F.col("salt") == F.col("of"))).drop(f"{end}_id", "salt", "of")
    return pairs


def far(percent: int) -> int:
    """Slots in which sets of this similarity differ at most, but for one pair in a million or so."""
    n, p = CHUNKS * SLOTS, percent / 100
    return max(RADIUS, round(n * (1 - p) + 5.2 * (n * p * (1 - p)) ** 0.5))


def within(pairs: DataFrame, classes: DataFrame, most: int) -> DataFrame:
    """The pairs (a, b) of classes whose signatures differ in at most `most` slots."""

    def near(batches):
        for batch in batches:
            a, b = (np.frombuffer(b"".join(batch.column(f"{x}_value").to_pylist()), np.uint16).reshape(batch.num_rows, -1) for x in "ab")
            keep = pa.array((a != b).sum(axis=1) <= most)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], names=["a", "b"])

    return with_sides(pairs, classes, "slots").select("a", "b", "a_value", "b_value").mapInArrow(near, "a long, b long")


def sets_of(documents: DataFrame, ids: DataFrame) -> DataFrame:
    """id, hashes: the full sets of the documents of these ids."""
    ids = common.cut(ids.select("id").distinct())
    rows = documents.select(F.col("doc_id").cast("long").alias("doc"), F.col("text").cast("string").alias("text")).join(common.keyed(ids), F.col("doc") == F.col("id"))  # texts do not travel

    def sets(batches):
        for batch in batches:
            texts = common.texts_of(batch, "text")
            for ids_, parts in common.chunks_by_bytes(batch.column("id").to_pylist(), texts, CHUNK_BYTES):
                found = [s.tobytes() for s in shingle_sets(parts)]
                yield pa.RecordBatch.from_arrays([pa.array(ids_, pa.int64()), pa.array(found, pa.binary())], names=["id", "hashes"])

    # rows that share a doc_id are classes of their own with one id: all their sets are tried
    return rows.select("id", "text").distinct().mapInArrow(sets, "id long, hashes binary")


def confirmed(documents: DataFrame, pairs: DataFrame, percent: int) -> DataFrame:
    """The pairs whose full sets have 100 * intersection >= percent * union."""

    def verify(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column("a_value").to_pylist(), batch.column("b_value").to_pylist()):
                a, b = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
                    keep.append(False)
                    continue
                both = np.sort(np.concatenate((a, b)))
                shared = int((both[1:] == both[:-1]).sum())
                keep.append(100 * shared >= percent * (len(both) - shared))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], names=["a", "b"])

    return with_sides(pairs, common.cut(sets_of(documents, pairs.select(F.explode(F.array("a", "b")).alias("id")))), "hashes").select("a", "b", "a_value", "b_value").mapInArrow(verify, "a long, b long").distinct()


def spanning(ids: np.ndarray, component: np.ndarray, slots: np.ndarray, sets: list[np.ndarray], side: np.ndarray, cross: bool, percent: int) -> list[tuple[int, int]]:
    """Links that span those of a tile: between components, within the signature distance, 100 * intersection >= percent * union."""
    n, sizes, most = len(ids), np.array([len(s) for s in sets], np.int64), far(percent)
    label, edges, postings = component.copy(), [], None
    for x in range(n):
        near = np.flatnonzero(label[x + 1 :] != label[x]) + x + 1
        if cross:
            near = near[side[near] != side[x]]
        near = near[(slots[near] != slots[x]).sum(axis=1) <= most]
        if not len(near):
            continue
        if postings is None:
            _, tokens = np.unique(np.concatenate(sets), return_inverse=True)
            starts = np.concatenate(([0], np.cumsum(sizes)))
            order = np.argsort(tokens, kind="stable")
            postings, ends = np.repeat(np.arange(n), sizes)[order], np.cumsum(np.bincount(tokens))
            begins = np.concatenate(([0], ends[:-1]))
        own = tokens[starts[x] : starts[x + 1]]
        lengths = ends[own] - begins[own]
        place = np.repeat(begins[own] - np.cumsum(lengths) + lengths, lengths) + np.arange(lengths.sum())
        shared = np.bincount(postings[place], minlength=n)[near]
        for y in near[100 * shared >= percent * (sizes[near] + sizes[x] - shared)].tolist():
            if label[y] != label[x]:
                edges.append((int(ids[x]), int(ids[y])))
                label[label == label[y]] = label[x]
    return edges


def across(documents: DataFrame, members: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """a, b: links between classes under one key (key, id, component) that lie in different components.

    Keys with the same classes are looked at once.
    """
    sized = members.groupBy("key").agg(F.count("*").alias("n"), F.min("component").alias("low"), F.max("component").alias("high"), F.sum(F.xxhash64("id").cast("decimal(38,0)")).alias("s1"), F.bit_xor(F.xxhash64("id", F.lit(1))).alias("s2")).where("low <> high")
    sized = common.cut(sized.groupBy("n", "s1", "s2").agg(F.min("key").alias("k")).select("k", F.ceil(F.col("n") / TILE).cast("int").alias("blocks")))
    if sized.isEmpty():
        return documents.sparkSession.createDataFrame([], "a long, b long")
    rows = common.cut(members.join(sized, F.col("key") == F.col("k")).withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")).drop("k"))
    known = classes.select(F.col("id").alias("c_id"), "slots").join(sets_of(documents, rows).select(F.col("id").alias("s_id"), "hashes"), F.col("c_id") == F.col("s_id"))
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")
    tiles = rows.join(known, F.col("id") == F.col("c_id")).select("key", "id", "component", "slots", "hashes", "block", other)
    tiles = tiles.select("key", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "id", "component", "slots", "hashes")

    def compare(tile: pa.Table) -> pa.Table:
        cross = tile.column("i")[0].as_py() != tile.column("j")[0].as_py()
        slots = np.frombuffer(b"".join(tile.column("slots").to_pylist()), np.uint16).reshape(tile.num_rows, -1)
        sets = [np.frombuffer(x, np.uint64) for x in tile.column("hashes").to_pylist()]
        found = spanning(tile.column("id").to_numpy(), tile.column("component").to_numpy(), slots, sets, tile.column("block").to_numpy(), cross, percent)
        return pa.table({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

    return tiles.groupBy("key", "i", "j").applyInArrow(compare, "a long, b long").where("a <> b").distinct()


def near_duplicates(documents: DataFrame, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row; links have 100 * intersection >= percent * union."""
    rows = common.cut(sketches(documents))
    classes = common.cut(
        rows.where("n_shingles > 0 and doc_id is not null").groupBy("p1", "p2", "n_shingles").agg(F.min("doc_id").alias("id"), F.count("*").alias("copies"), F.first("slots").alias("slots"))
    )
    keys = indexed(classes)
    met = keys.groupBy("key").agg(F.count("*").alias("n"), F.min("id").alias("low"), F.max("id").alias("high")).where("low <> high").select(F.col("key").alias("k"), "n")
    members = common.cut(keys.join(met, F.col("key") == F.col("k")).select("key", "id", "n"))
    crowd = members.groupBy("id").agg(F.sum("n").alias("crowd")).withColumnRenamed("id", "c_id")
    ranked = members.join(crowd, F.col("id") == F.col("c_id")).groupBy("key").agg(F.max(F.struct("crowd", (-F.col("id")).alias("first"))).alias("top"))
    pivots = ranked.select(F.col("key").alias("k"), (-F.col("top.first")).alias("pivot"))
    pairs = members.join(pivots, F.col("key") == F.col("k")).where("id <> pivot").select(F.col("id").alias("a"), F.col("pivot").alias("b")).distinct()
    links = common.cut(confirmed(documents, common.cut(within(common.cut(pairs), classes, far(percent))), percent))
    linked = components(links)
    tagged = members.select("key", "id").join(linked.withColumnRenamed("id", "l_id"), F.col("id") == F.col("l_id"), "left").select("key", "id", F.coalesce("component", "id").alias("component"))
    more = common.cut(across(documents, tagged, classes, percent))
    if not more.isEmpty():
        linked = components(linked.select(F.col("id").alias("a"), F.col("component").alias("b")).unionByName(more))
    repeated = classes.where("copies > 1").select(F.col("p1").alias("q1"), F.col("p2").alias("q2"), F.col("n_shingles").alias("qn"), F.col("id").alias("first_id"))
    own = rows.drop("slots").join(repeated, (F.col("p1") == F.col("q1")) & (F.col("p2") == F.col("q2")) & (F.col("n_shingles") == F.col("qn")), "left")
    own = own.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("first_id", "doc_id")).alias("first_id"))
    linked = linked.select(F.col("id").alias("member"), "component")
    found = own.join(linked, F.col("first_id") == F.col("member"), "left")
    component = F.coalesce("component", "first_id")
    return found.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def op3_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with the smallest doc_id that links of similarity 0.85 reach."""
    return near_duplicates(common.table(spark, sf_dir, "documents"), percent=85)


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline: one document of each group stays; of rows that share a doc_id too, one stays (null doc_ids all stay)."""
    found = common.cut(near_duplicates(docs, percent=80).select("doc_id", "kept"))
    gone_id, again_id = common.unused(docs, "gone_id"), common.unused(docs, "again_id")
    doc = next(c for c in docs.columns if c.lower() == "doc_id")
    gone = common.cut(found.where("not kept and doc_id is not null").select(F.col("doc_id").alias(gone_id)).distinct())
    docs = docs.join(common.keyed(gone), F.col(doc) == F.col(gone_id), "left_anti")
    again = common.cut(found.where("kept and doc_id is not null").groupBy(F.col("doc_id").alias(again_id)).agg(F.count("*").alias("n")).where("n > 1").select(again_id))
    if again.isEmpty():
        return docs
    match = F.col(doc) == F.col(again_id)
    return docs.join(common.keyed(again), match, "left_anti").unionByName(docs.join(common.keyed(again), match, "left_semi").dropDuplicates([doc]))
