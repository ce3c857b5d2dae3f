"""The training-data operators on small tables with every awkward row, against plain Python."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from offmeter.llm import common, components, decontam, htmltext, inducedsort, minhash, ogg, packing, substring, suffixdedup, tokencounts, toxicity, warc

from ..conftest import SMALL
from .conftest import corpus, frame, words


def rows(df):
    return [tuple(r) for r in df.collect()]


def own_words(text, lower=False):
    data = (text or "").encode()
    return (bytes(b + 32 if 65 <= b <= 90 else b for b in data) if lower else data).split()


# Web archives.
PAGES = [(1, "u1", "x" * 150), (2, None, "x" * 150), (3, "u\r\n3", "short"), (4, "u4", "short"), (5, "u5", None), (6, "u6", ""), (None, "u7", "x" * 150), (7, "u8", "é" * 90), (8, "u9", "é" * 90), (1, "u1", "x" * 150), (9, "u10", "WARC/1.1\r\n\r\nfoo\r\n\r\n" * 20)]


def test_warc(spark):
    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string").withColumn("record_type", F.lit("clash"))
    found, path = warc.archive_pages(pages)
    first = {}
    for i, _, h in PAGES:
        data = (h or "").encode()
        if len(data) >= 100 and i is not None:
            first[data] = min(i, first.get(data, i))
    want = []
    for i, _, h in PAGES:
        data = (h or "").encode()
        lead = first.get(data)
        revisit = lead is not None and lead != i
        want.append((i, len(data), hashlib.sha256(data).hexdigest(), "revisit" if revisit else "response", lead if revisit else None))
    key = lambda r: tuple((x is None, x or 0) for x in r[:1]) + (r[2],)
    assert sorted(rows(found.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")), key=key) == sorted(want, key=key)
    index = {(r["part"], r["offset"]): r for r in warc.read_index(spark, path).collect()}
    assert len(index) == len(PAGES)
    for r in spark.read.format("binaryFile").load(f"{path}/kind=warc").collect():
        part = int(re.search(r"part-(\d+)", r["path"])[1])
        for (p, at), x in index.items():  # each record alone, by its offset
            if p == part:
                assert zlib.decompress(bytes(r["content"][at : at + x["length"]]), 31).startswith(b"WARC/1.1\r\n")


def test_warc_sidecar_must_match(spark):
    from pyspark.errors import PySparkException

    pages = spark.createDataFrame(PAGES, "page_id long, url string, html string")
    _, path = warc.archive_pages(pages)
    records, index = warc.read_archives(spark, path), warc.read_index(spark, path)
    assert warc.through_index(records, index).count() == len(PAGES)
    for a, b in ((records, index.where("offset > 0")), (records.where("offset > 0"), index)):
        with pytest.raises(PySparkException, match="sidecar"):
            warc.through_index(a, b).select("page_id").collect()


def test_warc_empty(spark):
    assert rows(warc.archive_pages(spark.createDataFrame([], "page_id long, url string, html string"))[0]) == []


def test_warc_broken_stream():
    with pytest.raises(ValueError):
        list(warc.split_records([b"WARC/1.1\r\nContent-Length: 10\r\n\r\nabc"]))


# Packing.
def test_packing(docs):
    from tokenizers import Tokenizer

    own = Tokenizer.from_file(packing.vocabulary())
    want = Counter()
    for d, t in corpus():
        ids = np.array([*own.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        want.update((d, s, len(ids[s : s + 2048]), zlib.crc32(ids[s : s + 2048].tobytes()), len(ids)) for s in range(0, len(ids), 2048))
    got = packing.pack(docs).collect()
    assert Counter((r["doc_id"], r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in got) == want
    held = defaultdict(list)
    for r in got:
        held[r["sequence_id"]].append((r["offset"], r["length"]))
    assert sorted(held) == list(range(len(held)))
    for parts in held.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= 2048


def test_packing_plan_fills():
    r = np.random.default_rng(5)
    lengths = Counter(np.minimum(2048, r.geometric(1 / 500, 5000)).tolist())
    plan = packing.plan(lengths)
    assert Counter({k: sum(hi - lo for length, lo, hi, *_ in plan if length == k) for k in lengths}) == lengths
    sequences = max(first + (hi - lo) // run for _, lo, hi, run, first, _ in plan)
    assert sum(k * v for k, v in lengths.items()) / (2048 * sequences) > 0.98
    assert packing.plan({}) == []


def test_packing_empty(no_docs):
    assert rows(packing.pack(no_docs)) == []


# Near-duplicates.
def near_by_hand(pairs, percent):
    sets = defaultdict(set)
    for d, t in pairs:
        w = own_words(t, True)
        if d is not None:
            sets[d] |= {b" ".join(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({b" ".join(w)} if w else set())
    root = {d: d for d in sets}

    def find(x):
        return x if root[x] == x else find(root[x])

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {d: (len(sets[d]), find(d)) for d in ids}


@pytest.mark.parametrize("percent", [80, 85, 100])
def test_minhash(docs, percent):
    want = near_by_hand(corpus(), percent)
    got = rows(minhash.near_duplicates(docs, percent))
    assert len(got) == len(corpus())
    for d, n, component, kept in got:
        if d is None:
            assert component is None and kept
        else:
            assert (n, component, kept) == (*want[d], want[d][1] == d)


def chain_of(n, seed=9, step=13):
    """Near copies of near copies, whose ends are far apart."""
    base, out = words(200, seed), []
    for k in range(n):
        base = [*base]
        base[(k * step) % 200] = f"n{seed}x{k}"
        out.append(" ".join(base))
    return out


def test_minhash_chain_and_tiles(spark, monkeypatch):
    """Chains whose ends are far apart, in tiles of 7 classes and with hot ids salted."""
    monkeypatch.setattr(minhash, "TILE", 7)
    monkeypatch.setattr(minhash, "SALT_ROWS", 3)
    chain = [*enumerate(chain_of(40)), *enumerate(chain_of(25, 11, 7), 100)]
    want = near_by_hand(chain, 85)
    assert {d: (n, c) for d, n, c, _ in rows(minhash.near_duplicates(frame(spark, chain), 85))} == want


def test_minhash_across_components(spark):
    """Links between components under one key are found, those inside one are not, and a tile returns no more than span them."""
    chain = chain_of(30)
    docs = frame(spark, list(enumerate(chain)))
    classes = minhash.sketches(docs).withColumnsRenamed({"doc_id": "id"})
    members = spark.createDataFrame([(1, d, d // 10) for d in range(30)] + [(2, d, 7) for d in range(30)] + [(3, d, d // 10) for d in range(30)], "key long, id long, component long")
    got = [tuple(r) for r in minhash.across(docs, members, classes, 85).collect()]
    assert sorted(sorted((a // 10, b // 10)) for a, b in got) == [[0, 1], [1, 2]]


def test_minhash_finds_the_source_of_edited_copies(spark):
    """Copies that are like their source but not like one another, whatever its doc_id."""
    import random

    r, source, docs = random.Random(8), words(300, 77, 50_000), []
    for k in range(40):
        w = [*source]
        for at in r.sample(range(0, 300, 6), 4):
            w[at] = f"e{k}x{at}"
        docs.append((k, " ".join(w)))
    docs.append((99, " ".join(source)))
    want = near_by_hand(docs, 85)
    assert set(want[d][1] for d in want) == {0}
    assert {d: (n, c) for d, n, c, _ in rows(minhash.near_duplicates(frame(spark, docs), 85))} == want


def test_minhash_recall_on_planted_pairs(spark):
    """Of many pairs just over the threshold none is lost, and none under it is linked."""
    import random

    r, docs = random.Random(4), []
    for k in range(120):
        w = words(150, 3000 + k, 50_000)
        other = [*w]
        for at in r.sample(range(0, 150, 7), r.choice([1, 2, 3, 4])):
            other[at] = f"e{k}"
        docs += [(2 * k, " ".join(w)), (2 * k + 1, " ".join(other))]
    want = near_by_hand(docs, 85)
    assert {d: (n, c) for d, n, c, _ in rows(minhash.near_duplicates(frame(spark, docs), 85))} == want and len({c for _, c in want.values()}) < 240


def test_minhash_guarantee():
    """Signatures that differ in as many slots as promised share a key."""
    r = np.random.default_rng(1)
    slots = r.integers(0, 1 << 16, (1, minhash.CHUNKS * minhash.SLOTS)).astype(np.uint16)
    for _ in range(200):
        other = slots.copy()
        at = r.choice(slots.shape[1], minhash.RADIUS, replace=False)
        other[0, at] ^= 1
        a, b = minhash.index_keys(slots)[0], minhash.index_keys(other)[0]
        assert set(a.tolist()) & set(b.tolist())


def test_minhash_empty(no_docs):
    assert rows(minhash.near_duplicates(no_docs)) == []


def test_components(spark):
    edges = [(k, k + 1) for k in range(30)] + [(100, 101), (101, 100), (50, 50), (None, 3)]
    got = dict(rows(components.components(spark.createDataFrame(edges, "a long, b long"))))
    assert got == {k: 0 for k in range(31)} | {100: 100, 101: 100}


def test_components_of_stars_need_no_round(spark, monkeypatch):
    cuts, real = [], common.cut
    monkeypatch.setattr(common, "cut", lambda df: cuts.append(real(df)) or cuts[-1])
    got = dict(rows(components.components(spark.createDataFrame([(k, 0) for k in range(1, 30)] + [(41, 40)], "a long, b long"))))
    assert got == {k: 0 for k in range(30)} | {40: 40, 41: 40} and len(cuts) == 1


def test_estimates_do_not_grow_with_rounds(spark, docs):
    """Spark's estimate of a join is a product: rounds of joins must not raise it to powers that fill the driver."""

    def bits(df):
        return df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes().bit_length()

    assert bits(components.components(spark.createDataFrame([(k, k + 1) for k in range(30)], "a long, b long"))) < 100
    assert bits(minhash.near_duplicates(docs, 80)) < 400
    small = common.cut(spark.range(10).withColumn("word", F.lit("x")))
    assert rows(small.join(small.withColumnRenamed("id", "other"), F.col("id") == F.col("other")).select("id")) and small.columns == ["id", "word"] and not small.schema["id"].nullable


# Word windows.
def repeats_by_hand(pairs, width=13):
    first = {}
    for d, t in sorted((p for p in pairs if p[0] is not None), key=lambda p: p[0]):
        w = own_words(t)
        for i in range(len(w) - width + 1):
            first.setdefault(tuple(w[i : i + width]), d)
    out = []
    for d, t in pairs:
        w = own_words(t)
        gone = [False] * len(w)
        for i in range(len(w) - width + 1):
            if d is not None and first[tuple(w[i : i + width])] < d:
                gone[i : i + width] = [True] * width
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        out.append((d, len(w), sum(gone), hashlib.sha256(kept).hexdigest()))
    return Counter(out)


def test_substring(docs):
    got = substring.remove_repeats(docs).select("doc_id", "n_words", "n_removed", "kept_sha256")
    assert Counter(rows(got)) == repeats_by_hand(corpus())


def test_substring_beyond_broadcast(docs, monkeypatch):
    monkeypatch.setattr(common, "BROADCAST_ROWS", -1)
    got = substring.remove_repeats(docs).select("doc_id", "n_words", "n_removed", "kept_sha256")
    assert Counter(rows(got)) == repeats_by_hand(corpus())


def folders(spark):
    return [n for n in common.names(spark, common.shared_folder(spark)) if n.startswith("offmeter-")]


def test_substring_leaves_no_folder(spark, docs):
    before = folders(spark)
    substring.remove_repeats(docs).count()
    substring.rewrite(docs).count()
    assert folders(spark) == before


@pytest.mark.parametrize("own_texts", [True, False])
def test_fingerprint_index(spark, own_texts):
    """Batches of rising ids, merged by levels and compacted between, give what one batch gives."""
    pairs = sorted((p for p in corpus() if p[0] is not None), key=lambda p: p[0])
    index, got = substring.FingerprintIndex(spark, common.scratch(spark, "index"), buckets=16, store=None if own_texts else frame(spark, pairs)), Counter()
    runs = []
    for k, batch in enumerate((pairs[:5], pairs[5:9], pairs[9:15], pairs[15:])):
        got += Counter(rows(index.ingest(frame(spark, batch)).select("doc_id", "n_words", "n_removed", "kept_sha256")))
        runs.append(index.runs())
        if k == 2:
            index.compact()
    assert got == repeats_by_hand(pairs)
    assert runs == [[(0, 0)], [(0, 1)], [(0, 1), (2, 2)], [(0, 2), (3, 3)]]
    assert set(common.names(spark, index.path)) == {"run-000000-000002", "run-000003-000003"} | ({"texts"} if own_texts else set())
    common.delete(spark, index.path)


def test_index_grows_with_what_is_new(spark, monkeypatch):
    """A batch adds its own run: entries are linear in the batches, and a batch seen before adds none."""
    monkeypatch.setattr(substring, "FAN", 99)
    index = substring.FingerprintIndex(spark, common.scratch(spark, "index"), buckets=16)
    for k in range(4):
        index.find(frame(spark, [(100 * k + d, " ".join(words(300, 1000 + 100 * k + d, 50_000))) for d in range(5)]))
    index.find(frame(spark, [(900 + d, " ".join(words(300, 1000 + d, 50_000))) for d in range(5)]))
    index.find(frame(spark, [(950 + d, " ".join(words(300, 1000 + d, 50_000))) for d in range(5)]))

    def entries(kind, unpack):
        return [sum(len(unpack(bytes(r["data"]))[0]) for r in spark.read.parquet(f"{index._folder(k, k)}/{kind}").collect()) for k in range(6)]

    anchors, verified = entries("anchors", substring.unpack_run), entries("windows", substring.unpack_digests)
    assert len(index.runs()) == 6 and max(anchors[:4]) < 1.2 * min(anchors[:4]) and max(anchors[:4]) < 0.35 * 5 * 288
    assert anchors[4] == anchors[0] and anchors[5] == 0  # now held by several, then known
    assert verified[:4] == [0] * 4 and verified[4] == 5 * 288 and verified[5] == 0
    common.delete(spark, index.path)


def test_later_batches_with_smaller_ids(spark):
    """An earlier batch comes first whatever its doc_ids, and an unfinished run does not count."""
    one, two = [(10, " ".join(words(40, 1))), (11, " ".join(words(40, 2)))], [(1, " ".join(words(40, 1))), (11, " ".join(words(40, 3)))]
    index = substring.FingerprintIndex(spark, common.scratch(spark, "index"), buckets=16)
    first = {r["doc_id"]: r["n_removed"] for r in index.ingest(frame(spark, one)).collect()}
    frame(spark, []).select("doc_id").write.parquet(f"{index._folder(7, 7)}/anchors")
    second = {r["doc_id"]: r["n_removed"] for r in index.ingest(frame(spark, two)).collect()}
    assert first == {10: 0, 11: 0} and second == {1: 40, 11: 0} and index.runs() == [(0, 1)]
    common.delete(spark, index.path)


def test_batches_split_by_doc_id(spark, docs):
    found = [[r["doc_id"] for r in b.collect()] for b in substring.batches_of(substring._text(docs))]
    assert len(found) == substring.BATCHES and all(found) and sum(map(len, found)) == sum(d is not None for d, _ in corpus())
    assert all(max(a) < min(b) for a, b in zip(found, found[1:]))


def test_equal_hash_of_words_is_not_enough(spark, monkeypatch):
    """Words whose first hashes collide do not make windows equal: the second hash tells them apart."""
    real = common.word_hashes
    monkeypatch.setattr(common, "word_hashes", lambda parts, seed=0: real([p.replace(b"odd", b"even") for p in parts] if not seed else parts, seed))
    w = substring.Words([b" ".join([b"odd", *(b"w%d" % k for k in range(14))]), b" ".join([b"even", *(b"w%d" % k for k in range(14))])], 13)
    first, second = w.digests()
    assert first[0] == first[3] and second[0] != second[3] and second[1] == second[4]


def test_runs_stay_small_at_scale():
    """A run of three anchors, as chunks have them at a terabyte, takes no more than plain rows would."""
    r = np.random.default_rng(2)
    for n, most in ((100, 11), (3, 30)):
        data = substring.pack_run(np.sort(r.integers(0, 2**40, n, np.uint64)), np.ones(n, int), r.integers(10**9, 10**9 + 3000, n))
        assert len(data) <= most * n


def test_runs_round_trip():
    r = np.random.default_rng(2)
    h = np.sort(r.integers(0, 2**64, 1000, np.uint64))
    c, d, g = r.integers(1, 3, 1000), r.integers(-(2**40), 2**50, 1000), r.integers(0, 2**64, 1000, np.uint64)
    for a, b in zip(substring.unpack_run(substring.pack_run(h, c, d)), (h, c, d)):
        assert (a == b).all()
    for docs in (d, None):
        back = substring.unpack_digests(substring.pack_digests(h, g, docs))
        assert (back[0] == h).all() and (back[1] == g).all() and (back[2] is None if docs is None else (back[2] == d).all())


def test_substring_empty(no_docs):
    assert rows(substring.remove_repeats(no_docs)) == []


# Token counts.
@pytest.mark.parametrize("rule", tokencounts.RULES)
def test_token_counts(docs, rule):
    from tokenizers import Tokenizer

    own = Tokenizer.from_file(packing.vocabulary())
    total = defaultdict(int)
    for r in tokencounts.section_tokens(docs, rule).collect():
        total[r["doc_id"]] += r["n_tokens"]
    want = defaultdict(int)
    for d, t in corpus():
        want[d] += len(own.encode(t or "", add_special_tokens=False).ids)
    assert total == want


def test_token_boundaries():
    ends, starts = np.array([3, 8, 10]), np.array([0, 5, 6])  # the second token covers bytes 3..7 of sections 0, 1, 2
    assert tokencounts.attribute(ends, starts, 10, "first")[0].tolist() == [2, 0, 1]
    assert tokencounts.attribute(ends, starts, 10, "most")[0].tolist() == [2, 0, 1]
    assert tokencounts.attribute(np.array([1, 6]), np.array([0, 2]), 6, "most")[0].tolist() == [1, 1]
    with pytest.raises(ValueError):
        tokencounts.attribute(ends, starts, 10, "last")


# Ogg.
def test_checksum_bit_by_bit():
    def slow(data):
        crc = 0
        for byte in data:
            crc ^= byte << 24
            for _ in range(8):
                crc = (crc << 1 ^ (0x04C11DB7 if crc & 0x80000000 else 0)) & 0xFFFFFFFF
        return crc

    for data in (b"", b"\0", b"OggS", bytes(range(256)) * 3):
        assert ogg.checksum(data) == slow(data)


@pytest.mark.parametrize("size", [64, 255 * 16, 4096, 65_025, 65_088, 200_000])
def test_ogg_round_trip(size):
    data = np.random.default_rng(size).integers(0, 256, size, np.uint8).tobytes()
    media = ogg.mux(data, b"note")
    samples, note, rate, times = ogg.read_samples(media)
    assert (samples, note, rate) == (data, b"note", 8000) and times[-1][1] == size / 8000
    assert all(a[1] == pytest.approx(b[0]) for a, b in zip(times, times[1:]))
    for at in (5, 40, len(media) // 2, len(media) - 1):
        with pytest.raises(ValueError):
            ogg.read_samples(media[:at] + bytes([media[at] ^ 1]) + media[at + 1 :])
    with pytest.raises(ValueError):
        ogg.read_samples(media[:-10])


def test_ogg_packet_over_pages():
    big = bytes(range(256)) * 600  # one packet over three pages
    one = ogg.Stream(9)
    pages = one.put(big, 77) + one.flush(ogg.LAST)
    ((packet,),) = ogg.demux(pages).values()
    assert packet.data == big and packet.granule == 77


def test_ogg(docs):
    for r in ogg.read_media(ogg.to_media(docs)).collect():
        texts = [t for d, t in corpus() if d == r["doc_id"]]
        want = {ogg.padded((t or "").encode()): len((t or "").encode()) for t in texts}
        hit = [p for p in want if hashlib.sha256(p).hexdigest() == r["payload_sha256"]]
        assert len(hit) == 1 and r["payload_bytes"] == len(hit[0]) and r["n_bytes"] == want[hit[0]] and r["tail_crc32"] == zlib.crc32(hit[0][-64:])


# Benchmark items.
ITEMS = [(1, " ".join(words(25, 50))), (9, "solo"), (2, " ".join(words(12, 51))), (3, "four words, are here"), (4, None), (5, ""), (None, " ".join(words(30, 52))), (6, " ".join(words(25, 50)))]


def leaks():
    item = words(25, 50)
    edited = [*item]
    edited[1] = "edited"
    broken = item[:12] + ["odd", "words", "between"] + item[12:]
    return [(1, " ".join(words(80, 60) + item + words(90, 61))), (2, " ".join(words(50, 62) + edited)), (3, " ".join(w.upper() + "," for w in item)), (4, " ".join(words(300, 63))), (5, " ".join(broken)), (6, "Four words are HERE!"), (7, "and four words are here too"), (10, " ".join(words(40, 64)) + " Solo, end"), (11, "solo"), (12, "so lo"), (8, None), (9, ""), (None, " ".join(words(30, 52)))]


def leaks_by_hand(docs, items):
    sh = lambda w: [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    parts = [(i, decontam.item_words((t or "").encode())) for i, t in items]
    df, out = Counter(s for _, w in parts for s in set(sh(w))), set()
    weight = lambda s: 1 + np.log(len(items) / df[s]) if s in df else 1 + np.log(len(items))
    for d, t in docs:
        w = decontam.item_words((t or "").encode())
        for i, p in parts:
            if 0 < len(p) < 5 and any(w[k : k + len(p)] == p for k in range(len(w))):
                out.add((d, i))
            b, s = set(sh(p)), sh(w)
            for k in range(len(s) - (len(p) - 4) + 1) if b else ():
                a = set(s[k : k + len(p) - 4])
                if a & b and sum(map(weight, a & b)) >= 0.8 * sum(map(weight, a | b)):
                    out.add((d, i))
    return out


@pytest.mark.parametrize("size", [4096, 3])
def test_decontamination(spark, monkeypatch, size):
    monkeypatch.setattr(decontam, "SLICE", size)
    items = spark.createDataFrame(ITEMS, "item_id long, text string")
    got = {tuple(r[:2]) for r in rows(decontam.contaminated(frame(spark, leaks()), items))}
    assert got == leaks_by_hand(leaks(), ITEMS) and {(1, 1), (1, 6), (2, 1), (3, 1), (6, 3), (7, 3), (10, 9), (11, 9), (None, None)} <= got and not {d for d, _ in got} & {4, 8, 9}


def test_fingerprints_within_the_radius_meet():
    """Whatever bits differ, as many as promised; and of random pairs few meet."""
    r = np.random.default_rng(3)
    texts = [" ".join(words(20, 700 + k, 100_000)).encode() for k in range(300)]
    items = decontam.Benchmark(list(range(300)), texts)
    items.lengths[:] = 20
    for _ in range(100):
        k = int(r.integers(300))
        bits = np.unpackbits(items.prints[k : k + 1].view(np.uint8))
        bits[r.choice(decontam.BITS, decontam.RADIUS, replace=False)] ^= 1
        rows_, found = items.meeting(np.packbits(bits).view(np.uint16)[None], 20)
        assert k in found.tolist() and len(found) < 30


def kindred():
    """Items that share stretches of words, and documents with copies of them edited to similarities about 0.8."""
    import random

    r = random.Random(5)
    shared = [words(12, 80 + k) for k in range(3)]
    items = [(k, " ".join(r.choice(shared) + words(r.randrange(14, 22), 90 + k) + r.choice(shared))) for k in range(24)]
    docs = []
    for d in range(120):
        w = items[d % 24][1].split()
        at = r.choice([1, 2, 3, len(w) - 2, len(w) - 3, len(w) - 4])
        docs.append((d, " ".join(words(20, 200 + d) + w[:at] + ["edited"] + w[at + 1 :] + words(20, 400 + d))))
    return docs, items


@pytest.mark.parametrize("size", [4096, 5])
def test_decontamination_slices(spark, monkeypatch, size):
    """Weights are of the whole benchmark, whatever the slices."""
    monkeypatch.setattr(decontam, "SLICE", size)
    docs, items = kindred()
    for d, i in ((docs, items), (leaks(), ITEMS)):
        got = [tuple(r[:2]) for r in rows(decontam.contaminated(frame(spark, d), spark.createDataFrame(i, "item_id long, text string")))]
        assert sorted(got, key=str) == sorted(leaks_by_hand(d, i), key=str) and got


def test_decontamination_shorter_document(spark):
    """A document that is an item without its last words is compared as a whole."""
    w = words(50, 50, 4000)
    docs = [(1, " ".join(w[:49])), (2, " ".join(w[:48])), (3, " ".join(w[:30])), (4, " ".join(w[:4]))]
    got = rows(decontam.contaminated(frame(spark, docs), spark.createDataFrame([(7, " ".join(w)), (8, " ".join(words(50, 51, 4000)))], "item_id long, text string")))
    assert sorted(got) == [(1, 7, pytest.approx(45 / 46), 0), (2, 7, pytest.approx(44 / 46), 0)]


def test_decontamination_in_parts(spark, monkeypatch):
    """A long stretch of windows that all hold shingles of an item, in parts of four windows."""
    monkeypatch.setattr(decontam, "PART", 4)
    loop = words(7, 55)
    docs = [(1, " ".join(loop * 40)), (2, " ".join(words(20, 56) + loop * 5 + words(400, 57) + (loop * 3)[:18]))]
    items = [(5, " ".join((loop * 3)[:18])), (6, " ".join((loop * 4)[2:25]))]
    got = {tuple(r[:2]) for r in rows(decontam.contaminated(frame(spark, docs), spark.createDataFrame(items, "item_id long, text string")))}
    assert got == leaks_by_hand(docs, items) and got


def test_decontamination_empty(spark, no_docs):
    items, none = spark.createDataFrame(ITEMS, "item_id long, text string"), spark.createDataFrame([], "item_id long, text string")
    assert rows(decontam.contaminated(no_docs, items)) == [] and rows(decontam.contaminated(frame(spark, leaks()), none)) == []


# Byte strings.
def bytes_by_hand(pairs, width=200):
    seen = Counter()
    for _, t in pairs:
        data = (t or "").encode()
        seen.update(data[i : i + width] for i in range(len(data) - width + 1))
    out = []
    for d, t in pairs:
        data = (t or "").encode()
        gone = bytearray(len(data))
        for i in range(len(data) - width + 1):
            if seen[data[i : i + width]] > 1:
                gone[i : i + width] = b"\1" * width
        kept = bytes(b for b, g in zip(data, gone) if not g)
        out.append((d, len(data), sum(gone), sum(g and (not k or not gone[k - 1]) for k, g in enumerate(gone)), hashlib.sha256(kept).hexdigest()))
    return Counter(out)


def test_suffix_dedup(docs):
    pairs = corpus()
    got = suffixdedup.remove_repeats(docs).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert Counter(rows(got)) == bytes_by_hand(pairs)


def passages(seed=3):
    """A passage among ever other neighbours, cut and shifted copies of it, and texts of one letter."""
    import random

    r, base = random.Random(seed), " ".join(words(60, 31, 5000))
    texts = [" ".join(words(r.randrange(0, 30), 500 + k, 9000)) + base[r.choice([0, 0, 0, 37, 90]) :][: r.choice([10**6, 10**6, 260, 201, 199])] + " ".join(words(r.randrange(0, 30), 900 + k, 9000)) for k in range(60)]
    return list(enumerate([*texts, "a" * 700, "a" * 450, "ab" * 300, "b" + "ab" * 120]))


@pytest.mark.parametrize("chunks", [1, 10**9])
def test_suffix_dedup_with_hot_anchors(spark, monkeypatch, chunks):
    """Split or whole, the pieces of an anchor give the same bytes."""
    monkeypatch.setattr(suffixdedup, "HOT_CHUNKS", chunks)
    monkeypatch.setattr(suffixdedup, "CHUNK_BYTES", 3000)
    got = suffixdedup.remove_repeats(frame(spark, passages())).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert Counter(rows(got)) == bytes_by_hand(passages())


def test_windows_meet_in_a_step():
    """Two stretches that share a window have it under one key, whatever their ends."""
    import random

    r = random.Random(2)
    for _ in range(200):
        gram, same = bytes(r.randrange(97, 123) for _ in range(suffixdedup.GRAM)), r.randrange(suffixdedup.SPAN)
        left, right = bytes(r.randrange(97, 123) for _ in range(same)), bytes(r.randrange(97, 123) for _ in range(suffixdedup.SPAN - 1 - same))
        keys = []
        for side in (b"A", b"B"):
            before, after = side * r.randrange(0, suffixdedup.SPAN - same), side * r.randrange(0, same + 1)
            data = before + left + gram + right + after
            place = len(before) + same
            keys.append({(k, p[n : n + suffixdedup.WIDTH]) for k, a, p in suffixdedup.sub_pieces(data, 7, 0, len(data) - suffixdedup.WIDTH, place) for n in range(len(p) - suffixdedup.WIDTH + 1)})
            assert {w for _, w in keys[-1]} == {data[n : n + suffixdedup.WIDTH] for n in range(len(data) - suffixdedup.WIDTH + 1)}
        assert keys[0] & keys[1]


def test_long_texts_in_parts():
    """Windows of a text cut in parts are those of the whole."""
    data = " ".join(words(3000, 12, 800)).encode()
    covered = lambda found: {(int(h), w) for h, a, b, p in zip(*found) for w in range(a, b + 1)}
    assert covered(suffixdedup.stretches(data, 1000)) == covered(suffixdedup.stretches(data))


def test_rows_whose_names_collide(spark, monkeypatch):
    """Different rows of one hashed name are told apart; equal rows keep one."""
    monkeypatch.setattr(suffixdedup, "_first_name", lambda: F.lit(5).cast("long"))
    docs = passages()[:12] + passages()[:2]
    names = {(r["doc_id"], r["text"]): r["row"] for r in suffixdedup._keyed(frame(spark, docs)).collect()}
    assert len(set(names.values())) == 12
    got = suffixdedup.remove_repeats(frame(spark, docs)).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert Counter(rows(got)) == bytes_by_hand(docs)


def test_suffix_dedup_empty(no_docs):
    assert rows(suffixdedup.remove_repeats(no_docs)) == []


@pytest.mark.parametrize("budget, block", [(16, 8), (300, 1 << 18), (1 << 20, 64), (1 << 20, 1 << 18)])
def test_induced_sort(monkeypatch, budget, block):
    """Order and common prefixes of random pieces, with arrays and queues on disk and in memory, in small blocks and large."""
    import random

    monkeypatch.setattr(inducedsort, "BLOCK", block)
    r = random.Random(budget + block)
    for _ in range(40):
        alphabet = r.choice([1, 2, 26])
        pieces = [bytes(97 + r.randrange(alphabet) for _ in range(r.randint(1, r.choice([5, 60, 400])))) for _ in range(r.randint(1, 5))]
        pieces.append(pieces[0] + pieces[-1])
        text, starts = [], []
        for p in pieces:
            starts.append(len(text))
            text += [b + 2 for b in p] + [1]
        starts.append(len(text))
        text.append(0)
        got = [(starts[a] + b, c) for x in inducedsort.sort_pieces(pieces, budget) for a, b, c in zip(*(y.tolist() for y in x))]
        assert sorted(g for g, _ in got) == list(range(len(text)))
        keys = [text[g : g + 200] for g, _ in got]
        assert keys == sorted(keys, reverse=True)
        for (_, common_), a, b in zip(got[1:], keys, keys[1:]):
            assert common_ == next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))


def test_doubling_by_hand(monkeypatch, tmp_path):
    monkeypatch.setattr(inducedsort, "BLOCK", 16)
    r = np.random.default_rng(3)
    for n in (2, 30, 300):
        names = np.append(np.unique(r.integers(0, max(2, n // 4), n - 1), return_inverse=True)[1] + 1, 0)
        for budget in (4, 10**6):
            order = inducedsort.doubled(names, inducedsort.Folder(str(tmp_path), budget))
            want = sorted(range(n), key=lambda i: names[i : i + 128].tolist())
            assert [names[i : i + 128].tolist() for i in order] == [names[i : i + 128].tolist() for i in want] and sorted(order.tolist()) == list(range(n))


def test_sorting_far_larger_than_memory(monkeypatch):
    """A shard is sorted in an eighth of the memory that its arrays would take."""
    import random
    import tracemalloc

    monkeypatch.setattr(inducedsort, "BLOCK", 4096)
    r, spilled = random.Random(5), []
    real = inducedsort.DiskQueues._spill
    monkeypatch.setattr(inducedsort.DiskQueues, "_spill", lambda self, char: (spilled.append(int(self.counts[char])), real(self, char)))
    pieces = [" ".join(words(400, 40 + k, 3000)).encode() for k in range(300)]
    total = sum(map(len, pieces))
    tracemalloc.start()
    count = sum(len(x[0]) for x in inducedsort.sort_pieces(pieces, 8192))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    in_memory = total * (2 + 1 + 1 + 8 + 16 + 8)  # text, types, runs, words to compare, waiting L tuples, places and names
    assert count == total + len(pieces) + 1 and sum(spilled) > total // 2 and peak < in_memory / 8


# Toxicity.
def test_toxicity_learns(spark):
    docs, labels = (common.table(spark, SMALL.replace("0.001", "0.1"), n) for n in ("documents", "labels"))
    got = toxicity.score(docs, toxicity.train(docs, labels, ~toxicity.held_out())).withColumn("held", toxicity.held_out()).join(labels, "doc_id")
    hit = (F.col("score") >= 0.3) & (F.col("toxic") == 1)
    r = got.where("held").agg(F.avg((((F.col("score") >= 0.3).cast("int")) == F.col("toxic")).cast("int")).alias("right"), F.count_if(hit).alias("hit"), F.count_if(F.col("toxic") == 1).alias("toxic"), F.min("score").alias("low"), F.max("score").alias("high")).first()
    assert r["right"] > 0.97 and r["hit"] / r["toxic"] > 0.9 and 0 <= r["low"] <= r["high"] <= 1


def tfidf_by_hand(docs, labels, learn):
    """For each text its cosines with every example, from plain dictionaries over all terms."""
    import math

    def counts(text):
        c = Counter(t for w in toxicity.plain_words(text or "") for t in toxicity.terms_of(w))
        return c + Counter({t + b"*%d" % n: 1 for t, x in c.items() for n in toxicity.REPEATS if x >= n})

    every = [(d, t or "", counts(t)) for d, t in docs]
    marks = {d: y for d, y in labels if learn(d)}
    seen, examples = set(), []
    for d, t, c in sorted((x for x in every if x[0] in marks), key=lambda x: x[0]):
        key = (tuple(toxicity.plain_words(t)), marks[d])
        if key not in seen:
            seen.add(key)
            examples.append((d, marks[d], c))
    df, n1 = Counter(t for _, _, c in every for t in c), sum(y for _, y, _ in examples)
    n0 = len(examples) - n1
    rate, ones, zeros = n1 / len(examples), Counter(t for _, y, c in examples if y for t in c), Counter(t for _, y, c in examples if not y for t in c)
    weight = {t: (math.log((1 + len(every)) / (1 + df[t])) + 1) * abs(math.log((ones[t] + rate) / (n1 + 1)) - math.log((zeros[t] + 1 - rate) / (n0 + 1))) for t in {*ones, *zeros}}

    def unit(c):
        q = {t: (1 + math.log(x)) * weight[t] for t, x in c.items() if t in weight}
        norm = math.sqrt(sum(x * x for x in q.values())) or 1.0
        return {t: x / norm for t, x in q.items()}

    vectors = [(d, unit(c)) for d, _, c in examples]
    return {d: {e: sum(x * v.get(t, 0.0) for t, x in q.items()) for e, v in vectors} for d, _, c in every for q in [unit(c)]}


def test_toxicity_neighbours_by_hand(spark):
    """On the smallest tables the neighbours of every document are the nearest of all examples over all terms."""
    docs, labels = common.table(spark, SMALL, "documents"), common.table(spark, SMALL, "labels")
    pairs, marks = [(r["doc_id"], r["text"]) for r in docs.collect()], [(r["doc_id"], r["toxic"]) for r in labels.collect()]
    learn = lambda d: zlib.crc32(str(d).encode()) % 4 != 2
    want = tfidf_by_hand(pairs, marks, learn)
    got = toxicity.score(docs, toxicity.train(docs, labels, ~toxicity.held_out())).collect()
    assert len(got) == len(pairs)
    for r in got:
        best = sorted((c for c in want[r["doc_id"]].values() if c > 1e-6), reverse=True)[: toxicity.K]
        assert r["cosines"][: len(best)] == pytest.approx(best, abs=1e-4)
        assert all(want[r["doc_id"]][e] == pytest.approx(c, abs=1e-4) for e, c in zip(r["evidence"], r["cosines"]))
        assert bool(r["evidence"]) >= any(c > 1e-6 for c in want[r["doc_id"]].values())


def test_terms_by_hand(monkeypatch):
    """Hashed terms and counts against strings, in one part and in many."""
    for part in (1 << 20, 64):
        monkeypatch.setattr(toxicity, "_PART", part)
        for t in ["", "!", "one", "Straße, straße! ein Straßenbahn", " ".join(words(900, 5, 60)), "x" * 50 + " " + "y" * 63 + " end", *(t or "" for _, t in corpus()[:6])]:
            c = Counter(x for w in toxicity.plain_words(t) for x in toxicity.terms_of(w))
            want = sorted(c.values()) + [1] * sum(x >= n for x in c.values() for n in toxicity.REPEATS)
            terms, counts = toxicity.terms_and_counts(t)
            assert sorted(counts.tolist()) == sorted(want) and (np.diff(terms.astype(object)) > 0).all()


def random_index(n=700, pool=300, seed=4):
    r = np.random.default_rng(seed)
    common_ = np.minimum(r.geometric(0.02, (n, 12)), pool)
    vectors = [(k, int(r.random() < 0.4), t, r.integers(1, 4, len(t))) for k in range(n) for t in [np.unique(common_[k][: r.integers(1, 12)]).astype(np.uint64)]]
    return vectors, toxicity.build(vectors, 1000, r.integers(1, 900, len(toxicity.vocabulary(vectors))).astype(float)), r


@pytest.mark.parametrize("sparse", [10, 10**9])
def test_block_max_is_exact(monkeypatch, sparse):
    """With and without rows for common terms, and whatever one example is left out."""
    monkeypatch.setattr(toxicity, "SPARSE", sparse)
    vectors, index, r = random_index()
    assert len(index.dense) and (sparse == 10**9 or len(index.value))
    whole = np.zeros((len(index.labels), len(index.terms)), np.float32)
    whole[:, index.row >= 0] = index.dense.T
    term = np.repeat(np.arange(len(index.terms)), np.diff(index.postings[index.entries]))
    whole[index.example, term] = index.value
    for k in range(120):
        at, q = index.query(vectors[k][2], vectors[k][3])
        every = whole[:, at] @ q
        out = -1 if k % 2 else k
        if out >= 0:
            every[out] = 0
        want = [x for x in np.lexsort((np.arange(len(every)), -every))[: toxicity.K] if every[x] > 0]
        near, cosines = index.nearest(at, q, without=out)
        assert len(near) == len(want) and np.allclose(cosines, every[want], atol=1e-5) and out not in near


def test_toxicity_search_reads_little(monkeypatch):
    """A search that opens every block reads its postings by term, and bounds of some terms only; its neighbours stay exact."""
    r = np.random.default_rng(6)
    vectors = [(k, k % 2, np.unique(r.integers(0, 6000, 80)).astype(np.uint64)) for k in range(600)]
    vectors = [(*v, np.ones(len(v[2]), np.int64)) for v in vectors]
    index = toxicity.build(vectors, 1000, r.integers(1, 900, len(toxicity.vocabulary(vectors))).astype(float))
    assert not len(index.dense) and len(index.labels) > toxicity.BLOCK * 4
    whole = np.zeros((len(index.labels), len(index.terms)))
    whole[index.example, np.repeat(np.arange(len(index.terms)), np.diff(index.postings[index.entries]))] = index.value
    spread, ranges = toxicity._spread, []
    monkeypatch.setattr(toxicity, "_spread", lambda starts, lengths: ranges.append(len(starts)) or spread(starts, lengths))
    for _, _, terms, counts in vectors[:50]:
        at, q = index.query(terms, counts)
        ranges.clear()
        near, cosines = index.nearest(at, q)
        every = whole[:, at] @ q
        assert sum(ranges) < 2 * len(at)
        assert np.allclose(cosines, np.sort(every)[::-1][: toxicity.K], atol=1e-5) and np.allclose(every[near], cosines, atol=1e-5)


def test_toxicity_edges(spark, docs, no_docs):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    odd = spark.createDataFrame([(1, None, None), (None, 1, 1), (4, 0, 1), (4, 0, 0), (999, 1, 1)], "doc_id long, quality int, toxic int")
    for labels in (none, odd):
        got = rows(toxicity.score(docs, toxicity.train(docs, labels)))
        assert len(got) == len(corpus()) and all(0 <= x[1] <= 1 for x in got)
    assert rows(toxicity.score(no_docs, toxicity.train(no_docs, odd))) == []


def test_toxicity_copies(spark):
    """Only rows of the same words in the same order are copies, and only with the same label."""
    shared = words(300, 70, 5000)
    texts = {k: " ".join([*shared, *words(60, 71 + k, 9000)]) for k in range(1, 9)}  # common least word hashes, word sets far from equal
    texts |= {9: "Some text, here", 10: "some TEXT here", 11: "some text here", 12: "here some text", 13: "", 14: "!"}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    labels = spark.createDataFrame([(k, int(k in (2, 3, 11))) for k in texts], "doc_id long, toxic int")
    got = [(r["doc_id"], r["toxic"]) for r in toxicity._examples(docs, labels, F.lit(True), 100).collect()]
    assert sorted(got) == sorted([*((k, int(k in (2, 3))) for k in range(1, 9)), (9, 0), (11, 1), (12, 0), (13, 0)])


# Main text.
def test_html_learned():
    model, exact = htmltext.default_model(), 0
    pages = htmltext.labelled_pages(80, seed=1234)
    for page in pages:
        nodes = htmltext.parse(page)
        htmltext.label_nodes(nodes)
        want = "\n".join(n.text for n in nodes if n.tag == "#" and n.label)
        exact += model.extract(re.sub(r' data-y="\d"', "", page)) == want
    assert exact >= 76


def article_by_hand(page):
    """What the given tables' pages call their article, by patterns alone."""
    import html

    inner = re.search(r"<article>(.*?)(?:</article>|$)", re.sub(r"<(script|style)\b.*?</\1>|<!--.*?-->", "", page or "", flags=re.S), re.S)
    blocks = re.split(r"</?(?:h[1-6]|p|ul|ol|li|div|blockquote|section|table|tr|td|th|pre)\b[^>]*>", inner[1]) if inner else []
    texts = [" ".join(html.unescape(re.sub(r"</?(?:b|i|a|em|strong|span)\b[^>]*>", "", re.sub(r"<br\s*/?>", "\n", b))).split()) for b in blocks]
    return "\n".join(t for t in texts if t)


def test_html_on_the_given_pages(spark):
    """Every page of the tables against an extractor that looks for the article tag."""
    pages = common.table(spark, SMALL.replace("0.001", "0.01"), "pages")
    html = {r["page_id"]: r["html"] for r in pages.collect()}
    got = {r["page_id"]: (r["text"], r["n_chars"]) for r in htmltext.extract_text(pages).collect()}
    want = {k: article_by_hand(v) for k, v in html.items()}
    assert len(got) == len(html) and [k for k in want if got[k] != (want[k], len(want[k]))] == []


def test_html_marginals_by_enumeration():
    """Messages on a tree against the sum over all labellings."""
    from itertools import product

    model = htmltext.default_model()
    nodes = htmltext.parse("<body><nav><a href=x>one</a></nav><article><p>Some words, here.</p><p>More of them</p></article></body>")
    import math

    weight, total, share = [], 0.0, [0.0] * len(nodes)
    own = [math.exp(sum(model.node.get(k, 0.0) for k in htmltext.seen(n))) for n in nodes]
    for labels in product((0, 1), repeat=len(nodes)):
        w = 1.0
        for k, n in enumerate(nodes):
            w *= own[k] if labels[k] else 1.0
            if n.parent is not None:
                w *= model.edge.get(htmltext.edge(n), model.unknown)[labels[nodes.index(n.parent)]][labels[k]]
        total += w
        share = [s + w * x for s, x in zip(share, labels)]
        weight.append(w)
    assert model.marginals(nodes) == pytest.approx([s / total for s in share])


@pytest.mark.parametrize("page, blocks", [
    ("", []), ("no markup at all", ["no markup at all"]), ("<p>a<b>b</b>c<br>d&amp;&nbsp;e", ["abc d& e"]), ("<ul><li>one<li>two</ul>x", ["one", "two", "x"]),
    ("<p>1 < 2 and 3 > 2</p>", ["1 < 2 and 3 > 2"]), ("<p>open <a href='x", ["open"]), ("<script>var t='</p>';</script><p>x</p><!-- y --><style>p{}</style>", ["x"]), ("<div>a<div>b</div>c</div>", ["a", "b", "c"]), ("<table><tr><td>a<td>b<tr><td>c</table>", ["a", "b", "c"]),
])
def test_html_parse(page, blocks):
    assert [n.text for n in htmltext.parse(page) if n.tag == "#"] == blocks


def test_html_edges(spark):
    pages = spark.createDataFrame([(1, "u", None, "x"), (None, None, "<p>" * 3000, "y"), (2, "u", "", "z")], "page_id long, url string, html string, text string")
    assert sorted(rows(htmltext.extract_text(pages)), key=str) == sorted([(1, "u", "", 0), (None, None, "", 0), (2, "u", "", 0)], key=str)
    assert rows(htmltext.extract_text(pages.limit(0))) == []
