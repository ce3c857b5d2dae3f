"""Each stage keeps the documents' columns and does on its input what its operator says."""

from collections import Counter

import corpus_pipeline

from offmeter.llm import common, decontam, minhash, packing, substring, toxicity

from ..conftest import SMALL
from .conftest import corpus, frame
from .test_operators import near_by_hand, own_words, repeats_by_hand


def test_stages_on_awkward_rows(spark, docs):
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SMALL)
        assert out.schema == docs.schema or out.columns == docs.columns, name
        out.count()
        assert stage(spark, frame(spark, []), SMALL).count() == 0, name


def test_packing_stage_on_awkward_rows(spark, docs):
    name, stage = corpus_pipeline.STAGES[-1]
    packed = stage(spark, docs, SMALL)
    assert name == "packing" and packed.select("doc_id").distinct().count() == len({d for d, _ in corpus()})
    assert stage(spark, frame(spark, []), SMALL).count() == 0


def test_near_dedup_stage(spark, docs):
    want = near_by_hand(corpus(), 80)
    left = [r["doc_id"] for r in minhash.stage(spark, docs, SMALL).collect()]
    assert Counter(left) == Counter([d for d, (_, c) in want.items() if c == d] + [None, None])


def test_substring_stage(spark, docs):
    lost = {d for d, _, n, _ in repeats_by_hand(corpus()) if n}
    for r in substring.stage(spark, docs, SMALL).collect():
        texts = [t for d, t in corpus() if d == r["doc_id"]]
        if r["doc_id"] in lost:
            assert len(own_words(r["text"])) < max(len(own_words(t)) for t in texts) and r["n_chars"] == len(r["text"])
        else:
            assert r["text"] in texts


def test_filters(spark):
    docs = common.table(spark, SMALL, "documents")
    bad = {r["doc_id"] for r in decontam.contaminated(docs, common.table(spark, SMALL, "benchmark")).collect()}
    assert bad and {r["doc_id"] for r in decontam.stage(spark, docs, SMALL).collect()} == {r["doc_id"] for r in docs.collect()} - bad
    scores = toxicity.score(docs, toxicity.train(docs, common.table(spark, SMALL, "labels"), ~toxicity.held_out()))
    assert {r["doc_id"] for r in toxicity.stage(spark, docs, SMALL).collect()} == {r["doc_id"] for r in scores.where(f"score < {toxicity.THRESHOLD}").collect()}


def test_run(spark):
    out = corpus_pipeline.run(spark, SMALL)
    assert out.columns == packing.pack(common.table(spark, SMALL, "documents")).columns and out.count() > 100
