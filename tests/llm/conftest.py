import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept boolean, component_id long, score double, shard long, gone_id long, row long"


def words(n, seed, pool=400):
    import random

    r = random.Random(seed)
    return [f"w{r.randrange(pool)}" for _ in range(n)]


def corpus():
    """(doc_id, text): copies, near copies, shared passages, edges, a very long text, nulls."""
    base, other, passage = words(120, 1), words(150, 2), words(40, 3)
    near = [*base]
    near[60] = "changed"
    texts = {
        1: " ".join(base), 2: " ".join(near), 3: " ".join(base), 4: " ".join(other), 5: " ".join(other[:70] + passage + other[70:]),
        6: " ".join(words(60, 4) + passage), 7: "", 8: None, 9: "one", 10: "one", 11: "four words are here", 12: "FOUR words are HERE",
        13: "\t\n ", 14: " ".join(words(30_000, 5, 9000)), 15: "é" * 5000, 16: " ".join(["spam"] * 400), 17: " ".join(["spam"] * 380), 18: "a\x00b \x1c x", 19: "<|endoftext|> end",
    }
    rows = [(k, t) for k, t in texts.items()]
    return [*rows, (None, " ".join(base)), (None, None), (4, " ".join(other)), (20, "five words in this text")]


def frame(spark, rows):
    return spark.createDataFrame([(d, t, None, None, None if t is None else len(t), None, None, None, None, None, None) for d, t in rows], SCHEMA)


@pytest.fixture(scope="session")
def docs(spark):
    return frame(spark, corpus())


@pytest.fixture(scope="session")
def no_docs(spark):
    return frame(spark, [])
