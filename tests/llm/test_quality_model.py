"""The likelihood ratio of op9 with its production rules."""

import random

import pytest

DOC = "doc_id long, text string"


def _text(rnd, words, n):
    return " ".join(rnd.choice(words) for _ in range(n))


@pytest.fixture(scope="module")
def mixed(spark):
    """Clean text, some with odd parts; junk of other words and of both; trusted documents that fail the base rules."""
    rnd = random.Random(3)
    clean, junk = [f"w{k}" for k in range(400)], [f"j{k}" for k in range(60)]
    rows = [(i, _text(rnd, clean, 60)) for i in range(400)]
    rows += [(1000 + i, _text(rnd, junk, 60)) for i in range(60)] + [(2000 + i, _text(rnd, clean + junk * 6, 60)) for i in range(60)]
    rows += [(3000 + i, _text(rnd, junk[:3], 5)) for i in range(20)]
    labels = [(i, 1) for i in range(300)] + [(3000 + i, 1) for i in range(20)] + [(1000 + i, 0) for i in range(30)]
    return spark.createDataFrame(rows, DOC), spark.createDataFrame(labels, "doc_id long, quality int")


def test_trusted_documents_that_fail_the_base_rules_do_not_place_the_threshold(mixed):
    from sieverank.llm.quality import quality

    got = {r.doc_id: r for r in quality(*mixed).collect()}
    assert not any(r.kept for i, r in got.items() if 1000 <= i < 3000)
    assert sum(got[i].kept for i in range(400)) >= 396
    assert all(got[3000 + i].base_failed for i in range(20))


def test_buckets_grow_with_the_distinct_grams(spark, mixed):
    from sieverank.llm.quality import Rules, _model, distinct_grams

    rnd, sizes = random.Random(7), []
    for n in (40, 4000):
        texts = [_text(rnd, [f"v{k}" for k in range(n)], 300) for _ in range(n)]
        exact = {w for t in texts for w in t.split()} | {p for t in texts for p in zip(t.split(), t.split()[1:])}
        table = spark.createDataFrame(list(enumerate(texts)), DOC)
        assert abs(distinct_grams(table.select("text")) / len(exact) - 1) < 0.06
        weights, _ = _model(table, mixed[1].limit(0), Rules())
        assert len(exact) / 1.06 <= 16 * weights.buckets < 2.12 * len(exact)
        sizes.append(weights.buckets)
    assert sizes[1] > 1 << 15 and sizes[0] < 1 << 9


def test_weights_are_the_log_ratio_of_all_counts(spark):
    import numpy as np
    import pyarrow as pa

    from sieverank.llm import kernel, quality

    rnd = random.Random(9)
    texts = [_text(rnd, [f"g{k}" for k in range(90)], 50) for _ in range(80)] + [None, ""]
    table = spark.createDataFrame(list(enumerate(texts)), DOC).repartition(5)
    labels = spark.createDataFrame([(i, 1) for i in range(40)] + [(3, 0)], "doc_id long, quality int")
    weights, _ = quality._model(table, labels, quality.Rules(buckets=1024))
    hashed = table.select("doc_id", quality._hashed()).toPandas().set_index("doc_id")["hashed"]
    target = sorted((i for i in range(40) if i != 3), key=lambda i: hashed[i])[::2]
    counts = np.ones((2, 1024))
    for i, t in enumerate(texts):
        words = kernel.Words(*kernel.utf8(pa.array([t or ""])))
        bucket, _ = quality._buckets(words, words.hashes(), 1024)
        for k in (0, 1) if i in target else (0,):
            np.add.at(counts[k], bucket, 1)
    logs = np.log(counts / counts.sum(axis=1, keepdims=True))
    assert np.allclose(weights.mapped() + weights.shift, logs[1] - logs[0], atol=1e-5)
