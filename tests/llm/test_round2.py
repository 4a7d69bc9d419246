"""Small cases that failed before round 2."""

import numpy as np

from nnhash.llm import toxicity


def test_every_labelled_row_is_learned_from(spark):
    """More rows than are fitted in one place: each bad word stands in a few rows only, and all of them are known after."""
    r = np.random.Generator(np.random.PCG64(2))
    plain = [f"plain{i}" for i in range(60)]
    rows = []
    for i in range(1200):
        words = [plain[j] for j in r.integers(0, 60, 12)]
        if i % 3 == 0:
            words[5] = f"slur{i // 3 % 40}"
        rows.append((i, " ".join(words), "en", int(i % 3 == 0)))
    docs = spark.createDataFrame([x[:3] for x in rows], "doc_id long, text string, lang string").cache()
    labels = spark.createDataFrame([(x[0], x[3]) for x in rows], "doc_id long, toxic int")
    got = toxicity.score(docs, toxicity.train(docs, labels, bound=100)).select("doc_id", "predicted").collect()
    assert np.mean([x["predicted"] == rows[x["doc_id"]][3] for x in got]) > 0.95


def test_a_common_label_is_not_sampled(spark, monkeypatch):
    """Twenty rows of one label and eighty of the other: all hundred are fitted or calibrated on (before, seventy)."""
    seen = []
    monkeypatch.setattr(toxicity.ConvNet, "fit", lambda self, texts, labels, **_: seen.append(len(texts)))
    monkeypatch.setattr(toxicity.ConvNet, "calibrate", lambda self, logits, labels, langs: seen.append(len(logits)))
    docs = spark.createDataFrame([(i, f"text {i}", "en") for i in range(120)], "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(i, int(i < 20)) for i in range(100)], "doc_id long, toxic int")
    toxicity.train(docs, labels, bound=100)
    assert sum(seen) == 100
