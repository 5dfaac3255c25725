"""The character bound of the fit leaves out only what does not fit."""

from __future__ import annotations

from pyspark.sql import functions as F

from cohesion.llm import toxicity


def fitted(spark, monkeypatch, texts):
    seen = {}
    monkeypatch.setattr(toxicity, "train", lambda t, labels: seen.update(zip(t, labels)))
    toxicity.fit(spark.createDataFrame(texts, "id long, text string, label int"), max_chars=100)
    return seen


def test_one_long_text_does_not_empty_a_label(spark, monkeypatch):
    order = [r.id for r in spark.range(1, 7).orderBy(F.xxhash64("id"), "id").collect()]
    texts = [(i, ("x" * 500 if i == order[0] else f"toxic {i}"), 1) for i in order]
    assert fitted(spark, monkeypatch, texts) == {f"toxic {i}": 1 for i in order[1:]}
    assert fitted(spark, monkeypatch, texts[:1]) == {"x" * 100: 1}
