"""Scores mean the same where the two classes are drawn at different rates."""

import math

import numpy as np
import pytest

from disclosure.llm import toxicity


def test_intercept_is_that_of_the_whole_table(spark, monkeypatch):
    monkeypatch.setattr(toxicity, "_logistic", lambda x, y: np.array([0.5, 1.0, 2.0]))
    rows = [(i, f"{'awful' if i < 100 else 'fine'} words number{i % 7} text{i}", int(i < 100)) for i in range(1100)]
    table = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    docs, labels = table.select("doc_id", "text"), table.select("doc_id", "toxic")
    assert toxicity.fit_toxicity(docs, labels).coef == (0.5, 1.0, 2.0)
    level, *slopes = toxicity.fit_toxicity(docs, labels, clean_rows=200).coef
    assert level == pytest.approx(0.5 + math.log(200 / 1000)) and slopes == [1.0, 2.0]
