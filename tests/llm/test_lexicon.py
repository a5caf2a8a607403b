"""Toxicity lexicon: no cap on candidates."""

import random

from silofd.llm import toxicity


def test_rare_term_behind_many_common_features(spark):
    """A word of few toxic rows is learnt though over 20,000 features are more frequent there."""
    rnd = random.Random(6)
    common = ["".join(rnd.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(9)) for _ in range(4500)]
    rows, marks = [], []
    for i in range(1600):
        words = rnd.sample(common, 400)
        if i < 24:
            words.append("grunkle")
        rows.append((i, " ".join(words)))
        marks.append((i, int(i < 400)))
    model = toxicity.fit(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, toxic int"))
    assert any("grunkle".startswith(e.removesuffix("$")) for e in model.weights)
