"""Topic mixtures: every document counts once in a pass, mixtures sum to 1, subjects come apart."""

import random

import numpy as np

from bitnear.operators import topics


def test_every_document_counts_once_in_a_pass(spark, monkeypatch):
    rng = random.Random(2)
    subjects = [[f"{s}{k}" for k in range(30)] for s in ("river", "engine", "violin")]
    texts = [" ".join(rng.choices(subjects[i % 3], k=40)) for i in range(90)]
    df = spark.createDataFrame([*enumerate(texts), (90, None), (91, "the of, and!"), (92, "")], "doc_id long, text string")
    seen, made = [], topics.word_matrix
    monkeypatch.setattr(topics, "word_matrix", lambda weights: seen.append(weights.copy()) or made(weights))
    found = {r["id"]: np.array(r["vec"]) for r in topics.topic_vectors(df, "doc_id", "text", 6).collect()}
    assert sorted(found) == [i for i in range(93) if i != 90]
    assert not found[91].any() and not found[92].any()
    assert all(abs(found[i].sum() - 1) < 1e-6 for i in range(90))
    assert len(seen) == 11
    for weights in seen[1:]:  # the prior and all 90 x 40 words, none drawn twice or left out
        assert abs(weights.sum() - (90 * 40 + weights.size / 6)) < 0.1
    own = [{int(found[i].argmax()) for i in range(s, 90, 3)} for s in range(3)]
    assert not own[0] & own[1] and not own[0] & own[2] and not own[1] & own[2]


def test_one_short_text_keeps_its_weights():
    matrix = topics.word_matrix(np.random.default_rng(1).gamma(100.0, 0.01, (50, 250)))
    weights, theta, _ = topics.mixtures(matrix, [np.array([3])], [np.ones(1, np.float32)], 1 / 250, 1000, 1e-3)
    assert np.isfinite(weights).all() and abs(weights.sum() - 2) < 1e-3
