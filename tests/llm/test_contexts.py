"""The model of words in context against plain formulas and seats taken one by one."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from roadmatch.llm import pitman_yor as py


def one_by_one(c, base, others, d, rng):
    tables = 1
    for seated in range(1, c):
        new = (others + d * tables) * base
        tables += rng.random() < new / (new + seated - d * tables)
    return tables


@pytest.mark.parametrize("c, base, others, d", [(2, 0.3, 5.0, 0.5), (40, 0.05, 30.0, 0.7), (300, 0.2, 12.0, 0.3)])
def test_seats_follow_the_law_of_taking_them_one_by_one(c, base, others, d):
    n, rng, plain = 4000, np.random.default_rng(1), random.Random(1)
    got = py.reseat(np.full(n, c), np.full(n, base), np.full(n, others), d, rng)
    want = np.array([one_by_one(c, base, others, d, plain) for _ in range(n)])
    error = np.hypot(got.std(), want.std()) / n**0.5
    assert abs(got.mean() - want.mean()) < 4 * error and abs(got.std() / want.std() - 1) < 0.1


def test_predictive_by_the_formula():
    rng = np.random.default_rng(3)
    pairs = rng.poisson(1.5, (9, 9)).astype(np.int64)
    own = py.Contexts(pairs)
    for _ in range(5):
        own.sweep(rng)
    assert ((own.tables >= (pairs > 0)) & (own.tables <= pairs)).all()
    dishes, d = own.tables.sum(axis=0), own.discount
    d0 = py.discount_of(dishes[dishes > 0])
    got = own.predictive()
    for u in range(9):
        for w in range(9):
            above = (max(dishes[w] - d0 * own.above[w], 0) + (1 + d0 * own.above.sum()) / 9) / (1 + dishes.sum())
            want = (max(pairs[u, w] - d * own.tables[u, w], 0) + (1 + d * own.tables[u].sum()) * above) / (1 + pairs[u].sum())
            assert got[u, w] == pytest.approx(want)
    assert np.allclose(got.sum(axis=1), 1)


def test_order_of_words_changes_the_score(spark):
    texts = ["the old man saw the sea"] * 30 + ["a young man saw a ship"] * 30
    rows = [(i, t, False) for i, t in enumerate(texts)] + [(100, "the old man saw the sea", True), (101, "sea the saw man old the", True), (102, "unseen the", True)]
    df = spark.createDataFrame(rows, "doc_id long, text string, held boolean")
    scored = py.score(df, F.col("held"))
    got = {r.doc_id: r for r in scored.collect()}
    assert got[100].score > got[101].score + 3 and got[100].base_score == pytest.approx(got[101].base_score)
    assert got[100].score > got[100].base_score and got[0].score == got[100].score
    p = {r.held_out: r for r in py.perplexity(scored).collect()}
    assert 1 < p[False].perplexity < p[False].base_perplexity and p[False].tokens == 60 * 7


def test_scores_by_plain_counting(spark):
    """Whole scores from a plain reading of the corpus: classes, pairs, word probabilities."""
    rng = random.Random(2)
    texts = [" ".join(rng.choices(["the", "a", "sea", "of", "old", "ship", "man"], k=rng.randrange(0, 12))) for _ in range(60)]
    df = spark.createDataFrame([(i, t, i % 5 == 0) for i, t in enumerate(texts)], "doc_id long, text string, held boolean")
    got = {r.doc_id: r.score for r in py.score(df, F.col("held"), classes=16).collect()}  # every word has a class
    train = [[*t.split(), "\n"] for i, t in enumerate(texts) if i % 5]
    count = {}
    for t in train:
        for w in t:
            count[w] = count.get(w, 0) + 1
    order = sorted((w for w in count if w != "\n"), key=lambda w: (-count[w], w))
    number = {"\n": 1} | {w: i for i, w in enumerate(order, 2)}
    pairs = np.zeros((16, 16), np.int64)
    for t in train:
        for a, b in zip(["\n", *t[:-1]], t, strict=True):
            pairs[number[a], number[b]] += 1
    after = py.next_classes(pairs, np.random.default_rng((7, 1)), 2, 4)
    for i, t in enumerate(texts):
        t = [*t.split(), "\n"]
        want = sum(np.log10(after[number[a], number[b]]) for a, b in zip(["\n", *t[:-1]], t, strict=True))
        assert got[i] == pytest.approx(want, abs=1e-4)
