"""Contexts of words without a class of their own."""

import random

import numpy as np
from pyspark.sql import functions as F

from roadmatch.llm import pitman_yor as py


def test_words_without_a_class_are_contexts_too(spark):
    """Each rare word is always followed by its own partner; all others are as frequent."""
    rng = random.Random(4)
    texts = [" ".join(["the", *(x for k in rng.sample(range(40), 4) for x in (f"left{k}", f"right{k}"))]) for _ in range(144)]
    held = [(1000, "the left3 right3", True), (1001, "the left3 right5", True), (1002, "the right5 left3", True)]
    df = spark.createDataFrame([*((i, t, False) for i, t in enumerate(texts)), *held], "doc_id long, text string, held boolean")
    for chars in (py.PAIR_CHARS, 500):  # one shard, and many
        got = {r.doc_id: r for r in py.score(df, F.col("held"), classes=3, block_chars=2000, pair_chars=chars).collect()}
        assert got[1000].score > got[1001].score + 1 and got[1000].score > got[1002].score + 1
        assert len(got) == len(texts) + 3 and got[1000].n_known == 4


def test_pairs_trained_once_are_met_in_other_blocks(spark):
    rows = [*((i, f"the only{i} next{i}", False) for i in range(80)), *((200 + i, f"the only{i} next{i}", True) for i in range(0, 80, 8)), *((300 + i, f"the only{i} next{i + 1}", True) for i in range(0, 80, 8)), (400, "the never seen", True)]
    df = spark.createDataFrame(rows, "doc_id long, text string, held boolean")
    got = {r.doc_id: r.score for r in py.score(df, F.col("held"), classes=3, block_chars=300, pair_chars=700).collect()}
    assert all(got[200 + i] > got[300 + i] + 0.5 for i in range(0, 80, 8)) and len(got) == len(rows)


def test_probabilities_after_a_word():
    """They sum to one over the dishes, and a restaurant's tables are those of its dishes."""
    rng = np.random.default_rng(5)
    c, room = rng.poisson(1.2, 60).astype(np.int64), np.repeat(np.arange(4), 15)
    base = np.full(60, 1 / 15)
    d, tables, totals = py.seated_pairs(c, base, room, 5, 6, 2, rng)
    held = np.bincount(room, c)
    assert totals.tolist() == np.bincount(room, tables, 5).tolist() and (tables >= 4 * (c > 0)).all() and (tables <= 4 * c).all() and (tables[c == 1] == 4).all()
    assert d == py.discount_of(c[c > 0])
    assert np.allclose(np.bincount(room, py.pair_probability(c, tables / 4, held[room], totals[room] / 4, d, base)), 1)


def test_numbers_are_packed_whole():
    for n in ([], [0, 255], [256], [70_000, 3], [1 << 40]):
        assert py.large(py.small(np.array(n, np.int64))).tolist() == n


def test_codes_of_words_come_back():
    words = [b"a", b"sea", py.END]
    code = py.hashed(words)
    assert code.shape == (3, 6) and py.numbers([code[:1].tobytes(), code[1:].tobytes()]).tolist() == [int.from_bytes(bytes(r), "little") for r in code]
