"""Near duplicates of the pipeline against brute force on whole shingle sets."""

import random
from fractions import Fraction

import numpy as np

from roadmatch.llm import simhash_dedup


def shingles(text, k=5):
    w = text.lower().split()
    return {" ".join(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({" ".join(w)} if w else set())


def similarity(a, b):
    a, b = shingles(a), shingles(b)
    return Fraction(len(a & b), len(a | b)) if a or b else Fraction(1)


def brute(texts):
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if similarity(texts[i], texts[j]) >= Fraction(4, 5):
                x, y = sorted((root[i], root[j]))
                root = [x if r == y else r for r in root]
    return root


def groups(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in simhash_dedup.similar_groups(df).collect()}
    return [got[i] for i in range(len(texts))]


def words(rng, n):
    return ["".join(rng.choices("abcdefghijklmnop", k=8)) for _ in range(n)]


def test_threshold_is_exact_for_long_documents(spark):
    """Pairs at 0.8 exactly are joined, pairs one shingle below are not; all hold over 128 shingles."""
    rng = random.Random(5)
    texts = []
    for i in range(60):
        n = 360 + i
        n -= n % 9  # n shingles each; 8/9 n shared: 0.8 exactly
        own = words(rng, n + 4)
        keep = n * 8 // 9 - i % 2
        texts += [" ".join(own), " ".join(own[: keep + 4] + words(rng, n - keep))]
        assert (similarity(*texts[-2:]) == Fraction(4, 5)) == (i % 2 == 0)
    assert groups(spark, texts) == brute(texts)


def test_large_buckets_are_compared_whole(spark):
    """A line in all documents, in groups alike and not alike, with more members than a bucket deals in pairs at once."""
    rng = random.Random(6)
    line, texts = words(rng, 60), ["", " \t", "one two"]
    for _ in range(12):
        base = words(rng, 40)
        for _ in range(6):
            own = list(base)
            own[rng.randrange(40)] = words(rng, 1)[0]
            texts.append(" ".join(line + own))
    texts += [" ".join(line + words(rng, rng.randrange(5, 30))) for _ in range(40)]
    rng.shuffle(texts)
    assert groups(spark, texts) == brute(texts)


def test_no_pair_is_lost_whatever_the_order():
    """Any set of shingles called common keeps a shared bucket that the bound lets pass."""
    rng = np.random.default_rng(7)
    t = Fraction(4, 5)
    for _ in range(400):
        n = int(rng.integers(1, 40))
        pool = np.unique(rng.integers(1, 1 << 60, 2 * n).astype(np.uint64))
        rng.shuffle(pool)
        a = np.sort(pool[:n])
        b = np.sort(np.r_[a[: n - int(rng.integers(0, n // 4 + 1))], pool[n : n + int(rng.integers(0, n // 4 + 1))]])
        common = np.sort(pool[rng.random(len(pool)) < 0.5])
        pa, pb = (list(simhash_dedup.prefix(x, common, t)) for x in (a, b))
        met = [simhash_dedup.may_be_alike(np.array([len(a) << 32 | pa.index(x)]), np.array([len(b) << 32 | pb.index(x)]), t)[0] for x in set(pa) & set(pb)]
        if simhash_dedup.alike(a, b, t):
            assert any(met)


def test_repeated_lines_do_not_part_copies(spark):
    """A copy that repeats one of its lines 40 times has nearly the same set of shingles."""
    rng = random.Random(8)
    texts = []
    for _ in range(20):
        own = words(rng, 404)
        texts += [" ".join(own), " ".join(own[:200] + own[200:214] * 40 + own[214:])]
    assert all(similarity(*texts[i : i + 2]) > Fraction(9, 10) for i in range(0, 40, 2))
    assert groups(spark, texts) == [i - i % 2 for i in range(40)]


def test_share_of_documents_in_the_sample_does_not_fall():
    """Else buckets of shingles that the sample misses grow with the corpus, and their pairs with its square."""
    assert [simhash_dedup.sampled(n) for n in (10, 20_000, 50_000, 250_000, 10**10)] == [1, 4, 8, 8, 8]


def test_fingerprints_give_candidates(spark):
    """Equal fingerprints are joined with the least key, near ones with each other; far ones with none."""
    rows = spark.createDataFrame([(5, 0), (3, 0), (9, 1), (7, -1)], "key long, fp long")
    assert {tuple(r) for r in simhash_dedup.fingerprint_pairs(rows).collect()} == {(3, 5), (3, 9)}
