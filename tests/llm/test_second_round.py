"""Odd cases: null and repeated ids, buckets of thousands, hot q-grams, texts without labels."""

import itertools
import random
import time
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from roadmatch.llm import decontaminate, exact_dedup, language_id, secret_scan, simhash_dedup
from roadmatch.llm.common import components

TEXT = "one two three four five six seven eight nine ten"


@pytest.mark.parametrize("stage", [simhash_dedup.one_of_each, exact_dedup.without_copies])
def test_null_and_repeated_ids_leave_one_row(spark, stage):
    df = spark.createDataFrame([(None, TEXT), (1, TEXT), (1, TEXT), (None, TEXT), (5, "other words are here at last"), (None, None)], "doc_id long, text string")
    assert sorted((r.doc_id is None, r.doc_id, r.text or "") for r in stage(df).collect()) == sorted([(False, 1, TEXT), (False, 5, "other words are here at last"), (True, None, "")], key=str)
    nulls = spark.createDataFrame([(None, TEXT), (None, TEXT)], "doc_id long, text string")
    assert stage(nulls).count() == 1
    spaced = spark.createDataFrame([(1, TEXT), (1, TEXT.replace(" ", "  ")), (2, TEXT)], "doc_id long, text string")
    assert [r.doc_id for r in stage(spaced).collect()] == [1]


def test_exact_dedup_flags_one_of_rows_that_repeat(spark):
    df = spark.createDataFrame([(3, "x"), (3, "x"), (3, "x"), (4, "x"), (5, "y")], "doc_id long, text string")
    got = sorted((r.doc_id, r.keep_id, r.group_size, r.kept) for r in exact_dedup.exact_dedup(df).collect())
    assert got == [(3, 3, 4, False), (3, 3, 4, False), (3, 3, 4, True), (4, 3, 4, False), (5, 5, 1, True)]


def test_only_open_groups_are_hashed(spark):
    """Rows alone in their length, or in their prefix, are not open."""
    df = spark.createDataFrame([(1, "aaa"), (2, "aaa"), (3, "bbb"), (4, "a longer text"), (5, "x" * 70 + "1"), (6, "x" * 70 + "2")], "doc_id long, text string")
    rows = exact_dedup.measured(df)
    left = rows.join(exact_dedup.still_open(rows), ["n", "p"], "left_semi")
    assert sorted(r.doc_id for r in left.collect()) == [1, 2, 5, 6]


def test_bucket_of_thousands_in_tiles():
    rng = np.random.default_rng(4)
    seeds = rng.integers(0, 1 << 63, 900).astype(np.uint64)
    near = [seeds[rng.integers(0, 900, 1200)] ^ (np.uint64(1) << rng.integers(0, 63, 1200).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 63, 1200).astype(np.uint64)) for _ in range(3)]
    fps = np.unique(np.r_[seeds, *near])
    fps = fps[np.argsort(np.bitwise_count(fps), kind="stable")]
    assert len(fps) > simhash_dedup.TILE
    found = {(int(x), int(y)) for a, b in simhash_dedup.tile_links(fps, 2) for x, y in zip(a, b, strict=True)}
    want = {(i, i + 1 + int(j)) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(fps[i + 1 :] ^ fps[i]) <= 2)}
    assert found == want
    root = list(range(len(fps)))
    for i, j in sorted(want):
        a, b = root[i], root[j]
        if a != b:
            root = [min(a, b) if r in (a, b) else r for r in root]
    moved, to = simhash_dedup.bucket_roots(np.zeros(len(fps), np.int64), fps, 2)
    got = dict(zip(moved.tolist(), to.tolist(), strict=True))
    assert [got.get(int(f), int(f)) for f in fps] == [int(fps[r]) for r in root]


def test_sketches_rule_out_no_alike_pair():
    rng = np.random.default_rng(2)
    t = Fraction(4, 5)
    ruled_out = 0
    for _ in range(600):
        n = int(rng.integers(1, 400))
        pool = np.unique(rng.integers(0, 1 << 63, 3 * n).astype(np.uint64))
        rng.shuffle(pool)
        a, keep = pool[:n], int(rng.integers(0, n + 1))
        b = np.r_[a[:keep], pool[n : n + int(rng.integers(0, n + 1))]]
        if len(b):
            fit = simhash_dedup.sketches_fit(simhash_dedup.parities(a), len(a), simhash_dedup.parities(b), len(b), t)
            assert fit or not simhash_dedup.alike(np.sort(a), np.sort(b), t)
            ruled_out += not fit
    assert ruled_out > 200


def test_short_sketches_of_large_buckets_rule_out_no_alike_pair():
    rng = np.random.default_rng(5)
    t, base = Fraction(4, 5), np.unique(rng.integers(0, 1 << 63, 900).astype(np.uint64))
    sets = []
    for i in range(80):
        n = int(rng.integers(30, 900))
        sets.append(np.unique(np.r_[base[:n], rng.integers(0, 1 << 63, int(rng.integers(0, n // 3 + 1))).astype(np.uint64)]))
    sets.sort(key=len)
    raw = [simhash_dedup.parities(s) for s in sets]
    short = np.frombuffer(b"".join(map(simhash_dedup.folded, raw)), np.uint64).reshape(len(sets), -1)
    size = np.minimum([len(r) for r in raw], simhash_dedup.SHORT)
    n = len(sets)
    at, key = np.array([len(s) for s in sets], np.int64) << 32, np.arange(n)
    got = {tuple(p) for b in simhash_dedup.further_pairs(np.zeros(n, np.int64), at, key, key, short, size, t, step=16) for p in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True)}
    want = {(i, j) for i, j in itertools.combinations(range(n), 2) if simhash_dedup.alike(sets[i], sets[j], t)}
    assert want and want <= got and len(got) < n * (n - 1) // 4


def test_near_duplicates_of_the_given_documents(spark):
    """All pairs of the table by brute force: none is lost, none is made up."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    rows = {r.doc_id: simhash_dedup.shingle_set(r.text or "", 5) for r in docs.collect()}
    root = {d: d for d in rows}
    by = {}
    for d, own in rows.items():
        for h in own.tolist() or [0]:
            by.setdefault(h, []).append(d)
    pairs = {p for ds in by.values() for p in itertools.combinations(sorted(ds), 2)}
    for a, b in sorted(pairs):
        if simhash_dedup.alike(rows[a], rows[b], Fraction(4, 5)) or not (len(rows[a]) or len(rows[b])):
            x, y = sorted((root[a], root[b]))
            if x != y:
                root = {d: x if r == y else r for d, r in root.items()}
    got = {r.doc_id: r.component_id for r in simhash_dedup.similar_groups(docs).collect()}
    assert got == root


def test_rows_of_candidates_grow_in_proportion():
    """Rows dealt out are a fifth of a text's shingles and one, whatever the corpus holds."""
    own = np.arange(1, 1001, dtype=np.uint64)
    for common in (np.zeros(0, np.uint64), own[::2], own):
        assert len(simhash_dedup.prefix(own, common, Fraction(4, 5))) == 201


def test_unfinished_components_are_an_error(spark):
    chain = spark.range(40).selectExpr("id AS a", "id + 1 AS b")
    with pytest.raises(RuntimeError):
        components(chain, most_rounds=1, block=4)
    assert {r.root for r in components(chain, block=4).collect()} == {0}


@pytest.mark.parametrize("block", [16, 1 << 20])
def test_components_by_blocks_equal_brute_force(spark, block):
    """A hub, chains, rings, repeated and reversed edges, loops and negative nodes; many blocks and one give the same."""
    rng = random.Random(11)
    links = [(0, i) for i in range(1, 40)] + [(100 + i, 101 + i) for i in range(30)] + [(-200 - i, -200 - (i + 1) % 20) for i in range(20)]
    links += [(rng.randrange(300, 400), rng.randrange(300, 400)) for _ in range(60)]
    links += [(b, a) for a, b in links[::3]] + links[::5] + [(500, 500)]
    rng.shuffle(links)
    want = {n: n for a, b in links if a != b for n in (a, b)}
    for _ in want:
        for a, b in links:
            if a != b:
                want[a] = want[b] = min(want[a], want[b])
    got = [(r.node, r.root) for r in components(spark.createDataFrame(links, "a long, b long"), block=block).collect()]
    assert len(got) == len(want) and dict(got) == want
    assert components(spark.createDataFrame([], "a long, b long"), block=block).count() == 0


def test_many_passages_and_documents_in_one_slice():
    """Pairs of documents and passages beyond 2**29 in one slice lose no hit."""
    rng = random.Random(1)
    passages = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=33)).strip() + "z" * 2 for _ in range(110_000)]
    p = decontaminate.prepare(list(enumerate(passages)), 8, 0.1)
    texts = ["short text"] * 9000 + ["before " + passages[77_777] + " after"]
    assert (9000, 77_777, 0) in [x[:3] for x in decontaminate.occurrences(p, texts, 8)]


def test_long_text_of_one_symbol():
    p = decontaminate.prepare([(1, "a" * 400), (2, "b" * 50)], 8, 0.1)
    began = time.time()
    got = decontaminate.occurrences(p, ["x" * 50, "a" * 300_000, "b" * 49 + "c"], 8)
    assert [(d, i, e) for d, i, e, _ in got] == [(1, 0, 0), (2, 1, 1)] and time.time() - began < 120


def test_hits_do_not_depend_on_the_size_of_runs(monkeypatch):
    rng = random.Random(3)
    word = lambda: "".join(rng.choices("abc", k=4))
    passages = [" ".join(word() for _ in range(12)) for _ in range(30)]
    p = decontaminate.prepare(list(enumerate(passages)), 8, 0.1)
    texts = [" ".join(word() for _ in range(200)) + " " + rng.choice(passages) + " " + " ".join(word() for _ in range(50)) for _ in range(20)]
    whole = decontaminate.occurrences(p, texts, 8)
    monkeypatch.setattr(decontaminate.bands_with_enough, "__defaults__", (37,))
    assert decontaminate.occurrences(p, texts, 8) == whole and len(whole) >= 20


def test_many_pem_openings_take_linear_time():
    began = time.time()
    assert secret_scan.confirmed_spans("-----BEGIN RSA PRIVATE KEY-----\nabcd\n" * 20_000) == [] and time.time() - began < 5


def test_language_stage_without_labels(spark):
    df = spark.createDataFrame([(1, "some words"), (2, "123 ½²"), (3, None)], "doc_id long, text string")
    assert [r.doc_id for r in language_id.accepted(df, F.lit(True)).collect()] == [1]
    df = df.withColumn("lang", F.lit(None).cast("string"))
    assert [r.doc_id for r in language_id.accepted(df, F.lit(True)).collect()] == [1]


def test_language_stage_rejects_what_no_filter_knows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    foreign = [(900_001, "это совсем другой язык и другие буквы", None, "x", 37), (900_002, "½ ² 17", None, "x", 6)]
    got = language_id.accepted(docs.unionByName(spark.createDataFrame(foreign, docs.schema)), F.lit(True))
    assert got.where("doc_id > 900000").count() == 0 and got.count() == docs.where("text rlike '[A-Za-z]'").count()


def test_language_counts_against_sets(spark):
    """Held n-grams of each language by plain sets; the filters may only add their rate of false hits."""
    rows = [("en", "the cat and the other dog"), ("de", "der hund und die katze"), ("fr", "le chat et le chien")] * 3
    df = spark.createDataFrame([(i, t, lang) for i, (lang, t) in enumerate(rows)], "doc_id long, text string, lang string")
    filters = language_id.fit(df, F.lit(True))
    pieces = lambda t: [f"_{w}_"[i : i + n] for n in (3, 4) for w in t.split() for i in range(len(w) + 3 - n)]
    sets = {lang: set(pieces(t)) for lang, t in rows}
    for text in ("the dog and katze", "le hund", "other chien und", "x y z"):
        names, scores = language_id.predict_batch(filters, [text])
        share = {k: sum(g in sets[k] for g in pieces(text)) / max(1, len(pieces(text))) for k in filters.languages}
        assert scores[0] == pytest.approx(max(share.values()), abs=0.02)
        if max(share.values()):
            assert share[names[0]] == max(share.values())
