"""Operator 7: language by Bloom filters that hold a bitmask of languages.

One table of m masks serves all languages: bit l of a slot is slot l's filter of
language l. The masks at an n-gram's k places, combined by AND, give every
language whose filter holds it. For each language the n-grams of a text that it
holds are counted and the count is corrected by the filter's rate of false
positives; the language with the most wins.

The filters are fit on a bounded sample of labelled rows (``sample_docs`` a
language, those with the smallest hash of the id). Defined results: null text
and text without a letter are ``und`` with score 0; equal counts go to the
language with more labelled rows, then by name; without any labelled row all is
``und``; repeated rows are kept; an empty table gives no rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from roadmatch.llm.common import Interner, by_batch, column, crc32_mod, documents, text_slices, widened

SIZES = (3, 4)
HASHES = 2
SLOTS = 1 << 20
UNKNOWN = "und"
WORDS = re.compile(r"[^\W\d_]+").findall


@dataclass(frozen=True)
class Filters:
    languages: tuple[str, ...]  # most labelled rows first
    masks: np.ndarray  # (slots, words of 64 languages)
    false_rate: np.ndarray  # of each language


def letters(words: list[str]) -> list[str]:
    """The words without digits and signs that Python's word class lets through, such as fractions."""
    return [w if w.isalpha() else "".join(filter(str.isalpha, w)) for w in words]


def grams(words: list[str], sizes: tuple[int, ...] = SIZES) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the padded words' n-grams, and how many each word has."""
    lens = np.array([len(w) for w in words], np.int64) + 2
    codes = np.frombuffer("".join([f"_{w}_" for w in words]).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
    ends = np.cumsum(lens)
    room = np.repeat(ends, lens) - np.arange(len(codes))  # characters from here to the word's end
    word = np.repeat(np.arange(len(words)), lens)
    found, owner = [], []
    for n in sizes:
        h = np.full(max(len(codes) - n + 1, 0), n, np.uint64)
        for i in range(n):
            h = (h ^ codes[i : i + len(h)]) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        fits = room[: len(h)] >= n
        found.append(h[fits])
        owner.append(word[: len(h)][fits])
    owner_all = np.concatenate(owner)
    order = np.argsort(owner_all, kind="stable")
    return np.concatenate(found)[order], np.bincount(owner_all, minlength=len(words))


def places(h: np.ndarray, slots: int, hashes: int) -> list[np.ndarray]:
    second = (h >> np.uint64(32)) | np.uint64(1)
    return [((h + np.uint64(i) * second) % np.uint64(slots)).astype(np.int64) for i in range(hashes)]


def fit(docs: DataFrame, usable: Column, *, sample_docs: int = 1500, least_share: float = 2e-5, slots: int = SLOTS, hashes: int = HASHES) -> Filters:
    """Filters of the labelled rows for which ``usable`` holds.

    An n-gram enters a language's filter if it makes up at least ``least_share``
    of the n-grams of the language's sample.
    """
    rows = docs.where(usable & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang", "text")
    counts = {r.lang: r.n for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # a row for each label
    languages = tuple(sorted(counts, key=lambda x: (-counts[x], x)))
    words = max(1, -(-len(languages) // 64))
    masks = np.zeros((slots, words), np.uint64)
    if not languages:
        return Filters((), masks, np.zeros(0))
    rate = F.create_map(*(F.lit(x) for k in languages for x in (k, min(1.0, sample_docs / counts[k]))))
    sample = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < rate[F.col("lang")] * 1_000_000)

    def count(batch: pa.RecordBatch):
        by: dict[str, list[str]] = {}
        for lang, text in zip(column(batch, "lang").to_pylist(), column(batch, "text").to_pylist(), strict=True):
            by.setdefault(lang, []).extend(WORDS(text.lower()))
        for lang, ws in by.items():
            if ws:
                h, n = np.unique(grams(letters(ws))[0], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([lang] * len(h)), pa.array(h.view(np.int64)), pa.array(n)], names=["lang", "gram", "n"])

    table = sample.select("lang", "text").mapInArrow(by_batch(count), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    total = table.groupBy("lang").agg(F.sum("n").alias("all"))
    # At most 1 / least_share n-grams for each language.
    kept = table.join(F.broadcast(total), "lang").where(F.col("n") >= F.col("all") * least_share).select("lang", "gram").toArrow()
    own, hashed = np.array(kept.column("lang").to_pylist()), kept.column("gram").to_numpy().view(np.uint64)
    false_rate = np.zeros(len(languages))
    for i, lang in enumerate(languages):
        bit = np.uint64(1) << np.uint64(i % 64)
        for at in places(hashed[own == lang], slots, hashes):
            masks[at, i // 64] |= bit
        false_rate[i] = np.mean(masks[:, i // 64] & bit != 0) ** hashes
    return Filters(languages, masks, false_rate)


def word_hits(filters: Filters, words: list[str], hashes: int = HASHES) -> np.ndarray:
    """For each word its number of n-grams and, for each language, of those held."""
    n = len(filters.languages)
    out = np.zeros((len(words), n + 1), np.int64)
    if not words:
        return out
    h, sizes = grams(letters(words))
    out[:, 0] = sizes
    at = places(h, len(filters.masks), hashes)
    held = filters.masks[at[0]]
    for x in at[1:]:
        held = held & filters.masks[x]
    ends = np.cumsum(sizes)
    for i in range(n):
        running = np.concatenate(([0], np.cumsum((held[:, i // 64] >> np.uint64(i % 64)) & np.uint64(1)).astype(np.int64)))
        out[:, i + 1] = running[ends] - running[ends - sizes]
    return out


def predict_batch(filters: Filters, texts: list[str | None]) -> tuple[list[str], list[float]]:
    ids = Interner()
    flat: list[int] = []
    lens = np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        before = len(flat)
        flat.extend(map(ids.__getitem__, WORDS((t or "").lower())))
        lens[i] = len(flat) - before
    hits = word_hits(filters, list(ids))
    ends = np.cumsum(lens)
    names, scores = [], []
    all_hits = np.array(flat, np.int64)
    for lo, hi in zip((ends - lens).tolist(), ends.tolist(), strict=True):
        if lo == hi or not filters.languages:
            names.append(UNKNOWN)
            scores.append(0.0)
            continue
        got = hits[all_hits[lo:hi]].sum(axis=0)
        if not got[0]:
            names.append(UNKNOWN)
            scores.append(0.0)
            continue
        share = np.clip((got[1:] / got[0] - filters.false_rate) / np.maximum(1 - filters.false_rate, 1e-9), 0.0, 1.0)
        best = int(np.argmax(share))
        names.append(filters.languages[best])
        scores.append(float(share[best]))
    return names, scores


def predict(docs: DataFrame, filters: Filters, name: str = "lang_pred", score: str = "score") -> DataFrame:
    """docs with their columns, the language and its score."""
    shared = docs.sparkSession.sparkContext.broadcast(filters)  # slots x 8 bytes for each 64 languages

    def work(batch: pa.RecordBatch):
        for lo, hi, texts in text_slices(batch, 3_000_000):
            names, scores = predict_batch(shared.value, texts)
            yield pa.RecordBatch.from_arrays([*(c.slice(lo, hi - lo) for c in batch.columns), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=[*batch.schema.names, name, score])

    return docs.mapInArrow(by_batch(work), widened(docs.schema, **{name: T.StringType(), score: T.DoubleType()}))


def accepted(docs: DataFrame, usable: Column, least_score: float = 0.1) -> DataFrame:
    """docs without those whose language cannot be told: null, without a letter, or fewer than
    ``least_score`` of their n-grams (false hits taken off) in the best language's filter.

    A document in a language or script that no label names scores near 0. Without
    any labelled row, or without a column ``lang``, every document with a letter stays.
    """
    own = docs if "lang" in docs.columns else docs.withColumn("lang", F.lit(None).cast("string"))
    filters = fit(own, usable)
    if not filters.languages:
        return docs.where(F.col("text").rlike(r"\p{L}"))
    name, score = (x if x not in docs.columns else f"{x}_{len(docs.columns)}" for x in ("lang_pred", "lang_score"))
    return predict(docs, filters, name, score).where((F.col(name) != UNKNOWN) & (F.col(score) >= least_score)).select(*docs.columns)


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    held_out = crc32_mod("doc_id", 3) == 1
    filters = fit(docs, ~held_out)
    rows = predict(docs.select("doc_id", "text"), filters)
    return rows.select("doc_id", held_out.alias("held_out"), "lang_pred", "score")
