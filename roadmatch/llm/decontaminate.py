"""Operator 10: benchmark passages in documents, by the q-gram lemma.

A passage of m characters that occurs with at most k edits shares at least
m + 1 - q - q * k of its q-grams with the place, all on diagonals (position in
the document less position in the passage) of a range of k. Diagonals are put
into overlapping bands of 2(k + 1), one begun every k + 1, so some band holds the
whole range. Bands with enough shared q-grams are verified by banded alignment.

Both sides are compared with A-Z lower-cased and runs of ASCII white space as one
space. The edit budget is ``rate`` of the passage's length, less where the
lemma needs it; passages shorter than q are found as they stand. Benchmark rows
are taken in blocks of bounded size, each against all documents.

Defined results: null and empty texts hold nothing; an empty benchmark gives no
rows; each row of a repeated document is reported; one row for each document and
passage, with the least edits, then the first end.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import by_batch, column, documents, stored, text_slices

Q = 8
RATE = 0.1
BLOCK_CHARS = 4_000_000
SLOTS = 1 << 22
HITS_AT_ONCE = 1_000_000


def canonical(text: str | None) -> str:
    return b" ".join((text or "").encode("utf-8", "surrogatepass").split()).lower().decode("utf-8", "surrogatepass")


def codes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint32)


def gram_hashes(c: np.ndarray, q: int) -> np.ndarray:
    """A 64-bit hash of the q-gram at each position."""
    n = len(c) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h, have, add = c.astype(np.uint64) + np.uint64(1), 1, np.uint64(0x9E3779B97F4A7C15)
    mult = np.uint64(0x100000001B3)
    while have < q:  # doubling: a run of 2n from two runs of n
        step = min(have, q - have)
        h = (h[: len(h) - step] * mult) ^ (h[step:] * add)
        h ^= h >> np.uint64(31)
        have += step
    return h[:n]


@dataclass
class Passages:
    ids: list
    texts: list[str]
    codes: list[np.ndarray]
    budget: np.ndarray
    need: np.ndarray
    grams: np.ndarray  # distinct hashes, sorted
    first: np.ndarray  # of each hash, where its occurrences begin
    item: np.ndarray
    offset: np.ndarray
    slots: np.ndarray
    short: list[int]


def prepare(rows: list[tuple[int | None, str]], q: int, rate: float) -> Passages:
    texts = [t for _, t in rows]
    own = [codes(t) for t in texts]
    size = np.array([len(c) for c in own], np.int64)
    budget = np.maximum(np.minimum((size * rate).astype(np.int64), (size - q) // q), 0)
    need = np.maximum(size + 1 - q - q * budget, 1)
    hashes = [gram_hashes(c, q) for c in own]
    flat = np.concatenate([*hashes, np.zeros(0, np.uint64)])
    item = np.repeat(np.arange(len(own)), [len(h) for h in hashes])
    offset = np.concatenate([*(np.arange(len(h)) for h in hashes), np.zeros(0, np.int64)]).astype(np.int64)
    order = np.argsort(flat, kind="stable")
    grams, first = np.unique(flat[order], return_index=True)
    slots = np.zeros(SLOTS, bool)
    slots[(grams & np.uint64(SLOTS - 1)).astype(np.int64)] = True
    return Passages([i for i, _ in rows], texts, own, budget, need, grams, np.r_[first, len(flat)].astype(np.int64), item[order], offset[order], slots, np.flatnonzero(size < q).tolist())


def banded(passage: np.ndarray, region: np.ndarray, width: int, most: int) -> tuple[int, int] | None:
    """Least edits of the passage within the region, its start on the first ``width`` diagonals, and the end; None above ``most``.

    Column c of row i stands for position i + c of the region.
    """
    m = len(passage)
    padded = np.full(m + width, 0xFFFFFFFF, np.uint32)
    padded[: min(len(region), m + width)] = region[: m + width]
    step = np.arange(width)
    row = np.zeros(width, np.int64)
    for i in range(m):
        same = row + (padded[i : i + width] != passage[i])
        drop = np.r_[row[1:], most + 1] + 1
        row = np.minimum(same, drop)
        row = np.minimum.accumulate(row - step) + step
        if row.min() > most:
            return None
    ends = m + step
    row = np.where(ends <= len(region), row, most + 1)
    c = int(np.argmin(row))
    return (int(row[c]), int(ends[c])) if row[c] <= most else None


def summed(keys: tuple[np.ndarray, ...], counts: np.ndarray) -> tuple[np.ndarray, ...]:
    """Distinct rows of keys, in order, with the sums of their counts last."""
    order = np.lexsort(keys[::-1])
    keys, counts = tuple(k[order] for k in keys), counts[order]
    new = np.flatnonzero(np.r_[True, np.logical_or.reduce([k[1:] != k[:-1] for k in keys])]) if len(counts) else np.zeros(0, np.int64)
    return *(k[new] for k in keys), np.add.reduceat(counts, new) if len(new) else counts


def bands_with_enough(p: Passages, pos: np.ndarray, doc: np.ndarray, g: np.ndarray, many: np.ndarray, most: int = HITS_AT_ONCE) -> Iterator[tuple[int, int, int]]:
    """(text, passage, band) of the bands with enough shared q-grams, in order within a text.

    pos: places in the texts, moved so that no diagonal is below zero; many: how
    often each q-gram g occurs in the passages. Hits are expanded ``most`` at a
    time whatever text or q-gram they belong to; counts of a text that goes on in
    the next run are carried over.
    """
    done = np.cumsum(many)
    total, lo, carried = int(done[-1]), 0, None
    while lo < total:
        hi = min(lo + most, total)
        a, b = np.searchsorted(done, (lo, hi - 1), side="right").tolist()
        n = many[a : b + 1].copy()
        n[-1] -= done[b] - hi
        n[0] -= lo - (done[a] - many[a])
        which = np.repeat(np.arange(a, b + 1), n)
        place = np.arange(lo, hi) + (p.first[g] - done + many)[which]
        item, d = p.item[place], doc[which].astype(np.int64)
        low = (pos[which] - p.offset[place]) // (p.budget[item] + 1)
        # A diagonal lies in its band and in the one before. Keys of one run are ranked first, so that they fit a number.
        pair, rank = np.unique(d * len(p.ids) + item, return_inverse=True)
        base, span = int(low.min()) - 1, int(low.max() - low.min()) + 2
        key = rank * span + (low - base)
        if len(pair) * span <= 4 * most:
            counts = np.bincount(key, minlength=len(pair) * span) + np.bincount(key - 1, minlength=len(pair) * span)
            bands = np.flatnonzero(counts)
            counts = counts[bands]
        else:
            bands, counts = np.unique(np.concatenate((key, key - 1)), return_counts=True)
        own = pair[bands // span] // len(p.ids), pair[bands // span] % len(p.ids), bands % span + base
        if carried is not None:
            *own, counts = summed(tuple(np.concatenate(x) for x in zip(carried[:-1], own, strict=True)), np.concatenate((carried[-1], counts)))
        open_ = own[0] == (doc[which[-1]] if hi < total else -1)  # the last text may go on
        carried = (*(x[open_] for x in own), counts[open_])
        enough = ~open_ & (counts >= p.need[own[1]])
        yield from zip(*(x[enough].tolist() for x in own), strict=True)
        lo = hi


def occurrences(p: Passages, texts: list[str], q: int) -> list[tuple[int, int, int, int]]:
    """(text, passage, edits, end) of the passages that canonical texts hold."""
    out: dict[tuple[int, int], tuple[int, int]] = {}

    def found(d: int, i: int, edits: int, end: int) -> None:
        out[d, i] = min(out.get((d, i), (edits, end)), (edits, end))

    for d, t in enumerate(texts):
        for i in p.short:
            if p.texts[i] and (at := t.find(p.texts[i])) >= 0:
                found(d, i, 0, at + len(p.texts[i]))
    joined = codes("\0".join(texts))
    h = gram_hashes(joined, q)
    at = np.flatnonzero(p.slots[(h & np.uint64(SLOTS - 1)).view(np.int64)]) if len(h) else np.zeros(0, np.int64)
    if len(at) and len(p.grams):
        g = np.minimum(np.searchsorted(p.grams, h[at]), len(p.grams) - 1)
        real = p.grams[g] == h[at]
        at, g = at[real], g[real]
    if not len(at) or not len(p.grams):
        return [(d, i, *x) for (d, i), x in sorted(out.items())]
    ends = np.cumsum([len(t) + 1 for t in texts])
    starts = ends - np.array([len(t) + 1 for t in texts])
    many = p.first[g + 1] - p.first[g]
    doc_of = np.searchsorted(ends, at, side="right")
    shift = len(joined)
    for d, i, band in bands_with_enough(p, at - starts[doc_of] + shift, doc_of, g, many):
        k = int(p.budget[i])
        if out.get((d, i), (k + 1, 0))[0] == 0:
            continue
        first = band * (k + 1) - shift  # the band's first diagonal
        lo = max(0, first - k)
        if first + 3 * (k + 1) <= lo:  # the band ends before the text begins
            continue
        region = joined[starts[d] + lo : min(ends[d] - 1, starts[d] + first + 3 * (k + 1) + len(p.codes[i]) + k)]
        if (got := banded(p.codes[i], region, first + 3 * (k + 1) - lo, k)) is not None:
            found(d, i, got[0], lo + got[1])
    return [(d, i, *x) for (d, i), x in sorted(out.items())]


HITS = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("edits", pa.int64()), ("end_pos", pa.int64()), ("similarity", pa.float64())])
HITS_DDL = "doc_id long, item_id long, edits long, end_pos long, similarity double"


def blocks_of(benchmark: DataFrame, block_chars: int) -> Iterator[list[tuple[int | None, str]]]:
    """The benchmark's distinct passages, block by block, each of about block_chars characters."""
    own = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").where("text IS NOT NULL")
    n = own.agg(F.sum(F.length("text"))).first()[0] or 0
    count = -(-n // block_chars)
    for i in range(count):
        rows = own.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(count)) == i).collect()
        yield sorted({(r.item_id, t) for r in rows if (t := canonical(r.text))}, key=str)


def contaminated(docs: DataFrame, benchmark: DataFrame, q: int = Q, rate: float = RATE, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """doc_id, item_id, edits, end_pos (in the compared form), similarity."""
    spark = docs.sparkSession
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    parts = []
    for rows in blocks_of(benchmark, block_chars):
        shared = spark.sparkContext.broadcast(prepare(rows, q, rate))  # of block_chars characters

        def work(batch: pa.RecordBatch, shared=shared):
            p, ids = shared.value, column(batch, "doc_id").to_pylist()
            for lo, _, texts in text_slices(batch, 2_000_000):
                got = occurrences(p, list(map(canonical, texts)), q)
                rows = [(ids[lo + d], p.ids[i], e, end, 1 - e / max(len(p.texts[i]), 1)) for d, i, e, end in got]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), HITS.types, strict=True)], schema=HITS)

        parts.append(stored(own.mapInArrow(by_batch(work), HITS_DDL), "hits"))
        shared.destroy()  # one block at a time is held
    return reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], HITS_DDL)


def clean(docs: DataFrame, benchmark: DataFrame, q: int = Q, rate: float = RATE, block_chars: int = BLOCK_CHARS) -> DataFrame:
    """docs without those that hold a benchmark passage. Null and empty texts hold none and stay, and so does all where the benchmark is empty."""
    spark, before = docs.sparkSession, None
    for rows in blocks_of(benchmark, block_chars):
        if before is not None:
            docs = stored(docs, "cleaned")
            before.destroy()
        shared = before = spark.sparkContext.broadcast(prepare(rows, q, rate))

        def work(batch: pa.RecordBatch, shared=shared):
            keep = np.ones(batch.num_rows, bool)
            for lo, _, texts in text_slices(batch, 2_000_000):
                for d, *_ in occurrences(shared.value, list(map(canonical, texts)), q):
                    keep[lo + d] = False
            yield batch.filter(pa.array(keep))

        docs = docs.mapInArrow(by_batch(work), docs.schema)
    return docs


def op10_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
