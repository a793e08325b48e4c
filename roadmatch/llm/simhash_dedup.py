"""Operator 5: near duplicates by SimHash, compared exactly in tiles.

Documents with one fingerprint are one node. Two fingerprints within the radius
agree in at least one of radius + 1 blocks of their bits, so nodes are dealt by
(block, its bits). Within such a bucket, sorted by the number of set bits, tiles
are compared with exclusive-or and bit counts; a pair of tiles whose counts of
set bits differ by more than the radius is skipped. A bucket reports each linked
fingerprint once, with the smallest one of its component in the bucket: no link
is lost to the components, and no group becomes pairs.

Defined results: null and blank texts have fingerprint zero and are linked like
any other; repeated rows and ids are kept; an empty table gives no rows; a null
doc_id never is the smallest, unless its component holds nothing else.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction
from functools import partial

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import by_batch, column, components, documents, join_hot, roots, stored, task, text_of, text_slices, without

RADIUS = 2
TILE = 2048
NONE = np.zeros(0, np.uint64)


def fingerprint(text: str, shingle: int = 3) -> int:
    words = text.encode().lower().split()
    if not words:
        return 0
    if len(words) < shingle:
        runs = [b" ".join(words)]
    else:
        runs = list(map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False)))
    digest = xxhash.xxh64_intdigest
    return majority(np.fromiter((digest(r, 42) for r in runs), np.uint64, len(runs)))


def majority(h: np.ndarray) -> int:
    """Each bit as in over half of the hashes."""
    ones = np.zeros(64, np.int64)
    for lo in range(0, len(h), 4096):  # bounds the memory of a very long text
        ones += np.unpackbits(h[lo : lo + 4096].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = 3) -> DataFrame:
    """doc_id, fp: the fingerprint's 64 bits as a signed long."""
    schema = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64())])

    def work(batch: pa.RecordBatch):
        fps = np.array([fingerprint(t, shingle) for _, _, texts in text_slices(batch, 3_000_000) for t in texts], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([column(batch, "doc_id"), pa.array(fps)], schema=schema)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(by_batch(work), "doc_id long, fp long")


def tile_links(fps: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs within the radius; fps are sorted by their number of set bits."""
    ones = np.bitwise_count(fps).astype(np.int64)
    for i in range(0, len(fps), TILE):
        a = fps[i : i + TILE]
        most = ones[min(i + TILE, len(fps)) - 1]
        for j in range(i, len(fps), TILE):
            if ones[j] - most > radius:
                break
            x, y = np.nonzero(np.bitwise_count(a[:, None] ^ fps[None, j : j + TILE]) <= radius)
            apart = x + i < y + j
            yield x[apart] + i, y[apart] + j


def bucket_roots(keys: np.ndarray, fps: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(fp, smallest linked fp) of whole buckets, sorted by key and number of set bits; each is compared in tiles."""
    starts = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    sizes = np.diff(np.r_[starts, len(fps)])

    def links():
        for s, m in zip(starts[sizes > 1].tolist(), sizes[sizes > 1].tolist(), strict=True):
            for x, y in tile_links(fps[s : s + m], radius):
                yield x + s, y + s

    root = roots(len(fps), links())
    moved = np.flatnonzero(root != np.arange(len(fps)))
    return fps[moved], fps[root[moved]]


def linked(nodes: DataFrame, radius: int = RADIUS) -> DataFrame:
    """Edges a, b between distinct fingerprints (column fp), enough for their components."""
    blocks = radius + 1
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    parts = [
        F.struct(F.lit(i).alias("block"), F.shiftrightunsigned("fp", cuts[i]).bitwiseAND(F.lit((1 << (cuts[i + 1] - cuts[i])) - 1)).alias("bits"))
        for i in range(blocks)
    ]
    dealt = nodes.select("fp", F.explode(F.array(*parts)).alias("k")).select("fp", (F.col("k.bits") * blocks + F.col("k.block")).alias("key"))
    ordered = dealt.repartition("key").sortWithinPartitions("key", F.bit_count("fp"))
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, fps = np.zeros(0, np.int64), NONE

        def out(k, f):
            a, b = bucket_roots(k, f, radius)
            return pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], schema=schema)

        for batch in batches:
            keys = np.r_[keys, column(batch, "key").to_numpy()]
            fps = np.r_[fps, column(batch, "fp").to_numpy().view(np.uint64)]
            whole = int(np.searchsorted(keys, keys[-1])) if len(keys) else 0  # the last bucket may go on
            if whole:
                yield out(keys[:whole], fps[:whole])
                keys, fps = keys[whole:], fps[whole:]
        if len(keys):
            yield out(keys, fps)

    return ordered.select("fp", "key").mapInArrow(task(work), "a long, b long")


def near_duplicates(docs: DataFrame, shingle: int = 3, radius: int = RADIUS) -> DataFrame:
    """doc_id, fp, fingerprint (hex), component_id (the smallest doc_id reachable)."""
    rows = stored(fingerprints(docs, shingle), "simhash")
    nodes = stored(rows.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count("*").alias("copies")), "nodes")
    labels = components(linked(nodes.select("fp"), radius))
    named = nodes.join(labels, nodes.fp == labels.node, "left").select("fp", "least", "copies", F.coalesce("root", "fp").alias("root"))
    ids = named.groupBy("root").agg(F.min("least").alias("component_id"))
    mapped = stored(join_hot(named, ids.join(named.groupBy("root").agg(F.count("*").alias("members")), "root"), ["root"], "members").select("fp", "copies", "component_id"), "named")
    told = join_hot(rows, mapped, ["fp"], "copies")
    return told.select("doc_id", "fp", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


# ---- near duplicates by similarity: candidates by shared rare shingles, each compared on its whole set

#: Common shingles come from this many documents, or one of SAMPLE_SHARE where that is more: buckets then do not grow with the corpus.
SAMPLE_DOCS = 5000
SAMPLE_SHARE = 8
MOST_COMMON = 1 << 21
FEW = 16
MARKS = 1 << 23
MOST_MARKS = 1 << 20
#: Bytes of the sketches that members of large buckets carry.
SHORT = 64
#: Pairs of each two components in a tile of a large bucket that are looked at before all are.
BEST = 4


def shingle_set(text: str, shingle: int) -> np.ndarray:
    """The distinct shingles of a text as sorted 64-bit hashes."""
    words = text.encode().lower().split()
    if not words:
        return NONE
    runs = map(b" ".join, zip(*(words[i:] for i in range(shingle)), strict=False)) if len(words) >= shingle else [b" ".join(words)]
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(r, 42) for r in runs), np.uint64))


def alike(a: np.ndarray, b: np.ndarray, similarity: Fraction) -> bool:
    """Whether the Jaccard similarity of two whole sets reaches the threshold, in whole numbers."""
    both = len(np.intersect1d(a, b, assume_unique=True))
    return similarity.denominator * both >= similarity.numerator * (len(a) + len(b) - both)


def prefix(own: np.ndarray, common: np.ndarray, similarity: Fraction) -> np.ndarray:
    """The first shingles of a set in the order (common last, hash): two sets that are alike share one of these."""
    if not len(own):
        return np.zeros(1, np.uint64)
    if len(common):
        late = common[np.minimum(np.searchsorted(common, own), len(common) - 1)] == own
        own = np.r_[own[~late], own[late]]
    return own[: len(own) + 1 + -len(own) * similarity.numerator // similarity.denominator]


def parities(own: np.ndarray) -> bytes:
    """How many shingles fall in each of 64 or more cells, modulo 2; a power of two of cells, no fewer than shingles.

    Each shingle that only one of two sets holds flips one cell, so no more cells
    differ than shingles do.
    """
    cells = 64
    while cells < len(own):
        cells *= 2
    return np.packbits(np.bincount((own & np.uint64(cells - 1)).astype(np.int64), minlength=cells) & 1, bitorder="little").tobytes()


def cells_apart(x: bytes, y: bytes) -> int:
    """Cells that differ, after folding the larger sketch to the smaller one's cells."""
    if len(x) < len(y):
        x, y = y, x
    a, bits = int.from_bytes(x, "little"), 8 * len(x)
    while bits > 8 * len(y):
        bits //= 2
        a = (a >> bits) ^ (a & ((1 << bits) - 1))
    return (a ^ int.from_bytes(y, "little")).bit_count()


def sketches_fit(x: bytes, nx: int, y: bytes, ny: int, similarity: Fraction) -> bool:
    """Proven bound: false only for sets (of nx and ny shingles) that are not alike."""
    p, q = similarity.numerator, similarity.denominator
    return (p + q) * cells_apart(x, y) <= (q - p) * (nx + ny)


def may_be_alike(x: np.ndarray, y: np.ndarray, similarity: Fraction) -> np.ndarray:
    """Proven bound for sets (size << 32 | place of a shared shingle): false only where they are not alike or share an earlier one."""
    nx, ny = x >> 32, y >> 32
    most = np.minimum(nx - (x & 0xFFFFFFFF), ny - (y & 0xFFFFFFFF))
    p, q = similarity.numerator, similarity.denominator
    return ((p + q) * most >= p * (nx + ny)) & (q * np.minimum(nx, ny) >= p * np.maximum(nx, ny))


def whole_buckets(batches: Iterator[pa.RecordBatch], names: tuple[str, ...]) -> Iterator[list[np.ndarray]]:
    """Columns of runs of whole buckets; the first column is the bucket, rows are sorted by it."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        cols = [column(batch, c).to_numpy() for c in names]
        if cols[0][0] != cols[0][-1] or (held and held[-1][0][-1] != cols[0][0]):
            cut = int(np.searchsorted(cols[0], cols[0][-1]))  # the last bucket may go on
            ready = [*held, [c[:cut] for c in cols]]
            yield [np.concatenate(c) for c in zip(*ready, strict=True)]
            held = []
            cols = [c[cut:] for c in cols]
        held.append(cols)
    if held:
        yield [np.concatenate(c) for c in zip(*held, strict=True)]


DEALT = pa.schema([("token", pa.int64()), ("at", pa.int64()), ("key", pa.int64()), ("fp", pa.int64()), ("sketch", pa.binary())])
FOUND = pa.schema([("token", pa.int64()), ("x", pa.int64()), ("y", pa.int64()), ("fp", pa.int64()), ("sketch", pa.binary())])
EDGES = pa.schema([("a", pa.int64()), ("b", pa.int64())])


def ordered_pairs(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    both = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1), axis=0) if len(a) else np.zeros((0, 2), np.int64)
    return both[:, 0], both[:, 1]


def first_pairs(token: np.ndarray, at: np.ndarray, key: np.ndarray, similarity: Fraction) -> pa.RecordBatch:
    """Rows (null, a, b): candidates, all of buckets up to FEW, of others those of near rank. Rows (token, key, at): the others' members."""
    new = np.r_[True, (token[1:] != token[:-1]) | (key[1:] != key[:-1])]
    token, at, key = token[new], at[new], key[new]
    starts = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
    size = np.diff(np.r_[starts, len(token)])
    size = np.repeat(size, size)
    a, b = [], []
    for d in range(1, min(FEW, int(size.max()))):
        i = np.flatnonzero((token[d:] == token[:-d]) & ((size[d:] <= FEW) | (d <= 2)))
        i = i[may_be_alike(at[i], at[i + d], similarity)]
        a.append(key[i])
        b.append(key[i + d])
    x, y = ordered_pairs(np.concatenate(a), np.concatenate(b)) if a else (NONE.view(np.int64), NONE.view(np.int64))
    left = np.flatnonzero(size > FEW)
    return pa.RecordBatch.from_arrays(
        [pa.concat_arrays([pa.nulls(len(x), pa.int64()), pa.array(token[left])]), pa.array(np.r_[x, key[left]]), pa.array(np.r_[y, at[left]]), pa.nulls(len(x) + len(left), pa.int64()), pa.nulls(len(x) + len(left), pa.binary())],
        schema=FOUND,
    )


def folded(sketch: bytes, most: int = SHORT) -> bytes:
    """The sketch folded to at most ``most`` bytes and laid out over that many: cells apart never grow by it."""
    while len(sketch) > most:
        half = len(sketch) // 2
        sketch = (int.from_bytes(sketch[:half], "little") ^ int.from_bytes(sketch[half:], "little")).to_bytes(half, "little")
    return sketch.ljust(most, b"\0")


def cells_of(sketches: np.ndarray, sizes: np.ndarray, cells: np.ndarray) -> np.ndarray:
    """Folded sketches (rows of 64-bit words) of ``sizes`` bytes each, folded on to ``cells`` bytes where these are fewer."""
    out = sketches.copy()
    have = sizes.copy()
    while (big := have > cells).any():
        for size in np.unique(have[big]).tolist():
            at, half = big & (have == size), size // 16  # in words
            out[at, :half] ^= out[at, half : 2 * half]
            out[at, half:] = 0
        have[big] //= 2
    return out


def further_pairs(token: np.ndarray, at: np.ndarray, key: np.ndarray, root: np.ndarray, sketch: np.ndarray, bytes_: np.ndarray, similarity: Fraction, best: int | None = None, step: int = 512) -> Iterator[pa.RecordBatch]:
    """Candidates of large buckets that are not in one component yet and whose short sketches fit; members are sorted by size.

    All of them, or of each tile and pair of components the ``best`` ones by their sketches.

    sketch: rows of 64-bit words, bytes_: how many bytes of them are a member's cells.
    """
    starts = np.flatnonzero(np.r_[True, token[1:] != token[:-1]])
    p, q = similarity.numerator, similarity.denominator
    for s, e in zip(starts.tolist(), [*starts[1:].tolist(), len(token)], strict=True):
        if (root[s:e] == root[s]).all():
            continue
        for i in range(s, e, step):
            hi = min(i + step, e)
            for j in range(i, e, step):
                if q * (at[hi - 1] >> 32) < p * (at[j] >> 32):
                    break
                to = min(j + step, e)
                x, y = np.nonzero(root[i:hi, None] != root[None, j:to])
                x, y = x + i, y + j
                fit = (x < y) & may_be_alike(at[x], at[y], similarity)
                x, y = x[fit], y[fit]
                if not len(x):
                    continue
                cells = np.minimum(bytes_[x], bytes_[y])
                differ = np.bitwise_count(cells_of(sketch[x], bytes_[x], cells) ^ cells_of(sketch[y], bytes_[y], cells)).sum(axis=1, dtype=np.int64)
                fit = (p + q) * differ <= (q - p) * ((at[x] >> 32) + (at[y] >> 32))
                x, y, differ = x[fit], y[fit], differ[fit]
                if best is not None and len(x):
                    one, two = np.minimum(root[x], root[y]), np.maximum(root[x], root[y])
                    order = np.lexsort((differ, two, one))
                    one, two = one[order], two[order]
                    begins = np.flatnonzero(np.r_[True, (one[1:] != one[:-1]) | (two[1:] != two[:-1])])
                    order = order[np.arange(len(order)) - np.repeat(begins, np.diff(np.r_[begins, len(order)])) < best]
                    x, y = x[order], y[order]
                if len(x):
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in ordered_pairs(key[x], key[y])], schema=EDGES)


def sampled(total: int) -> int:
    """One of how many documents is in the sample."""
    return max(1, min(SAMPLE_SHARE, total // SAMPLE_DOCS))


def common_shingles(given: DataFrame, total: int, shingle: int) -> np.ndarray:
    """Shingles of two or more documents of a sample, at most MOST_COMMON. They only set an order: results do not depend on them."""
    schema = pa.schema([("token", pa.int64())])

    def work(batch: pa.RecordBatch):
        for _, _, texts in text_slices(batch, 1_000_000):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([shingle_set(t, shingle) for t in texts]).view(np.int64))], schema=schema)

    sample = given.where(F.pmod(F.xxhash64("key", F.lit(2)), F.lit(sampled(total))) == 0)
    counted = sample.mapInArrow(by_batch(work), "token long").groupBy("token").agg(F.count("*").alias("c")).where("c > 1")
    got = counted.orderBy(F.desc("c"), "token").limit(MOST_COMMON).select("token").toArrow()
    return np.sort(got.column(0).to_numpy().view(np.uint64))


def whole_sets(given: DataFrame, keys: DataFrame, single: bool, shingle: int) -> DataFrame:
    """key, own: the whole sets of at least the given keys (a bitmap of bounded size leaves out most others)."""
    marks = keys.select(F.pmod("key", F.lit(MARKS)).alias("m")).distinct().limit(MOST_MARKS + 1).toArrow().column(0).to_numpy()
    wanted = np.full(MARKS, len(marks) > MOST_MARKS)
    wanted[marks] = True
    shared = given.sparkSession.sparkContext.broadcast(np.packbits(wanted))
    schema = pa.schema([("key", pa.int64()), ("own", pa.binary())])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        wanted = np.unpackbits(shared.value).astype(bool)
        for batch in batches:
            batch = batch.filter(pa.array(wanted[column(batch, "key").to_numpy() % MARKS]))
            for lo, hi, texts in text_slices(batch, 1_000_000):
                own = pa.array([shingle_set(t, shingle).tobytes() for t in texts], pa.binary())
                yield pa.RecordBatch.from_arrays([column(batch, "key").slice(lo, hi - lo), own], schema=schema)

    sets = given.select("key", "text").mapInArrow(task(work), "key long, own binary")
    return stored(sets if single else sets.dropDuplicates(["key"]), "sets")


def short_of(sketches: DataFrame) -> DataFrame:
    """key, sketch of at most SHORT bytes."""

    def work(batch: pa.RecordBatch):
        own = pa.array([folded(v.as_py(), min(SHORT, len(v.as_py()))) for v in column(batch, "sketch")], pa.binary())
        yield pa.RecordBatch.from_arrays([column(batch, "key"), own], names=["key", "sketch"])

    return sketches.select("key", "sketch").mapInArrow(by_batch(work), "key long, sketch binary")


def plausible(pairs: DataFrame, sketches: DataFrame, similarity: Fraction) -> DataFrame:
    """The pairs a, b whose sketches do not rule them out."""

    def work(batch: pa.RecordBatch):
        cols = [column(batch, c).to_pylist() for c in ("own_a", "n_a", "own_b", "n_b")]
        yield batch.select(["a", "b"]).filter(pa.array([sketches_fit(*x, similarity) for x in zip(*cols, strict=True)], pa.bool_()))

    of = lambda c: sketches.select(F.col("key").alias(c), F.col("sketch").alias(f"own_{c}"), F.col("n").alias(f"n_{c}"))
    both = pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "own_a", "n_a", "own_b", "n_b")
    return stored(both.mapInArrow(by_batch(work), "a long, b long"), "plausible")


def verified(pairs: DataFrame, sets: DataFrame, similarity: Fraction) -> DataFrame:
    """The pairs a, b whose whole sets are alike."""

    def work(batch: pa.RecordBatch):
        own = [[np.frombuffer(v.as_buffer(), np.uint64) for v in column(batch, c)] for c in ("own_a", "own_b")]
        yield batch.select(["a", "b"]).filter(pa.array([alike(x, y, similarity) for x, y in zip(*own, strict=True)]))

    of = lambda c: sets.select(F.col("key").alias(c), F.col("own").alias(f"own_{c}"))
    return stored(pairs.join(of("a"), "a").join(of("b"), "b").select("a", "b", "own_a", "own_b").mapInArrow(by_batch(work), "a long, b long"), "alike")


def fingerprint_pairs(rows: DataFrame, radius: int = RADIUS) -> DataFrame:
    """a, b: candidates by SimHash. rows: key, fp. A key with the smallest one of its fingerprint, those of linked fingerprints with each other."""
    nodes = stored(rows.groupBy("fp").agg(F.min("key").alias("least"), F.count("*").alias("copies")), "nodes")
    of = lambda c: nodes.select(F.col("fp").alias(c), F.col("least").alias(f"least_{c}"))
    far = linked(nodes.select("fp"), radius).join(of("a"), "a").join(of("b"), "b").select(F.col("least_a").alias("a"), F.col("least_b").alias("b"))
    same = join_hot(rows, nodes.where("copies > 1"), ["fp"], "copies").where("key != least").select(F.col("least").alias("a"), F.col("key").alias("b"))
    return stored(far.union(same).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "simhash")


def similar_groups(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id, key (hash of the text), component_id, keep_key: groups of documents whose shingle sets are alike.

    Exact (shingles are told apart by 64-bit hashes). In one order of all shingles,
    two sets alike by t share a shingle among the first n - ceil(t n) + 1 of each,
    so these are dealt out as buckets. Sizes and places bound the overlap from
    above; sketches of one bit a shingle bound the difference from below; every
    pair that passes both is compared on its whole sets. Pairs of near SimHash
    fingerprints (of the distinct shingles) are taken first, so that the buckets
    only have to give pairs that these do not join. Large buckets
    first give only pairs of near rank, then the best ones of each two components,
    then all pairs that are not in one component by then: a group of near copies
    does not become pairs.

    component_id is the smallest doc_id of the group (null only where it holds
    nothing else), keep_key the smallest key of the rows that carry it.
    """
    t = Fraction(str(similarity))
    given = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text_of()).alias("key"), text_of().alias("text"))
    rows = stored(given.select("doc_id", "key"), "keys")
    total, distinct = rows.agg(F.count("*"), F.count_distinct("key")).first()
    if not total:
        return rows.select("doc_id", "key", F.col("doc_id").alias("component_id"), F.col("key").alias("keep_key"))
    given = given.select("key", "text")
    shared = docs.sparkSession.sparkContext.broadcast(common_shingles(given, total, shingle))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common, seen = shared.value, set()
        for batch in batches:
            keys = column(batch, "key").to_pylist()
            for lo, _, texts in text_slices(batch, 1_000_000):
                out: list[tuple[np.ndarray, int, int, bytes, int]] = []
                for key, text in zip(keys[lo : lo + len(texts)], texts, strict=True):
                    if total != distinct:
                        if key in seen:
                            continue
                        seen.add(key)
                    own = shingle_set(text, shingle)
                    out.append((prefix(own, common, t), len(own), key, parities(own), majority(own)))
                if out:
                    many = np.array([len(o[0]) for o in out])
                    starts = np.cumsum(many) - many
                    place = np.arange(many.sum()) - np.repeat(starts, many)
                    at = (np.repeat(np.array([o[1] for o in out], np.int64), many) << 32) | place
                    cols = np.concatenate([o[0] for o in out]).view(np.int64), at, np.repeat(np.array([o[2] for o in out], np.int64), many)
                    sketch = np.full(len(at), None, object)  # travels with the first row of each text
                    sketch[starts] = np.array([o[3] for o in out], object)
                    fp, rest = np.zeros(len(at), np.uint64), np.ones(len(at), bool)
                    fp[starts], rest[starts] = np.array([o[4] for o in out], np.uint64), False
                    yield pa.RecordBatch.from_arrays([*map(pa.array, cols), pa.array(fp.view(np.int64), mask=rest), pa.array(sketch, pa.binary())], schema=DEALT)

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketches: list[pa.RecordBatch] = []

        def tapped() -> Iterator[pa.RecordBatch]:
            for batch in batches:
                own = batch.filter(pc.is_valid(column(batch, "sketch")))
                if own.num_rows:
                    cols = [pa.nulls(own.num_rows, pa.int64()), column(own, "key"), pc.shift_right(column(own, "at"), 32), column(own, "fp"), column(own, "sketch")]
                    sketches.append(pa.RecordBatch.from_arrays(cols, schema=FOUND))
                yield batch

        for cols in whole_buckets(tapped(), ("token", "at", "key")):
            yield from sketches
            sketches.clear()
            if len(cols[0]):
                yield first_pairs(*cols, t)
        yield from sketches

    def further(batches: Iterator[pa.RecordBatch], best: int | None) -> Iterator[pa.RecordBatch]:
        words = tuple(f"w{i}" for i in range(SHORT // 8))
        for token, at, key, root, size, *cells in whole_buckets(split(batches, words), ("token", "at", "key", "root", "size", *words)):
            if len(token):
                yield from further_pairs(token, at, key, root, np.stack(cells, axis=1).view(np.uint64), size, t, best)

    def split(batches: Iterator[pa.RecordBatch], words: tuple[str, ...]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own = [v.as_py() for v in column(batch, "sketch")]
            cells = np.frombuffer(b"".join(map(folded, own)), np.int64).reshape(-1, len(words))
            size = np.minimum([len(v) for v in own], SHORT).astype(np.int64)
            cols = [column(batch, c) for c in ("token", "at", "key", "root")]
            yield pa.RecordBatch.from_arrays([*cols, pa.array(size), *(pa.array(np.ascontiguousarray(cells[:, i])) for i in range(len(words)))], names=["token", "at", "key", "root", "size", *words])

    dealt = given.mapInArrow(task(deal), "token long, at long, key long, fp long, sketch binary").repartition("token").sortWithinPartitions("token", "at", "key")
    found = stored(dealt.mapInArrow(task(first), "token long, x long, y long, fp long, sketch binary"), "found")
    sketches = found.where("sketch IS NOT NULL").select(F.col("x").alias("key"), F.col("y").alias("n"), "fp", "sketch")
    if total != distinct:
        sketches = stored(sketches.dropDuplicates(["key"]), "sketches")
    pairs = stored(found.where("token IS NULL AND sketch IS NULL").select(F.col("x").alias("a"), F.col("y").alias("b")).distinct(), "pairs")
    large = found.where("token IS NOT NULL").select("token", F.col("y").alias("at"), F.col("x").alias("key"))

    def alike_of(pairs: DataFrame) -> DataFrame:
        left = plausible(pairs, sketches, t)
        return verified(left, whole_sets(given, left.select(F.explode(F.array("a", "b")).alias("key")), total == distinct, shingle), t)

    def apart(pairs: DataFrame, labels: DataFrame) -> DataFrame:
        of = lambda c: labels.select(F.col("node").alias(c), F.col("root").alias(f"root_{c}"))
        told = pairs.join(of("a"), "a", "left").join(of("b"), "b", "left")
        return told.where(F.coalesce("root_a", "a") != F.coalesce("root_b", "b")).select("a", "b")

    def joined(labels: DataFrame, pairs: DataFrame) -> DataFrame:
        known = labels.select(F.col("node").alias("a"), F.col("root").alias("b"))
        return stored(components(known.union(alike_of(pairs))), "labels")

    # SimHash joins what its fingerprints bring together and whole sets confirm; the buckets then give all that is still apart.
    labels = stored(components(alike_of(fingerprint_pairs(sketches.select("key", "fp")))), "labels")
    labels = joined(labels, stored(apart(pairs, labels), "apart"))
    if large.limit(1).count():
        short, tested = stored(short_of(sketches), "short"), pairs
        # The best pairs of each two components join most of what belongs together; then all pairs that are still apart.
        for best in (BEST, None):
            told = large.join(labels, F.col("key") == F.col("node"), "left").select("token", "at", "key", F.coalesce("root", "key").alias("root"))
            told = told.join(short, "key").select("token", "at", "key", "root", "sketch")
            more = told.repartition("token").sortWithinPartitions("token", "at", "key").mapInArrow(task(partial(further, best=best)), "a long, b long").distinct()
            more = stored(more.join(tested, ["a", "b"], "left_anti"), "more")
            tested = tested.union(more)
            labels = joined(labels, more)
    named = rows.join(labels, F.col("key") == F.col("node"), "left").select("doc_id", "key", F.coalesce("root", "key").alias("root"))
    ids = named.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "key")).alias("least"), F.count("*").alias("members"))
    return join_hot(named, ids, ["root"], "members").select("doc_id", "key", F.col("least.doc_id").alias("component_id"), F.col("least.key").alias("keep_key"))


def one_of_each(docs: DataFrame, shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """docs with one row of each group of documents that are alike, directly or through others.

    The row with the smallest doc_id stays (a null id only where there is no
    other); of rows that share that id the one whose text has the smallest hash,
    and one of those that repeat both id and text.
    """
    groups = stored(similar_groups(docs, shingle, similarity), "groups")
    gone = groups.where(~(F.col("doc_id").eqNullSafe(F.col("component_id")) & (F.col("key") == F.col("keep_key")))).select("doc_id", "key").distinct()
    left = without(docs, gone, {"doc_id": docs.doc_id, "key": F.xxhash64(text_of())})
    rows, distinct = groups.agg(F.count("*"), F.count_distinct(F.struct(F.coalesce("doc_id", F.lit(0)), F.col("doc_id").isNull(), "key"))).first()
    return left if rows == distinct else left.dropDuplicates(["doc_id", "text"])


def op5_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir)).select("doc_id", "fingerprint", "component_id")
