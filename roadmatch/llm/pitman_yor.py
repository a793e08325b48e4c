"""Operator 8: scores of a hierarchical Pitman-Yor language model.

Three hierarchies. Classes in context: the CLASSES - 2 most frequent words, the end
and one class of all other words; each class is a context with its own restaurant of
the next token's class, and all contexts share the restaurant of classes as their
parent, whose base is uniform. Tables of the contexts are customers of the parent.

Words in context: every word has a restaurant of what follows it, as far as the
classes do not tell it. That of a word u without a class seats all next words, and
its parent is the distribution after the class of others. That of a word with a
class seats next words without one, and its parent is the word restaurant.

    p(w | u) = (max(c - d t, 0) + (THETA + d tables of u) base(w)) / (THETA + customers of u)
    base(w) = p(class of w | others) * (1, or p(w) / p(others) for a word without a class)

or, after a word u with a class,

    p(w | u) = p(class of w | u), times the first line with base(w) = p(w) / p(others)
               for a word without a class

The word restaurant holds every training token. Its base measure mixes an even share of the known words and one
unknown class (so that no odd string costs without bound) with a spelling, symbol
by symbol, in restaurants for the last 0 to 3 symbols; each of these has the
restaurant of one symbol less as its parent, down to the uniform distribution.
Tables of the word restaurant are customers of the spelling restaurants, and
their tables are customers of their parents.

Seating is sampled by Gibbs in sweeps: the customers of a dish leave and take seats
again, given all other seats; the number of tables is brought up to date between
groups of dishes. After the burn-in the predictive probabilities of the passes
are averaged.

Work is dealt in blocks of documents. A block sends each distinct word once, with
its count, to the word's shard; shards hold the counts and tables of all data and
send back one count and probability for each word asked for. Then it sends each
distinct pair of neighbouring words once, with its count and base, to the shard of
the first word, which holds that word's whole restaurant, seats it and sends back the
customers and tables of each pair and restaurant. There words are told apart by 48
bits (first words of one shard, and next words of one restaurant), and bases for
seating are rounded to 0.03 %. Shards are dealt by hash; each takes the discount of
its restaurants from its own pairs. Texts travel packed. Pairs of neighbouring
classes of all training tokens are counted in one pass without blocks. Contexts
have CLASSES ** 2 cells and spellings at most SYMBOLS ** 4 (about one and 3.4
million) whatever the input, so only these come to the driver and are broadcast.

Defined results: null text is the empty text (its end alone is scored); a text's
first token follows an end; repeated rows count as often as they are there;
without training rows all classes and symbols are equally likely; an empty table
gives no rows.
"""

from __future__ import annotations

import hashlib
import itertools
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import Interner, by_batch, column, crc32_mod, documents, removed, stored, task, text_of, text_slices, written

#: Symbols: 0 is the end of a word, 1 to 26 the letters; any other byte is two of the last 16.
LETTERS = 26
SYMBOLS = 1 + LETTERS + 16
DEPTH = 3
END = b"\n"  # the end token; no word holds white space
BLOCK_CHARS = 8_000_000
SHARD_CHARS = 100_000_000
#: Text whose pairs of words one shard holds, about.
PAIR_CHARS = 8_000_000
THETA = 1.0
#: Classes of words in context, the class of other words (0) and the end (1) among them.
CLASSES = 1024
#: Groups of dishes between which totals of tables are brought up to date, and sweeps in each pass over the words.
GROUPS = 4
INNER = 2
#: Share of the spelling in the base measure.
SPELLED = 0.1


def spelling_codes() -> tuple[np.ndarray, np.ndarray]:
    """For each byte its symbols (the second -1 for letters)."""
    first, second = np.empty(256, np.int64), np.full(256, -1, np.int64)
    for b in range(256):
        if ord("a") <= b <= ord("z"):
            first[b] = 1 + b - ord("a")
        else:
            first[b], second[b] = 1 + LETTERS + b // 16, 1 + LETTERS + b % 16
    first[ord("\n")], second[ord("\n")] = 0, -1
    return first, second


FIRST, SECOND = spelling_codes()


def spelled(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Cells (context and symbol as one number) of the words' symbols, and where each word's begin."""
    raw = np.frombuffer(b"".join([w + b"\n" if w != END else w for w in words]), np.uint8)
    pairs = np.stack((FIRST[raw], SECOND[raw]), axis=1).ravel()
    sym = pairs[pairs >= 0]
    ends = np.flatnonzero(sym == 0)
    starts = np.r_[0, ends[:-1] + 1]
    since = np.arange(len(sym)) - np.repeat(starts, ends - starts + 1)
    code = np.zeros(len(sym), np.int64)
    for back in range(DEPTH, 0, -1):
        prior = np.zeros(len(sym), np.int64)
        prior[back:] = sym[:-back]
        code = code * SYMBOLS + np.where(since >= back, prior, 0)
    return code * SYMBOLS + sym, starts


def reseat(customers: np.ndarray, base: np.ndarray, others: np.ndarray, discount: float, rng: np.random.Generator) -> np.ndarray:
    """Tables of each dish after its customers have taken seats.

    base: the parent's probability of the dish. others: theta + discount * tables
    of the other dishes of its restaurant. With i seated at t tables, the next
    customer opens one with odds (others + discount t) base to i - discount t.
    At every size the next sixteenth of those seated, at least one, sits down at
    once with the odds in the middle of the run.
    """
    order = np.argsort(-customers, kind="stable")
    c, rest, p0 = customers[order], others[order], base[order]
    tables = (c > 0).astype(np.float64)
    seated, most = 1, int(c[0]) if len(c) else 0
    while seated < most:
        n = int(np.searchsorted(-c, -seated, side="left"))  # dishes with more than `seated` customers
        step = max(1, seated // 16)
        own = discount * tables[:n]
        weight = np.maximum((rest[:n] + own) * p0[:n], 1e-300)
        p = weight / (weight + np.maximum(seated + (step - 1) / 2 - own, 1e-12))
        tables[:n] += rng.random(n) < p if step == 1 else rng.binomial(np.minimum(step, c[:n] - seated), p)
        seated += step
    out = np.empty(len(c), np.int64)
    out[order] = tables.astype(np.int64)
    return out


def swept(customers: np.ndarray, tables: np.ndarray, base: np.ndarray, room: np.ndarray, totals: np.ndarray, discount: float, rng: np.random.Generator) -> np.ndarray:
    """Tables of dishes after one sweep. room: the restaurant of each dish; totals: tables of each restaurant, brought up to date."""
    tables = tables.copy()
    group = rng.integers(GROUPS, size=len(customers))
    for g in range(GROUPS):
        at = np.flatnonzero(group == g)
        new = reseat(customers[at], base[at], THETA + discount * (totals[room[at]] - tables[at]), discount, rng)
        np.add.at(totals, room[at], new - tables[at])
        tables[at] = new
    return tables


def discount_of(counts: np.ndarray) -> float:
    one, two = int((counts == 1).sum()), int((counts == 2).sum())
    return float(np.clip(one / (one + 2 * two) if one else 0.5, 0.05, 0.95))


class Spelling:
    """Restaurants for 0 to DEPTH symbols of context; dense, of fixed size."""

    def __init__(self):
        self.customers = [np.zeros(SYMBOLS ** (k + 1), np.int64) for k in range(DEPTH + 1)]
        self.tables = [np.zeros_like(c) for c in self.customers]
        self.discount = [0.5] * (DEPTH + 1)

    def predictive(self) -> np.ndarray:
        """Probability of each deepest cell."""
        p = np.full(SYMBOLS, 1 / SYMBOLS)
        for k in range(DEPTH + 1):
            p = self.level(k, np.tile(p.reshape(-1, SYMBOLS), (1 if k == 0 else SYMBOLS, 1)).ravel() if k else p)
        return p

    def level(self, k: int, parent: np.ndarray) -> np.ndarray:
        c, t = self.customers[k].reshape(-1, SYMBOLS), self.tables[k].reshape(-1, SYMBOLS)
        d = self.discount[k]
        rest = THETA + d * t.sum(axis=1, keepdims=True)
        return ((np.maximum(c - d * t, 0) + rest * parent.reshape(-1, SYMBOLS)) / (THETA + c.sum(axis=1, keepdims=True))).ravel()

    def sweep(self, cells: np.ndarray, rng: np.random.Generator) -> None:
        """New seats everywhere; cells: customers of the deepest restaurants."""
        parents = [np.full(SYMBOLS, 1 / SYMBOLS)]
        for k in range(DEPTH):
            p = self.level(k, parents[-1])
            parents.append(np.tile(p.reshape(-1, SYMBOLS), (SYMBOLS, 1)).ravel())
        customers = cells
        for k in range(DEPTH, -1, -1):
            self.customers[k] = customers
            at = np.flatnonzero(customers)
            old = np.clip(self.tables[k], customers > 0, customers)
            self.discount[k] = discount_of(customers[at])
            tables = np.zeros_like(customers)
            tables[at] = swept(customers[at], old[at], parents[k][at], at // SYMBOLS, old.reshape(-1, SYMBOLS).sum(axis=1), self.discount[k], rng)
            self.tables[k] = tables
            if k:  # a context's parent lacks its first symbol
                customers = tables.reshape(SYMBOLS, -1).sum(axis=0)


class Contexts:
    """A restaurant of next classes for each class, and their common parent; dense, of fixed size."""

    def __init__(self, pairs: np.ndarray):
        """pairs: how often each class (column) follows each class (row) in the training tokens."""
        self.customers = pairs
        self.tables = (pairs > 0).astype(np.int64)
        self.discount = discount_of(pairs[pairs > 0])
        self.above = np.zeros(len(pairs), np.int64)  # tables of the parent

    def parent(self) -> np.ndarray:
        c, t, n = self.tables.sum(axis=0), self.above, len(self.above)
        d = discount_of(c[c > 0])
        return (np.maximum(c - d * t, 0) + (THETA + d * t.sum()) / n) / (THETA + c.sum())

    def sweep(self, rng: np.random.Generator) -> None:
        n = len(self.above)
        c = self.tables.sum(axis=0)
        at = np.flatnonzero(c)
        old = np.clip(self.above, c > 0, c)
        self.above = np.zeros(n, np.int64)
        self.above[at] = swept(c[at], old[at], np.full(len(at), 1 / n), np.zeros(len(at), np.int64), np.array([old.sum()]), discount_of(c[at]), rng)
        cells = np.flatnonzero(self.customers)
        new = np.zeros(n * n, np.int64)
        new[cells] = swept(self.customers.ravel()[cells], self.tables.ravel()[cells], self.parent()[cells % n], cells // n, self.tables.sum(axis=1), self.discount, rng)
        self.tables = new.reshape(n, n)

    def predictive(self) -> np.ndarray:
        c, t, d = self.customers, self.tables, self.discount
        return (np.maximum(c - d * t, 0) + (THETA + d * t.sum(axis=1, keepdims=True)) * self.parent()) / (THETA + c.sum(axis=1, keepdims=True))


def next_classes(pairs: np.ndarray, rng: np.random.Generator, burn_in: int, samples: int) -> np.ndarray:
    """Averaged predictive probability of each class after each class."""
    own, total = Contexts(pairs), np.zeros(pairs.shape)
    for sweep in range(burn_in + samples):
        own.sweep(rng)
        if sweep >= burn_in:
            total += own.predictive()
    return total / samples


class Classes(dict):
    """The class of each frequent word; 0 for all others."""

    def __missing__(self, word):
        return 0


@dataclass(frozen=True)
class Words:
    """The word restaurant as a whole."""

    customers: int
    distinct: int
    tables: int
    discount: float

    def base(self, spelling: np.ndarray) -> np.ndarray:
        """An even share of the known words and one class of unknown ones, mixed with the spelling."""
        return SPELLED * spelling + (1 - SPELLED) / (self.distinct + 1)

    def probability(self, c: np.ndarray, t: np.ndarray, base: np.ndarray) -> np.ndarray:
        return (np.maximum(c - self.discount * t, 0) + (THETA + self.discount * self.tables) * base) / (THETA + self.customers)


def spell(words: list[bytes], log_p: np.ndarray) -> np.ndarray:
    if not words:
        return np.zeros(0)
    out = np.empty(len(words))
    for lo in range(0, len(words), 100_000):
        cells, starts = spelled(words[lo : lo + 100_000])
        out[lo : lo + 100_000] = np.exp(np.add.reduceat(log_p[cells].astype(np.float64), starts))
    return np.maximum(out, 1e-300)


ASKED = pa.schema([("shard", pa.int32()), ("block", pa.int64()), ("words", pa.binary()), ("counts", pa.binary())])
ASKED_DDL = "shard int, block long, words binary, counts binary"
STATE = pa.schema([("shard", pa.int32()), ("words", pa.binary()), ("counts", pa.binary()), ("tables", pa.binary()), ("total", pa.binary())])
STATE_DDL = "shard int, words binary, counts binary, tables binary, total binary"
TOLD = pa.schema([("block", pa.int64()), ("shard", pa.int32()), ("counts", pa.binary()), ("log_p", pa.binary()), ("sole", pa.binary())])
TOLD_DDL = "block long, shard int, counts binary, log_p binary, sole binary"
PAIRS = pa.schema([("shard", pa.int32()), ("block", pa.int64()), *((n, pa.binary()) for n in ("words", "fan", "next", "alone", "base", "times"))])
PAIRS_DDL = "shard int, block long, words binary, fan binary, next binary, alone binary, base binary, times binary"
SEATED = pa.schema([("block", pa.int64()), ("shard", pa.int32()), ("discount", pa.float64()), *((n, pa.binary()) for n in ("held", "totals", "customers", "tables"))])
SEATED_DDL = "block long, shard int, discount double, held binary, totals binary, customers binary, tables binary"
#: Steps of a base's logarithm that is sent for seating.
STEPS = 4096
SCORED = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), *((n, pa.int64()) for n in ("n_tokens", "n_known", "train_tokens")), ("base_score", pa.float64()), ("score", pa.float64())])
SCORED_DDL = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"


def tokens(texts: list[str | None]) -> tuple[Interner, np.ndarray, np.ndarray]:
    """The block's words in order of first use, the number of each token, and tokens a text."""
    ids = Interner()
    ids[END]
    flat: list[np.ndarray] = []
    lens = np.zeros(len(texts), np.int64)
    for i, t in enumerate(texts):
        own = list(map(ids.__getitem__, (t or "").encode().lower().split()))
        own.append(0)
        lens[i] = len(own)
        flat.append(np.array(own, np.int32))
    return ids, np.concatenate(flat) if flat else np.zeros(0, np.int32), lens


def by_shard(words: list[bytes], shards: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the words by shard, and where each shard begins in it."""
    own = np.fromiter((zlib.crc32(w) % shards for w in words), np.int64, len(words))
    order = np.argsort(own, kind="stable")
    return order, np.searchsorted(own[order], np.arange(shards + 1))


def hashed(words: list[bytes]) -> np.ndarray:
    """48 bits for each word: a row of bytes."""
    return np.frombuffer(b"".join(hashlib.blake2b(w, digest_size=6).digest() for w in words), np.uint8).reshape(-1, 6)


def numbers(codes: list[bytes]) -> np.ndarray:
    """The numbers of rows that hashed has made."""
    rows = np.frombuffer(b"".join(codes), np.uint8).reshape(-1, 6)
    out = np.zeros((len(rows), 8), np.uint8)
    out[:, :6] = rows
    return out.view("<u8").ravel()


ZSTD = pa.Codec("zstd", 3)


def zipped(data: bytes) -> bytes:
    return len(data).to_bytes(8, "little") + ZSTD.compress(data, asbytes=True)


def unzipped(data: bytes) -> bytes:
    return ZSTD.decompress(data[8:], int.from_bytes(data[:8], "little"), asbytes=True)


def small(numbers: np.ndarray) -> bytes:
    """Whole numbers from 0 on in as few bytes each as the largest needs, compressed; the first byte tells how many."""
    size = next(s for s in (1, 2, 4, 8) if not len(numbers) or int(numbers.max()) < 1 << 8 * s)
    return zipped(bytes([size]) + numbers.astype(f"<u{size}").tobytes())


def large(data: bytes) -> np.ndarray:
    """The numbers that small has put together."""
    data = unzipped(data)
    return np.frombuffer(data, f"<u{data[0]}", offset=1).astype(np.int64)


def open_pairs(flat: np.ndarray, lens: np.ndarray, own: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, ...]:
    """The word before each token, which tokens the classes do not tell, and their distinct pairs.

    own: the class of each word; order: the words by shard. Pairs come as the place
    of the first word in order, the second word, and the pair of each such token.
    """
    before = np.r_[0, flat[:-1]].astype(np.int64)
    before[np.cumsum(lens) - lens] = 0  # a text's first token follows an end
    untold = (own[before] == 0) | (own[flat] == 0)
    place = np.empty(len(order), np.int64)
    place[order] = np.arange(len(order))
    pairs, at = np.unique(place[before[untold]] * len(order) + flat[untold], return_inverse=True)
    return before, untold, pairs // len(order), pairs % len(order), at


def seated_pairs(c: np.ndarray, base: np.ndarray, room: np.ndarray, rooms: int, sweeps: int, burn_in: int, rng: np.random.Generator) -> tuple[float, np.ndarray, np.ndarray]:
    """Discount, and tables of each dish (customers c, restaurant room) and restaurant, added up over the sweeps after the burn-in; one customer always has one table."""
    d, t = discount_of(c[c > 0]), (c > 0).astype(np.int64)
    totals = np.bincount(room, t, rooms).astype(np.int64)
    free, tables, all_tables = np.flatnonzero(c > 1), np.zeros_like(t), np.zeros_like(totals)
    for sweep in range(sweeps):
        t[free] = swept(c[free], t[free], base[free], room[free], totals, d, rng)
        if sweep >= burn_in:
            tables += t
            all_tables += totals
    return d, tables, all_tables


def pair_probability(c, tables, held, totals, d, base):
    """Predictive probability of a dish of c customers at so many tables, in a restaurant that holds held customers at totals tables."""
    return (c - d * tables + (THETA + d * totals) * base) / (THETA + held)


def packed(batches):
    """The rows (doc_id, text, held_out) of each block in a batch as one compressed value."""
    options = pa.ipc.IpcWriteOptions(compression="zstd")
    for batch in batches:
        block = column(batch, "block").to_numpy()
        order = np.argsort(block, kind="stable")
        rows = pa.Table.from_batches([batch]).select(["doc_id", "text", "held_out"])
        found, starts = np.unique(block[order], return_index=True)
        for one, lo, hi in zip(found, starts, [*starts[1:], len(order)], strict=True):
            own, sink = rows.take(pa.array(order[lo:hi])), pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, own.schema, options=options) as out:
                out.write_table(own)
            yield pa.RecordBatch.from_arrays([pa.array([one], pa.int64()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["block", "packed"])


def one_row(table: pa.Table, name: str) -> bytes:
    return table.column(name)[0].as_py()


def ordered_rows(data: pa.ChunkedArray) -> pa.Table:
    """The rows of one block."""
    rows = pa.concat_tables([pa.ipc.open_stream(x.as_py()).read_all() for x in data if x.is_valid])
    return rows.sort_by([("doc_id", "ascending"), ("text", "ascending")]).combine_chunks()


def score(docs: DataFrame, held_out, *, burn_in: int = 1, samples: int = 2, seed: int = 7, block_chars: int = BLOCK_CHARS, shard_chars: int = SHARD_CHARS, pair_chars: int = PAIR_CHARS, classes: int = CLASSES) -> DataFrame:
    """Scores of all docs under the model of those that are not held out (doc_id, held_out, counts and scores)."""
    spark = docs.sparkSession
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text"), held_out.alias("held_out"))
    chars = own.agg(F.sum(F.length("text") + 1)).first()[0] or 0
    n_blocks, n_shards = max(1, -(-chars // block_chars)), max(1, -(-chars // shard_chars))
    dealt = own.withColumn("block", F.pmod(F.xxhash64("doc_id", "text"), F.lit(n_blocks))).mapInArrow(task(packed), "block long, packed binary")

    def ask(questions: pa.Table) -> pa.Table:
        table = ordered_rows(questions.column("packed"))
        ids, flat, lens = tokens(table.column("text").to_pylist())
        words = list(ids)
        train = np.repeat(~table.column("held_out").to_numpy(), lens)
        counts = np.bincount(flat[train], minlength=len(words)).astype("<i8")
        order, cuts = by_shard(words, n_shards)
        rows = [
            {"shard": s, "block": one_of(questions), "words": zipped(b" ".join([words[i] for i in order[a:b]])), "counts": small(counts[order[a:b]])}
            for s, (a, b) in enumerate(itertools.pairwise(cuts.tolist()))
            if b > a
        ]
        return pa.Table.from_pylist(rows, ASKED)

    def one_of(table: pa.Table) -> int:
        return table.column("block")[0].as_py()

    asked = stored(dealt.groupBy("block").applyInArrow(ask, ASKED_DDL), "asked")

    def merge(table: pa.Table) -> pa.Table:
        all_counts: dict[bytes, int] = {}
        get = all_counts.get
        for data, counts in zip(table.column("words"), table.column("counts"), strict=True):
            for w, c in zip(unzipped(data.as_py()).split(b" "), large(counts.as_py()).tolist(), strict=True):
                if c:
                    all_counts[w] = get(w, 0) + c
        n = len(all_counts)
        if not n:
            return pa.Table.from_pylist([], STATE)
        row = {"shard": table.column("shard")[0].as_py(), "words": b" ".join(all_counts), "counts": np.fromiter(all_counts.values(), "<i8", n).tobytes(), "tables": np.ones(n, "<i8").tobytes(), "total": np.zeros(n, "<f8").tobytes()}
        return pa.Table.from_pylist([row], STATE)

    state, folder = written(asked.groupBy("shard").applyInArrow(merge, STATE_DDL), "state")

    def leading(batch: pa.RecordBatch):
        for words, counts in zip(column(batch, "words").to_pylist(), column(batch, "counts").to_pylist(), strict=True):
            ws, c = words.split(b" "), np.frombuffer(counts, "<i8")
            top = np.lexsort((np.array(ws, object), -c))[: classes + 1]
            yield pa.RecordBatch.from_arrays([pa.array([ws[i] for i in top], pa.binary()), pa.array(c[top])], names=["word", "n"])

    top = state.select("words", "counts").mapInArrow(by_batch(leading), "word binary, n long").where(F.col("word") != F.lit(END)).orderBy(F.desc("n"), "word").limit(classes - 2)
    class_of = Classes({END: 1} | {bytes(r.word): i for i, r in enumerate(top.collect(), 2)})  # fewer than `classes` rows

    def follow(batches):
        got = np.zeros(classes * classes, np.int64)
        for b in batches:
            for _, _, texts in text_slices(b, 2_000_000):
                for text in texts:
                    own = np.fromiter(map(class_of.__getitem__, (*text.encode().lower().split(), END)), np.int64)
                    np.add.at(got, np.r_[1, own[:-1]] * classes + own, 1)
        at = np.flatnonzero(got)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(got[at])], names=["cell", "n"])

    cells = own.where("NOT held_out").select("text").mapInArrow(follow, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    pairs = np.zeros(classes * classes, np.int64)  # at most this many rows come to the driver
    pairs[cells.column("cell").to_numpy()] = cells.column("n").to_numpy()
    after = next_classes(pairs.reshape(classes, classes), np.random.default_rng((seed, 1)), INNER * burn_in, INNER * samples)
    context = spark.sparkContext.broadcast((class_of, np.log10(after).astype(np.float32)))  # classes ** 2 numbers

    def sums(batch: pa.RecordBatch):
        for counts, tables in zip(column(batch, "counts").to_pylist(), column(batch, "tables").to_pylist(), strict=True):
            c = np.frombuffer(counts, "<i8")
            yield pa.RecordBatch.from_arrays([pa.array([int(x)]) for x in (c.sum(), len(c), (c == 1).sum(), (c == 2).sum(), np.frombuffer(tables, "<i8").sum())], names=["n", "v", "one", "two", "tables"])

    def counted(state: DataFrame):
        each = state.select("counts", "tables").mapInArrow(lambda bs: (x for b in bs for x in sums(b)), "n long, v long, one long, two long, tables long")
        return each.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in each.columns)).first()

    def cells_of(state: DataFrame) -> np.ndarray:
        def count(batches):
            for b in batches:
                for words, tables in zip(column(b, "words").to_pylist(), column(b, "tables").to_pylist(), strict=True):
                    ws, t = words.split(b" "), np.frombuffer(tables, "<i8")
                    got = np.zeros(SYMBOLS ** (DEPTH + 1), np.int64)
                    for lo in range(0, len(ws), 100_000):
                        cells, starts = spelled(ws[lo : lo + 100_000])
                        got += np.bincount(cells, np.repeat(t[lo : lo + 100_000], np.diff(np.r_[starts, len(cells)])), len(got)).astype(np.int64)
                    at = np.flatnonzero(got)
                    yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(got[at])], names=["cell", "n"])

        table = state.select("words", "tables").mapInArrow(count, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
        out = np.zeros(SYMBOLS ** (DEPTH + 1), np.int64)  # at most this many rows come to the driver
        out[table.column("cell").to_numpy()] = table.column("n").to_numpy()
        return out

    rng = np.random.default_rng(seed)
    spelling = Spelling()
    drawn: list[tuple[Words, np.ndarray]] = []
    for sweep in range(burn_in + samples):
        got = counted(state)
        whole = Words(got.n, got.v, got.tables, float(np.clip(got.one / (got.one + 2 * got.two) if got.one else 0.5, 0.05, 0.95)))
        cells = cells_of(state)
        for _ in range(2):
            spelling.sweep(cells, rng)
        log_p = np.log(spelling.predictive()).astype(np.float32)
        shared = spark.sparkContext.broadcast(log_p)  # SYMBOLS ** 4 numbers
        keep = sweep >= burn_in
        if keep:
            drawn.append((whole, shared))

        def seat(batches, shared=shared, whole=whole, keep=keep, sweep=sweep):
            for b in batches:
                for row in b.to_pylist():
                    words, c, t = row["words"].split(b" "), np.frombuffer(row["counts"], "<i8"), np.frombuffer(row["tables"], "<i8")
                    base = whole.base(spell(words, shared.value))
                    total = np.frombuffer(row["total"], "<f8")
                    if keep:
                        total = total + whole.probability(c, t, base)
                    own_rng = np.random.default_rng((seed, sweep, row["shard"]))
                    room, tables = np.zeros(len(c), np.int64), np.array([whole.tables])
                    for _ in range(INNER):
                        t = swept(c, t, base, room, tables, whole.discount, own_rng)
                    row |= {"tables": t.astype("<i8").tobytes(), "total": total.astype("<f8").tobytes()}
                    yield pa.RecordBatch.from_pylist([row], STATE)

        old = folder
        state, folder = written(state.mapInArrow(seat, STATE_DDL), "state")
        removed(spark, old)
    n_train, n_distinct = drawn[-1][0].customers, drawn[-1][0].distinct

    def frequent(batches):
        for b in batches:
            for words, total in zip(column(b, "words").to_pylist(), column(b, "total").to_pylist(), strict=True):
                own = np.fromiter(map(context.value[0].__getitem__, words.split(b" ")), np.int64) > 0
                yield pa.RecordBatch.from_arrays([pa.array([float(np.frombuffer(total, "<f8")[own].sum())])], names=["p"])

    known = state.select("words", "total").mapInArrow(frequent, "p double").agg(F.coalesce(F.sum("p"), F.lit(0.0))).first()[0] / len(drawn)
    log_others = float(np.log10(max(1 - known, 1e-12)))

    def answer(questions: pa.Table, known: pa.Table) -> pa.Table:
        where: dict[bytes, int] = {}
        counts, log_p = np.zeros(1, "<i8"), np.zeros(1)
        if known.num_rows:
            words = one_row(known, "words").split(b" ")
            where = dict(zip(words, range(len(words)), strict=True))
            counts = np.r_[np.frombuffer(one_row(known, "counts"), "<i8"), 0]
            log_p = np.r_[np.log10(np.frombuffer(one_row(known, "total"), "<f8") / len(drawn)), 0.0]
        none = len(counts) - 1
        asks, met = np.zeros(len(counts), np.int64), Interner()  # blocks that ask each word; words never trained on come after the others
        asked_at = []
        for data in questions.column("words"):
            words = unzipped(data.as_py()).split(b" ")
            at = np.fromiter((where.get(w, none) for w in words), np.int64, len(words))
            for i in np.flatnonzero(at == none).tolist():
                at[i] = len(counts) + met[words[i]]
            asks = np.r_[asks, np.zeros(len(counts) + len(met) - len(asks), np.int64)]
            asks[at] += 1
            asked_at.append(at.astype(np.int32))
        if met:
            zero, unseen = np.zeros(len(met)), list(met)
            log_p = np.r_[log_p, np.log10(np.mean([w.probability(zero, zero, w.base(spell(unseen, s.value))) for w, s in drawn], axis=0))]
            counts = np.r_[counts, zero.astype(np.int64)]
        rows = [
            {"block": block, "shard": shard, "counts": small(counts[at]), "log_p": log_p[at].astype("<f4").tobytes(), "sole": small(asks[at] == 1)}
            for block, shard, at in zip(questions.column("block").to_pylist(), questions.column("shard").to_pylist(), asked_at, strict=True)
        ]
        return pa.Table.from_pylist(rows, TOLD)

    told = asked.select("shard", "block", "words").groupBy("shard").cogroup(state.select("shard", "words", "counts", "total").groupBy("shard")).applyInArrow(answer, TOLD_DDL)

    n_pair_shards = max(1, -(-chars // pair_chars))

    both = dealt.unionByName(told, allowMissingColumns=True)  # texts and what their words come to, dealt once for the next two steps

    def block_of(rows: pa.Table) -> tuple[np.ndarray | pa.Table, ...]:
        """A block's rows, its words, tokens, tokens a text; the class, count and base of each word, and whether no other block holds it; the words by pair shard and where these begin."""
        table = ordered_rows(rows.column("packed"))
        ids, flat, lens = tokens(table.column("text").to_pylist())
        words = list(ids)
        own = np.fromiter(map(context.value[0].__getitem__, words), np.int64, len(words))
        order, cuts = by_shard(words, n_shards)
        counts, log_p, sole = np.zeros(len(words), np.int64), np.zeros(len(words)), np.zeros(len(words), bool)
        for s, c, p, one in zip(*(rows.column(n).to_pylist() for n in ("shard", "counts", "log_p", "sole")), strict=True):
            if s is not None:
                at = order[cuts[s] : cuts[s + 1]]
                counts[at], log_p[at], sole[at] = large(c), np.frombuffer(p, "<f4"), large(one)
        log_base = context.value[1][0, own].astype(np.float64) + np.where(own > 0, 0.0, log_p - log_others)
        return table, words, flat, lens, own, counts, log_base, sole, *by_shard(words, n_pair_shards)

    def ask_pairs(rows: pa.Table) -> pa.Table:
        table, words, flat, lens, own, _, log_base, sole, order, cuts = block_of(rows)
        _, untold, first, second, at = open_pairs(flat, lens, own, order)
        train = np.repeat(~table.column("held_out").to_numpy(), lens)
        times = np.bincount(at[train[untold]], minlength=len(first))
        alone = sole[order[first]] | sole[second]  # no other block holds such a pair
        fan, where, code = np.bincount(first, minlength=len(words)), np.searchsorted(first, cuts), hashed(words)
        steps = log_base[second] - np.where(own[order[first]] > 0, float(context.value[1][0, 0]), 0.0)  # after a word with a class the class of others is told
        steps = np.where(alone & (times < 2), 0, np.clip(np.rint(-STEPS * steps), 0, 65535)).astype("<u2")  # one customer needs no base
        out = []
        for s, (a, b) in enumerate(itertools.pairwise(cuts.tolist())):
            if b > a:
                mine = slice(where[s], where[s + 1])
                out.append({
                    "shard": s, "block": one_of(rows), "words": code[order[a:b]].tobytes(), "fan": small(fan[a:b]), "next": code[second[mine][~alone[mine]]].tobytes(),
                    "alone": small(alone[mine]), "base": zipped(steps[mine].tobytes()), "times": small(times[mine]),
                })
        return pa.Table.from_pylist(out, PAIRS)

    def seat_pairs(table: pa.Table) -> pa.Table:
        get = lambda n: [x.as_py() for x in table.column(n)]
        fan, times = ([large(x) for x in get(n)] for n in ("fan", "times"))
        words, place = np.unique(numbers(get("words")), return_inverse=True)
        alone = np.concatenate([large(x) for x in get("alone")]) > 0
        after, met = np.unique(numbers(get("next")), return_inverse=True)
        dish = np.empty(len(alone), np.int64)
        dish[~alone], dish[alone] = met, len(after) + np.arange(int(alone.sum()))
        dishes = len(after) + int(alone.sum()) + 1
        key, at = np.unique(np.repeat(place, np.concatenate(fan)) * dishes + dish, return_inverse=True)
        c = np.bincount(at, np.concatenate(times), len(key)).astype(np.int64)
        base, room = np.zeros(len(key)), key // dishes
        base[at] = 10.0 ** (np.frombuffer(b"".join(map(unzipped, get("base"))), "<u2") / -STEPS)
        rng = np.random.default_rng((seed, 2, table.column("shard")[0].as_py()))
        d, tables, totals = seated_pairs(c, base, room, len(words), INNER * (burn_in + samples), INNER * burn_in, rng)
        held = np.bincount(room, c, len(words)).astype(np.int64)
        own, pairs = (np.cumsum([0, *map(len, x)]).tolist() for x in (fan, times))
        rows = []
        for i, (b, s) in enumerate(zip(get("block"), get("shard"), strict=True)):
            u, p = place[own[i] : own[i + 1]], at[pairs[i] : pairs[i + 1]]
            rows.append({"block": b, "shard": s, "discount": d, "held": small(held[u]), "totals": small(totals[u]), "customers": small(c[p]), "tables": small(tables[p])})
        return pa.Table.from_pylist(rows, SEATED)

    seated = both.groupBy("block").applyInArrow(ask_pairs, PAIRS_DDL).groupBy("shard").applyInArrow(seat_pairs, SEATED_DDL)
    kept = INNER * samples

    def finish(rows: pa.Table, answers: pa.Table) -> pa.Table:
        table, words, flat, lens, own, counts, log_base, _, order, cuts = block_of(rows)
        before, untold, first, second, at = open_pairs(flat, lens, own, order)
        where = np.searchsorted(first, cuts)
        log_p = np.zeros(len(first))
        for s, d, *got in zip(*(answers.column(n).to_pylist() for n in ("shard", "discount", "held", "totals", "customers", "tables")), strict=True):
            held, totals, customers, tables = map(large, got)
            mine = slice(where[s], where[s + 1])
            u = first[mine] - cuts[s]
            base = 10.0 ** (log_base[second[mine]] - np.where(own[order[first[mine]]] > 0, float(context.value[1][0, 0]), 0.0))
            log_p[mine] = np.log10(pair_probability(customers, tables / kept, held[u], totals[u] / kept, d, base))
        base = np.log10((counts + 1) / (n_train + n_distinct + 1))
        starts = np.cumsum(lens) - lens
        u, w = own[before], own[flat]
        log_token = np.where((u > 0) | ~untold, context.value[1][u, w].astype(np.float64), 0.0)
        log_token[untold] += log_p[at]
        add = lambda x: np.add.reduceat(x, starts)
        held = table.column("held_out").combine_chunks()
        return pa.Table.from_arrays(
            [table.column("doc_id").combine_chunks(), held, pa.array(lens), pa.array(add((counts > 0).astype(np.int64)[flat])), pa.array(np.full(len(lens), n_train)), pa.array(add(base[flat])), pa.array(add(log_token))], schema=SCORED
        )

    return both.groupBy("block").cogroup(seated.groupBy("block")).applyInArrow(finish, SCORED_DDL)


def perplexity(scored: DataFrame) -> DataFrame:
    """held_out, tokens, perplexity of the model and of the add-one base, over all tokens of each part."""
    each = lambda c: F.pow(F.lit(10.0), -F.sum(c) / F.sum("n_tokens"))
    return scored.groupBy("held_out").agg(F.sum("n_tokens").alias("tokens"), each("score").alias("perplexity"), each("base_score").alias("base_perplexity"))


def op8_pitman_yor(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(documents(spark, sf_dir).select("doc_id", "text"), crc32_mod("doc_id", 7) == 2)
