"""Operator 1: token ids in a binary store, one shared zstandard dictionary.

Each row of the store's ``segments`` table holds one segment, a byte string:

    4 bytes  magic ``TKS1``
    1 byte   bytes per id (2 when every id fits, else 4)
    32 bytes SHA-256 of the dictionary (of nothing: no dictionary)
    8 bytes  number of documents n
    8 bytes  position of the segment's first id within its part
    n bytes  1 where the doc_id is null
    8n bytes doc_id (0 where null)
    8n bytes ids of each document
    8(n+1)   offsets of the frames
    rest     one zstandard frame for each document

Beside it lie ``dictionary`` (hash, bytes) and ``parts`` (part, position of its
first id). A document is read by its frame alone. Defined results: null text is
the empty text (only the end id); null doc_ids sort first; repeated doc_ids are
kept, in order of text; an empty table gives an empty store.
"""

from __future__ import annotations

import hashlib
import os
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import accumulate

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import column, scratch_dir, sliced, text_of
from roadmatch.llm.pair_bpe import byte_alphabet

MAGIC = b"TKS1"
HEAD = struct.Struct("<4sB32sqq")
SEGMENT_BYTES = 4 << 20
CACHE_WORDS = 1_100_000


class WordEncoder:
    """The library's encoding, kept for each run between ASCII white space.

    Sound where the tokenizer drops white space and cuts at it: a text's ids are
    then those of its runs in order. A text that holds an added token's first
    two characters goes to the library whole.
    """

    def __init__(self, path: str, cache_words: int = CACHE_WORDS):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        self.marks = tuple({t.content[:2].encode() for t in self.library.get_added_tokens_decoder().values()})
        self.width = 2 if self.library.get_vocab_size(with_added_tokens=True) <= 1 << 16 else 4
        single = (c for c in "~^|;:!?" if len(self.library.encode(c, add_special_tokens=False).ids) == 1)
        self.bar = next(single, None)
        self.bar_id = self.library.encode(self.bar, add_special_tokens=False).ids[0] if self.bar else None
        one = lambda c: np.array(self.library.encode(c, add_special_tokens=False).ids, "<u4").tobytes()
        self.lower = all(one(c) == one(c.lower()) for c in ("AZ", "Qx", "MIT"))
        # A comma or stop after a letter or digit, at the end of a run, is a piece of its own.
        self.stops = {c.encode(): one(c) for c in ",." if one(f"a{c}") == one("a") + one(c) and one(f"7{c}") == one("7") + one(c)}
        # Bytes that are ASCII letters only are left alone before the model sees them, where these show it.
        model = self.library.model.tokenize
        probes = ("hello", "aaaaaa", "thtionering", "zq")
        self.model = model if self.lower and all([x.id for x in model(w)] == self.library.encode(w, add_special_tokens=False).ids for w in probes) else None
        # Letters up to U+00FF are composed already; the model sees the stand-ins of their bytes.
        table = dict(enumerate(byte_alphabet()))
        probes = ("élan", "schön", "ñÇÀ", "ß")
        seen = [x.lower().encode().decode("latin-1").translate(table) for x in probes]
        same = self.model and all([x.id for x in model(a)] == self.library.encode(b, add_special_tokens=False).ids for a, b in zip(seen, probes, strict=True))
        self.bytewise = table if same else None
        self.once: dict[bytes, bytes] = {}
        self.cache: dict[bytes, bytes] = {}
        self.cache_words = cache_words

    def learn(self, words: list[bytes]) -> None:
        """Enter the ids of words, which end with what the tokenizer splits off, or go to the library."""
        cache, stops = self.cache, self.stops
        stemmed = [w for w in words if w[-1:] in stops and (w[-2:-1].isalnum() or len(w) > 1 and w[-2] > 127 and w[:-1].decode()[-1].isalnum())]
        rest = set(words).difference(stemmed)
        fresh = {stem for w in stemmed if (stem := w[:-1]) not in cache}
        self.ask(list(rest | fresh))
        # A word that is new altogether is seldom met again: only its stem is kept.
        self.once = {w: cache[w[:-1]] + stops[w[-1:]] for w in stemmed if w[:-1] in fresh}
        cache.update([(w, cache[w[:-1]] + stops[w[-1:]]) for w in stemmed if w not in self.once])

    def ask(self, words: list[bytes]) -> None:
        """Enter the library's ids. A word of plain letters needs only its model; most others go to it
        together, set apart by a one-id mark."""
        cache, model = self.cache, self.model
        rest = []
        for w in words:
            if model and w.isalpha():
                cache[w] = pack_ids([x.id for x in model(w.decode())])
            elif self.bytewise and (t := w.decode()).isalpha() and max(t) <= "\xff":
                cache[w] = pack_ids([x.id for x in model(t.lower().encode().decode("latin-1").translate(self.bytewise))])
            else:
                rest.append(w)
        plain = [w for w in rest if self.bar and self.bar.encode() not in w and not any(m in w for m in self.marks)]
        for lo in range(0, len(plain), 500):
            part = plain[lo : lo + 500]
            ids = np.array(self.library.encode_batch_fast([f" {self.bar} ".join([w.decode() for w in part])], add_special_tokens=False)[0].ids, "<u4")
            cuts = np.flatnonzero(ids == self.bar_id).tolist()
            data = ids.tobytes()
            cache.update([(w, data[4 * a : 4 * b]) for w, a, b in zip(part, [0, *(c + 1 for c in cuts)], [*cuts, len(ids)], strict=True)])
        rest = list(set(rest).difference(plain))
        if rest:
            got = self.library.encode_batch_fast([w.decode() for w in rest], add_special_tokens=False)
            cache.update((w, pack_ids(e.ids)) for w, e in zip(rest, got, strict=True))

    def encode(self, raw: list[bytes]) -> list[bytes]:
        """Ids of each text (given in UTF-8) as little-endian unsigned 32-bit integers."""
        words = [r.lower().split() for r in raw] if self.lower else [r.split() for r in raw]
        get = self.cache.get
        found = [[*map(get, w)] for w in words]
        lists, places, unknown = [], [], []
        for ws, vs in zip(words, found, strict=True):
            at = -1
            try:
                while True:
                    at = vs.index(None, at + 1)
                    lists.append(vs)
                    places.append(at)
                    unknown.append(ws[at])
            except ValueError:
                pass
        if unknown:
            missing = set(unknown)
            if len(self.cache) + len(missing) > self.cache_words:  # what is in use stays
                self.cache = {w: v for ws, vs in zip(words, found, strict=True) for w, v in zip(ws, vs, strict=True) if v is not None}
            self.learn(list(missing))
            cache, once = self.cache, self.once
            for vs, at, w in zip(lists, places, unknown, strict=True):
                vs[at] = once[w] if w in once else cache[w]
            self.once = {}
        return [
            pack_ids(self.library.encode(r.decode(), add_special_tokens=False).ids) if any(m in r for m in self.marks) else b"".join(vs)
            for r, vs in zip(raw, found, strict=True)
        ]


def pack_ids(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


@lru_cache(maxsize=4)
def encoder(path: str) -> WordEncoder:
    return WordEncoder(path)


def narrow(ids: bytes, width: int) -> bytes:
    return np.frombuffer(ids, "<u4").astype("<u2").tobytes() if width == 2 else ids


def wide(ids: bytes, width: int) -> bytes:
    return np.frombuffer(ids, "<u2").astype("<u4").tobytes() if width == 2 else ids


def pack_segment(width: int, digest: bytes, first: int, doc_ids: list[int | None], counts: list[int], frames: list[bytes]) -> bytes:
    n = len(doc_ids)
    return b"".join(
        (
            HEAD.pack(MAGIC, width, digest, n, first),
            bytes(d is None for d in doc_ids),
            np.array([d or 0 for d in doc_ids], "<i8").tobytes(),
            np.array(counts, "<i8").tobytes(),
            np.array([0, *accumulate(map(len, frames))], "<i8").tobytes(),
            *frames,
        )
    )


class Segment:
    """Reads single documents of a segment."""

    def __init__(self, data: bytes, dictionaries: dict[bytes, bytes]):
        magic, self.width, digest, self.n, self.first = HEAD.unpack_from(data)
        if magic != MAGIC:
            raise ValueError("not a token segment")
        if digest not in dictionaries:
            raise ValueError("the segment's dictionary is missing")
        own = dictionaries[digest]
        self.zip = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(own) if own else None)
        at, n = HEAD.size, self.n
        nulls = data[at : at + n]
        ids = np.frombuffer(data, "<i8", n, at + n)
        self.doc_ids = [None if z else int(d) for z, d in zip(nulls, ids, strict=True)]
        self.counts = np.frombuffer(data, "<i8", n, at + 9 * n)
        self.starts = self.first + np.cumsum(self.counts) - self.counts
        self.offsets = np.frombuffer(data, "<i8", n + 1, at + 17 * n)
        self.data, self.body = data, at + 17 * n + 8 * (n + 1)

    def ids(self, i: int) -> bytes:
        frame = self.data[self.body + self.offsets[i] : self.body + self.offsets[i + 1]]
        return wide(self.zip.decompress(frame), self.width)


def train_dictionary(docs: DataFrame, path: str, end_id: int, sample_docs: int, sample_chars: int, dict_bytes: int) -> bytes:
    """A dictionary from at most ``sample_docs`` documents of at most ``sample_chars`` characters.

    The sample is the rows with the smallest hash of the id. Nothing if the
    sample is too small to train on.
    """
    h = F.xxhash64("doc_id")
    lowest = docs.select(h.alias("h")).orderBy("h").limit(sample_docs).agg(F.max("h")).first()[0]  # numbers only
    rows = docs.where((h <= lowest) & F.length("text").between(1, sample_chars)).select(h.alias("h"), "text").limit(2 * sample_docs).collect() if lowest is not None else []
    rows.sort()
    own = encoder(path)
    end = np.array([end_id], "<u4").tobytes()
    samples = [narrow(x + end, own.width) for x in own.encode([r.text.encode() for r in rows])]
    if len(samples) < 16 or sum(map(len, samples)) < 10 * dict_bytes:
        return b""
    try:
        return zstandard.train_dictionary(dict_bytes, samples).as_bytes()
    except zstandard.ZstdError:
        return b""


def write(
    docs: DataFrame, folder: str, path: str, end_id: int, *, level: int = 1, sample_docs: int = 400, sample_chars: int = 20_000, dict_bytes: int = 32_768
) -> str:
    """Encode every whole text and write the store in ascending doc_id order."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text"))
    dictionary = train_dictionary(docs, path, end_id, sample_docs, sample_chars, dict_bytes)
    digest = hashlib.sha256(dictionary).digest()
    spark.createDataFrame([(digest, dictionary)], "hash binary, bytes binary").coalesce(1).write.parquet(f"{folder}/dictionary")

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, part, done = encoder(path), TaskContext.get().partitionId(), 0
        learned = zstandard.ZstdCompressionDict(dictionary) if dictionary else None
        if learned:
            learned.precompute_compress(level)
        packer = zstandard.ZstdCompressor(level=level, dict_data=learned)
        end = np.array([end_id], "<u4").tobytes()
        doc_ids: list = []
        counts: list = []
        frames: list = []
        first = size = 0

        def flush():
            nonlocal doc_ids, counts, frames, first, size
            known = [d for d in doc_ids if d is not None]
            row = {
                "part": [part], "first_id": [first], "n_docs": [len(doc_ids)], "n_ids": [sum(counts)],
                "doc_id_min": [min(known, default=None)], "doc_id_max": [max(known, default=None)], "segment": [pack_segment(own.width, digest, first, doc_ids, counts, frames)],
            }
            doc_ids, counts, frames, size, first = [], [], [], 0, done
            return pa.RecordBatch.from_pydict(row, SEGMENTS)

        for batch in batches:
            ids, texts = column(batch, "doc_id").to_pylist(), column(batch, "text").cast(pa.binary()).to_pylist()
            for lo, hi in sliced(texts):
                for d, code in zip(ids[lo:hi], own.encode(texts[lo:hi]), strict=True):
                    code += end
                    doc_ids.append(d)
                    counts.append(len(code) // 4)
                    frames.append(packer.compress(narrow(code, own.width)))
                    done += counts[-1]
                    size += len(frames[-1])
                    if size >= SEGMENT_BYTES:
                        yield flush()
        if doc_ids:
            yield flush()

    ordered = docs.repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    ordered.mapInArrow(encode, SEGMENTS_DDL).write.parquet(f"{folder}/segments")
    # One number for each part of the write: bounded by the number of tasks.
    totals = spark.read.parquet(f"{folder}/segments").groupBy("part").agg(F.sum("n_ids").alias("n")).orderBy("part").collect()
    first = [0, *accumulate(r.n for r in totals)]
    spark.createDataFrame([(r.part, a) for r, a in zip(totals, first, strict=False)], "part int, part_start long").coalesce(1).write.parquet(f"{folder}/parts")
    return folder


SEGMENTS_DDL = "part int, first_id long, n_docs long, n_ids long, doc_id_min long, doc_id_max long, segment binary"
SEGMENTS = pa.schema(
    [("part", pa.int32()), *((n, pa.int64()) for n in ("first_id", "n_docs", "n_ids", "doc_id_min", "doc_id_max")), ("segment", pa.binary())]
)
READ = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.binary())])
DIGEST = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])


def read(spark: SparkSession, folder: str, *, digest_only: bool = False, doc_ids: tuple[int, int] | None = None) -> DataFrame:
    """Documents of a store: doc_id, start, n_tokens, and ids (bytes) or their crc32.

    doc_ids: a closed range; segments outside it are skipped by the scan and
    only the frames asked for are decompressed.
    """
    dictionaries = {bytes(r.hash): bytes(r.bytes) for r in spark.read.parquet(f"{folder}/dictionary").collect()}  # one row, of bounded size
    parts = F.broadcast(spark.read.schema("part int, part_start long").parquet(f"{folder}/parts"))  # a row for each task of the write
    schema = DIGEST if digest_only else READ
    segments = spark.read.schema(SEGMENTS_DDL).parquet(f"{folder}/segments")
    if doc_ids:
        segments = segments.where((F.col("doc_id_max") >= doc_ids[0]) & (F.col("doc_id_min") <= doc_ids[1]))

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for data, base in zip(column(batch, "segment"), column(batch, "part_start").to_pylist(), strict=True):
                own = Segment(data.as_py(), dictionaries)
                which = [i for i, d in enumerate(own.doc_ids) if doc_ids is None or d is not None and doc_ids[0] <= d <= doc_ids[1]]
                ids = (own.ids(i) for i in which)
                last = [zlib.crc32(x) for x in ids] if digest_only else list(ids)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([own.doc_ids[i] for i in which], pa.int64()), pa.array([int(own.starts[i]) + base for i in which], pa.int64()), pa.array([int(own.counts[i]) for i in which], pa.int64()), pa.array(last, schema.types[3])], schema=schema,
                )

    ddl = "doc_id long, start long, n_tokens long, " + ("ids_crc32 long" if digest_only else "ids binary")
    return segments.join(parts, "part").select("segment", "part_start").mapInArrow(decode, ddl)


def op1_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    from roadmatch import _tokenizer_assets

    folder = write(spark.read.parquet(f"{sf_dir}/documents.parquet"), scratch_dir(spark, "tokens"), _tokenizer_assets.path("word_bpe_49k.json"), 2)
    return read(spark, folder, digest_only=True)
