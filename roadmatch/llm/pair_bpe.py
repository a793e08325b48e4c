"""Operator 6: byte-level BPE by an index of pair occurrences.

The distinct pieces of a partition that are not known yet are laid out as one
array of symbols. An index maps the rank of each pair to all its positions; the
active ranks are applied in ascending order, each to all its positions at once,
and the lists of the pairs beside a merge are updated. Pieces never touch, so
this gives what merging each piece by itself gives.

Defined results: null text is the empty text (no ids, empty decoded text); the
special token's string is one id, as in the library; repeated rows are kept.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from roadmatch.llm.common import KEPT, by_batch, column, text_of, text_slices, widened

CACHE_PIECES = 450_000
SLICE_CHARS = 3_000_000
NO_IDS = np.zeros(0, np.int32)


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte in a byte-level vocabulary."""
    kept = [*range(33, 127), *range(161, 173), *range(174, 256)]
    names = {b: chr(b) for b in kept}
    names |= {b: chr(256 + i) for i, b in enumerate(x for x in range(256) if x not in names)}
    return [names[b] for b in range(256)]


class PairIndexBpe:
    def __init__(self, path: str, cache_pieces: int = CACHE_PIECES):
        from roadmatch import _tokenizer_assets
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        alphabet = byte_alphabet()
        back = {c: b for b, c in enumerate(alphabet)}
        self.of_byte = np.array([vocab[c] for c in alphabet], np.int64)
        self.size = max(max(vocab.values()), *(t["id"] for t in spec["added_tokens"]), 0) + 1
        self.bytes_of: list[bytes] = [b""] * self.size
        for word, i in vocab.items():
            self.bytes_of[i] = bytes(back[c] for c in word) if all(c in back for c in word) else word.encode()
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        left = np.array([vocab[a] for a, _ in pairs], np.int64)
        right = np.array([vocab[b] for _, b in pairs], np.int64)
        self.left, self.right, self.made = left, right, np.array([vocab[a + b] for a, b in pairs], np.int64)
        codes = left * self.size + right
        order = np.argsort(codes, kind="stable")
        self.codes, self.ranks = codes[order], order
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.bytes_of_special = {i: s.encode() for s, i in self.special.items()}
        self.special_split = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.pieces = regex.compile(_tokenizer_assets.PATTERN).findall
        self.loose_space = re.compile(r" (?!\S)").search
        self.cache_pieces = cache_pieces
        self.written = [str(i) for i in range(self.size)]
        self.lead: dict[str, bytes] = {}
        self.inner: dict[str, bytes] = {}
        self.odd: dict[tuple[str, str], bytes] = {}  # runs that are not decoded to themselves
        # A comma or stop after a letter or digit, at the end of a run, is a piece of its own.
        self.stops = {c: f",{','.join(map(str, self.encode(c)))}".encode() for c in ",."}

    def rank_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Rank of each pair, -1 for none."""
        code = a * self.size + b
        at = np.minimum(np.searchsorted(self.codes, code), len(self.codes) - 1)
        return np.where(self.codes[at] == code, self.ranks[at], -1)

    def encode_pieces(self, pieces: list[str]) -> tuple[list[int], list[int]]:
        """The pieces' ids in a row, and where each piece's begin (and the last ends)."""
        raw = [p.encode() for p in pieces]
        sizes = np.array([len(r) for r in raw], np.int64)
        if not sizes.sum():
            return [], [0] * (len(raw) + 1)
        sym = self.of_byte[np.frombuffer(b"".join(raw), np.uint8)]
        n = len(sym)
        ends = np.cumsum(sizes)
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        after[ends[sizes > 0] - 1] = -1
        before[(ends - sizes)[sizes > 0]] = -1
        alive = np.ones(n, bool)
        index: dict[int, list[np.ndarray]] = {}
        active: list[int] = []

        def add(at: np.ndarray) -> None:
            """Enter the pairs that begin at these positions."""
            at = at[after[at] >= 0]
            rank = self.rank_of(sym[at], sym[after[at]])
            at, rank = at[rank >= 0], rank[rank >= 0]
            if not len(at):
                return
            order = np.argsort(rank, kind="stable")
            at, rank = at[order], rank[order]
            cuts = np.flatnonzero(rank[1:] != rank[:-1]) + 1
            for r, group in zip(rank[np.r_[0, cuts]].tolist(), np.split(at, cuts), strict=True):
                if r not in index:
                    index[r] = []
                    heapq.heappush(active, r)
                index[r].append(group)

        add(np.arange(n))
        while active:
            r = heapq.heappop(active)
            lists = index.pop(r)
            at = np.sort(np.concatenate(lists) if len(lists) > 1 else lists[0])
            at = at[np.r_[True, at[1:] != at[:-1]]]
            a, b = self.left[r], self.right[r]
            at = at[alive[at] & (sym[at] == a) & (after[at] >= 0)]
            at = at[sym[after[at]] == b]
            if a == b and len(at) > 1:  # in a run of equal symbols every second pair goes
                joined = np.r_[False, after[at[:-1]] == at[1:]]
                first = np.maximum.accumulate(np.where(joined, 0, np.arange(len(at))))
                at = at[(np.arange(len(at)) - first) % 2 == 0]
            if not len(at):
                continue
            gone = after[at]
            sym[at] = self.made[r]
            alive[gone] = False
            then = after[gone]
            after[at] = then
            before[then[then >= 0]] = at[then >= 0]
            prior = before[at]
            prior = prior[prior >= 0]
            add(np.concatenate((prior, at)))
        ids = sym[alive]
        left = np.concatenate(([0], np.cumsum(alive)))[np.r_[0, ends]]
        return ids.tolist(), left.tolist()

    def decode(self, ids) -> str:
        names, special = self.bytes_of, self.bytes_of_special
        return b"".join(special.get(i) or names[i] for i in ids).decode("utf-8", "replace")

    def learn(self, runs: set[str], into: dict[str, bytes], prefix: str) -> None:
        """Enter the written ids of runs, and decode each once: those that don't give themselves back are kept apart."""
        stops = self.stops
        stemmed = [r for r in runs if r[-1:] in stops and r[-2:-1].isalnum()]
        rest = runs.difference(stemmed)
        rest.update(stem for r in stemmed if (stem := r[:-1]) not in into)
        name = self.written.__getitem__
        single = [r for r in rest if r.isalpha()]  # one piece each
        ids, at = self.encode_pieces([prefix + r for r in single])
        text = [*map(name, ids)]
        into.update([(r, ",".join(text[lo:hi]).encode()) for r, lo, hi in zip(single, at[:-1], at[1:], strict=True)])
        runs_of = [(single, [[i] for i in range(len(single))], ids, at)]
        mixed = list(rest.difference(single))
        cut = [self.pieces(prefix + r) for r in mixed]
        new = {p: i for i, p in enumerate(dict.fromkeys(p for ps in cut for p in ps))}
        ids, at = self.encode_pieces(list(new))
        own = [[new[p] for p in ps] for ps in cut]
        for r, ps in zip(mixed, own, strict=True):
            into[r] = ",".join([name(i) for p in ps for i in ids[at[p] : at[p + 1]]]).encode()
        runs_of.append((mixed, own, ids, at))
        names = self.bytes_of.__getitem__
        for group, own, ids, at in runs_of:
            whole = b"".join(map(names, ids))  # decoded all at once; one by one only if something differs
            if whole != "".join([prefix + r for r in group] if group is single else list(new)).encode():
                for r, ps in zip(group, own, strict=True):
                    back = b"".join([names(i) for p in ps for i in ids[at[p] : at[p + 1]]])
                    if back != (prefix + r).encode():
                        self.odd[prefix, r] = back
        into.update([(r, into[r[:-1]] + stops[r[-1]]) for r in stemmed])

    def write_ids(self, texts: list[str]) -> list[tuple[bytes, bytes]]:
        """For each text its ids, joined by commas, and the bytes decoded from them.

        A piece never spans the place before a space that a visible character
        follows, so such a text is cut there and runs met before are neither
        merged nor decoded again.
        """
        plain = []
        for t in texts:
            special = self.special_split is not None and any(s in t for s in self.special)
            plain.append(None if special or self.loose_space(t) else t.split(" "))
        found = [w and [self.lead.get(w[0]), *map(self.inner.get, w[1:])] for w in plain]
        lists, places, unknown = [], [], []
        for w, v in zip(plain, found, strict=True):
            at = -1
            try:
                while w:
                    at = v.index(None, at + 1)
                    lists.append(v)
                    places.append(at)
                    unknown.append(w[at])
            except ValueError:
                pass
        if unknown:
            first = {x for x, i in zip(unknown, places, strict=True) if not i}
            later = {x for x, i in zip(unknown, places, strict=True) if i}
            if len(self.inner) + len(self.lead) + len(later) > self.cache_pieces:  # what is in use stays
                both = [(w, v) for w, v in zip(plain, found, strict=True) if w]
                self.inner = {x: y for w, v in both for x, y in zip(w[1:], v[1:], strict=True) if y is not None}
                self.lead = {w[0]: v[0] for w, v in both if v[0] is not None}
                self.odd = {k: v for k, v in self.odd.items() if k[1] in (self.inner if k[0] else self.lead)}
            self.learn(first, self.lead, "")
            self.learn(later, self.inner, " ")
            lead, inner = self.lead, self.inner
            for v, i, x in zip(lists, places, unknown, strict=True):
                v[i] = inner[x] if i else lead[x]
        out = []
        for t, w, v in zip(texts, plain, found, strict=True):
            if w is None:
                ids = self.encode(t)
                out.append((",".join(map(str, ids)).encode(), self.decode(ids).encode()))
                continue
            written = b",".join(v if all(v) else [x for x in v if x])
            if self.odd:
                back = b"".join([self.odd.get(("", w[0]), w[0].encode()), *(self.odd.get((" ", x), b" " + x.encode()) for x in w[1:])])
            else:
                back = t.encode()  # each run was decoded to itself
            out.append((written, back))
        return out

    def encode(self, text: str) -> list[int]:
        ids: list[int] = []
        for part in self.special_split.split(text) if self.special_split else [text]:
            if part in self.special:
                ids.append(self.special[part])
            elif part:
                cut = self.pieces(part)
                names = list(dict.fromkeys(cut))
                got, at = self.encode_pieces(names)
                place = {p: i for i, p in enumerate(names)}
                ids += [i for p in cut for i in got[at[place[p]] : at[place[p] + 1]]]
        return ids


@lru_cache(maxsize=4)
def coder(path: str) -> PairIndexBpe:
    KEPT["bpe"] = coder.cache_clear  # its memory of runs goes when other kernels take the worker
    return PairIndexBpe(path)


DDL = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
SCHEMA = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def encode_digests(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens and digests of the ids and of the text decoded from them."""

    def work(batch: pa.RecordBatch):
        own, ids = coder(path), column(batch, "doc_id").to_pylist()
        for lo, hi, texts in text_slices(batch, SLICE_CHARS):
            got = own.write_ids(texts)
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(ids[lo:hi], pa.int64()), pa.array([x.count(b",") + 1 if x else 0 for x, _ in got], pa.int64()),
                    pa.array([hashlib.sha256(x).hexdigest() for x, _ in got]), pa.array([hashlib.sha256(d.decode("utf-8", "replace").encode()).hexdigest() for _, d in got]),
                ], schema=SCHEMA,
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(by_batch(work, "bpe"), DDL)


def encode_ids(docs: DataFrame, path: str) -> DataFrame:
    """docs with their columns and token_ids array<int>."""
    schema = docs.schema
    names = [f.name for f in schema]
    new = "token_ids" if "token_ids" not in names else "token_ids_" + str(len(names))

    def work(batch: pa.RecordBatch):
        own = coder(path)
        for lo, hi, texts in text_slices(batch, SLICE_CHARS):
            ids = [np.fromstring(x, np.int32, sep=",") if x else NO_IDS for x, _ in own.write_ids(texts)]
            ends = np.r_[0, np.cumsum([len(x) for x in ids])].astype(np.int32)
            lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(ids)))
            yield pa.RecordBatch.from_arrays([*(c.slice(lo, hi - lo) for c in batch.columns), lists], names=[*names, new])

    return docs.mapInArrow(by_batch(work, "bpe"), widened(schema, **{new: T.ArrayType(T.IntegerType())}))


def op6_pair_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from roadmatch import _tokenizer_assets

    return encode_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.json"))
