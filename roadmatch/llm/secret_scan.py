"""Operator 2: secrets, with structural confirmation.

The plain patterns give the base spans. Beside them, candidates in base64 or hex
are decoded and their structure is parsed before anything is reported: DER
private and public keys by their nested lengths, SSH keys by their length-framed
strings, PEM blocks by what they hold, and signed-token headers as JSON.

Positions count code points, ends are exclusive. Defined results: null text is
the empty text; repeated rows are kept; an empty table gives no rows.
"""

from __future__ import annotations

import base64
import binascii
import hashlib
import json
import re
import struct

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import by_batch, column, text_of, text_slices

# The kinds of base spans, in order, and their patterns.
KINDS = ("assign", "access", "hex")
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")

#: Kinds that structure confirms, in the order in which they are listed.
CONFIRMED = ("signed_token", "pem_key", "der_key", "ssh_key")
ORDER = {k: i for i, k in enumerate((*KINDS, *CONFIRMED))}
SIGNED = re.compile(r"(?<![A-Za-z0-9_-])([A-Za-z0-9_-]{10,})\.([A-Za-z0-9_-]{4,})\.([A-Za-z0-9_-]*)(?![A-Za-z0-9_-])")
PEM = re.compile(r"-----(BEGIN|END) ([A-Z0-9 ]{1,40})-----")
PEM_BODY = re.compile(r"[A-Za-z0-9+/=\s:,\\-]*")
BASE64 = re.compile(r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{40,}={0,2}")
HEX_KEY = re.compile(r"(?<![0-9A-Fa-f])(?:[0-9A-Fa-f]{2}){24,}(?![0-9A-Fa-f])")
#: Object identifiers of key algorithms (RSA, EC, Ed25519, X25519, Ed448, DSA), DER-encoded.
KEY_ALGORITHMS = tuple(bytes.fromhex(x) for x in ("2a864886f70d010101", "2a8648ce3d0201", "2b6570", "2b656e", "2b6571", "2a8648ce380401"))
SSH_TYPES = (b"ssh-rsa", b"ssh-dss", b"ssh-ed25519", b"ecdsa-sha2-", b"sk-ssh-ed25519", b"sk-ecdsa-sha2-")


def base_spans(text: str) -> list[tuple[int, int, str]]:
    out = []
    lower = text.lower()
    if any(w in lower for w in ("password", "passwd", "secret", "token", "apikey", "api_key")):
        out += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        out += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= 20]
    if longest_run(text) >= 24:
        out += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return out


def longest_run(text: str) -> int:
    return max(map(len, text.split()), default=0)


def decode64(text: str) -> bytes | None:
    text = text.rstrip("=").replace("-", "+").replace("_", "/")
    try:
        return base64.b64decode(text + "=" * (-len(text) % 4), validate=True)
    except (binascii.Error, ValueError):
        return None


def der_items(data: bytes, lo: int, hi: int) -> list[tuple[int, int, int]] | None:
    """(tag, begin, end) of the values that fill data[lo:hi] exactly, else None."""
    out = []
    while lo < hi:
        if hi - lo < 2:
            return None
        tag, size, lo = data[lo], data[lo + 1], lo + 2
        if size & 0x80:
            n = size & 0x7F
            if not 1 <= n <= 4 or hi - lo < n:
                return None
            size, lo = int.from_bytes(data[lo : lo + n], "big"), lo + n
        if size > hi - lo:
            return None
        out.append((tag, lo, lo + size))
        lo += size
    return out


def is_der_key(data: bytes) -> bool:
    """One SEQUENCE over all bytes that is built as a private or public key."""
    top = der_items(data, 0, len(data))
    if not top or len(top) != 1 or top[0][0] != 0x30:
        return False
    items = der_items(data, *top[0][1:])
    if not items:
        return False
    tags = [t for t, _, _ in items]
    body = [data[a:b] for _, a, b in items]

    def algorithm(i: int) -> bool:
        inner = der_items(data, *items[i][1:]) if tags[i] == 0x30 else None
        return bool(inner) and inner[0][0] == 0x06 and data[inner[0][1] : inner[0][2]] in KEY_ALGORITHMS

    if tags[0] == 0x02 and len(body[0]) == 1 and body[0][0] <= 1:
        if len(tags) >= 9 and set(tags[:9]) == {0x02} and len(body[1]) >= 32:
            return True  # private numbers of RSA
        if len(tags) >= 3 and tags[1:3] == [0x30, 0x04]:
            return algorithm(1)  # a wrapped private key
        if len(tags) >= 2 and tags[1] == 0x04 and body[0][0] == 1 and len(body[1]) in (28, 32, 48, 66):
            return True  # private number on a curve
        if len(tags) == 6 and set(tags) == {0x02} and len(body[1]) >= 64:
            return True  # private numbers of DSA
    return tags == [0x30, 0x03] and algorithm(0)


def is_ssh_key(data: bytes) -> bool:
    if data.startswith(b"openssh-key-v1\0"):
        rest = data[15:]
        for _ in range(3):  # cipher, key derivation, its options
            if len(rest) < 4 or (n := struct.unpack(">I", rest[:4])[0]) > len(rest) - 4:
                return False
            rest = rest[4 + n :]
        return len(rest) >= 4 and 1 <= struct.unpack(">I", rest[:4])[0] <= 16
    parts, rest = [], data
    while rest:
        if len(rest) < 4 or (n := struct.unpack(">I", rest[:4])[0]) > len(rest) - 4:
            return False
        parts.append(rest[4 : 4 + n])
        rest = rest[4 + n :]
    return len(parts) >= 2 and parts[0].startswith(SSH_TYPES) and max(map(len, parts[1:])) >= 32


def key_kind(data: bytes | None) -> str | None:
    if data and data[0] == 0x30 and is_der_key(data):
        return "der_key"
    return "ssh_key" if data and data[:1] in (b"\0", b"o") and is_ssh_key(data) else None


def is_signed_header(part: str) -> bool:
    data = decode64(part)
    if not data or data[:1] != b"{":
        return False
    try:
        head = json.loads(data)
    except (ValueError, RecursionError):
        return False
    return isinstance(head, dict) and isinstance(head.get("alg"), str)


def confirmed_spans(text: str) -> list[tuple[int, int, str]]:
    out = []
    if "-----BEGIN " in text:
        opened = None
        for m in PEM.finditer(text):  # an opening counts for the next mark only: linear in the text
            if m[1] == "BEGIN":
                opened = m
            elif opened and opened[2] == m[2] and m[2].endswith("KEY") and PEM_BODY.fullmatch(text, opened.end(), m.start()):
                body = "".join(line for line in text[opened.end() : m.start()].replace("\\n", "\n").splitlines() if ":" not in line)
                if key_kind(decode64("".join(body.split()))):
                    out.append((opened.start(), m.end(), "pem_key"))
                opened = None
    if longest_run(text) < 24:
        return out
    if "." in text:
        out += [(m.start(), m.end(), "signed_token") for m in SIGNED.finditer(text) if is_signed_header(m[1]) and decode64(m[2])]
    for found, decode in ((BASE64, decode64), (HEX_KEY, bytes.fromhex)):
        for m in found.finditer(text):
            if kind := key_kind(decode(m[0])):
                out.append((m.start(), m.end(), kind))
    return out


def written(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(spans, key=lambda s: (s[0], ORDER[s[2]], s[1])))


def scan(text: str) -> tuple[list[tuple[int, int, str]], list[tuple[int, int, str]]]:
    """Base spans, and those that the decoded structure confirms."""
    return base_spans(text), list(dict.fromkeys(confirmed_spans(text)))


DDL = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_confirmed long"
SCHEMA = pa.schema([("doc_id", pa.int64()), *((f"n_{k}", pa.int64()) for k in KINDS), ("base_sha256", pa.string()), ("spans", pa.string()), ("n_confirmed", pa.int64())])


def find_secrets(docs: DataFrame) -> DataFrame:
    """One row a document: counts of base kinds, digest of base spans, all spans, number confirmed."""

    def work(batch: pa.RecordBatch):
        found = [scan(t) for _, _, texts in text_slices(batch, 3_000_000) for t in texts]
        counts = [[sum(s[2] == k for s in base) for base, _ in found] for k in KINDS]
        digests = [hashlib.sha256(written(base).encode()).hexdigest() for base, _ in found]
        spans = [written(base + more) for base, more in found]
        yield pa.RecordBatch.from_arrays(
            [column(batch, "doc_id"), *(pa.array(c, pa.int64()) for c in counts), pa.array(digests), pa.array(spans), pa.array([len(m) for _, m in found], pa.int64())], schema=SCHEMA
        )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of().alias("text")).mapInArrow(by_batch(work), DDL)


def op2_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"))
