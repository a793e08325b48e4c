"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import os
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Fixed value: the ASCII white space that separates words.
ASCII_SPACE = r"[\x20\x09-\x0D]+"


def scratch_dir(spark: SparkSession, name: str) -> str:
    """A new folder below the shared checkpoint folder of the session.

    Only where ``spark.checkpoint.dir`` is unset and the master is local (tests on
    one machine) a temporary folder of this machine is used.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = "file://" + os.path.join(tempfile.gettempdir(), "roadmatch-scratch")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """df written to shared storage and read again, and its folder."""
    path = scratch_dir(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def stored(df: DataFrame, name: str) -> DataFrame:
    """Write to shared storage and read again: cuts the lineage, survives lost executors."""
    return written(df, name)[0]


def removed(spark: SparkSession, path: str) -> None:
    """Delete a folder that nothing reads any more."""
    jvm = spark.sparkContext._jvm
    own = jvm.org.apache.hadoop.fs.Path(path)
    own.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(own, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_of(column: str = "text") -> Column:
    return F.coalesce(F.col(column), F.lit(""))


def crc32_mod(column: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo; a null id counts as the empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), F.lit(modulus))


def sliced(texts: list[str], most_chars: int = 4_000_000) -> Iterator[tuple[int, int]]:
    """Bounds of runs of texts of about ``most_chars`` characters, so that work per step stays small."""
    start = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= most_chars:
            yield start, i + 1
            start, size = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def text_slices(batch: pa.RecordBatch, most_chars: int, name: str = "text") -> Iterator[tuple[int, int, list[str]]]:
    """Runs of rows of about most_chars bytes of text, with only their texts as Python strings."""
    texts = column(batch, name)
    sizes = pc.fill_null(pc.binary_length(texts), 0).to_pylist()
    start = size = 0
    for i, n in enumerate(sizes, 1):
        size += n
        if size >= most_chars or i == len(sizes):
            yield start, i, ["" if t is None else t for t in texts.slice(start, i - start).to_pylist()]
            start, size = i, 0


#: What a kernel keeps in its worker for the next task of its kind, by the kernel's name, and how to let go of it.
KEPT: dict[str, Callable[[], None]] = {}


def give_back() -> None:
    """Freed memory goes to the system: workers are used again, and idle ones are kept, as long as the session runs."""
    pa.default_memory_pool().release_unused()
    if hasattr(libc := ctypes.CDLL(None), "malloc_trim"):
        libc.malloc_trim(0)


def task(work: Callable[[Iterator[pa.RecordBatch]], Iterable[pa.RecordBatch]], keeps: str | None = None):
    """The mapInArrow function ``work``; what kernels other than ``keeps`` have kept in the worker is let go first, free memory at the end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for name in [k for k in KEPT if k != keeps]:
            KEPT.pop(name)()
        yield from work(batches)
        give_back()

    return run


def by_batch(work: Callable[[pa.RecordBatch], Iterable[pa.RecordBatch]], keeps: str | None = None):
    """Make a mapInArrow function of one that handles a batch; keeps: as of ``task``."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                yield from work(batch)

    return task(each, keeps)


def column(batch: pa.RecordBatch, name: str) -> pa.Array:
    return batch.column(batch.schema.get_field_index(name))


def texts_of(batch: pa.RecordBatch, name: str = "text") -> list[str]:
    return ["" if t is None else t for t in column(batch, name).to_pylist()]


def widened(schema: T.StructType, **more: T.DataType) -> T.StructType:
    """A new schema with more fields (StructType.add would change the one given)."""
    return T.StructType([*schema.fields, *(T.StructField(k, v) for k, v in more.items())])


def matched(docs: DataFrame, listed: DataFrame, keys: dict[str, Column], how: str) -> DataFrame:
    names = {k: next(n for n in (f"{k}_{i}" for i in range(len(docs.columns) + 1)) if n not in docs.columns) for k in keys}
    own = listed.select(*(F.col(k).alias(n) for k, n in names.items()))
    return docs.join(own.hint("merge"), [value.eqNullSafe(F.col(names[k])) for k, value in keys.items()], how)


def without(docs: DataFrame, gone: DataFrame, keys: dict[str, Column]) -> DataFrame:
    """docs without the rows that gone lists. keys: for each column of gone, what it equals in docs.

    Always a sort-merge join, so that a run grows with its input alike at every size.
    """
    return matched(docs, gone, keys, "left_anti")


def matching(docs: DataFrame, listed: DataFrame, keys: dict[str, Column]) -> DataFrame:
    """The rows of docs that are listed; else as ``without``."""
    return matched(docs, listed, keys, "left_semi")


class Interner(dict):
    """Gives each new key the next number."""

    def __missing__(self, key):
        n = self[key] = len(self)
        return n


def join_hot(rows: DataFrame, groups: DataFrame, keys: list[str], size: str, share: int = 1000) -> DataFrame:
    """Left join of rows with one row per key, whatever the skew.

    ``size`` counts the rows of a key. Keys with over 1/share of all counted
    rows number at most ``share``, so that side has a proven bound and is
    broadcast; every other key holds under 1/share of the rows and is shuffled.
    """
    spark = rows.sparkSession
    total = groups.agg(F.sum(size)).first()[0] or 0
    limit = max(1, total // share)
    hot_keys = groups.where(F.col(size) > limit)
    cold = groups.where(F.col(size) <= limit)
    hot = hot_keys.collect()  # at most `share` rows
    if not hot:
        return rows.join(groups, keys, "left")
    small = F.broadcast(spark.createDataFrame(hot, groups.schema))
    mark = small.select(*keys)
    return rows.join(small, keys, "inner").unionByName(rows.join(mark, keys, "left_anti").join(cold, keys, "left"))


def roots(n: int, links: Iterable[tuple[np.ndarray, np.ndarray]], most: int = 1 << 16) -> np.ndarray:
    """The smallest index linked to each of n, over links that come in runs; these are put in ``most`` at a time."""
    root = np.arange(n)

    def put(a: np.ndarray, b: np.ndarray) -> None:
        while len(a):
            x, y = root[a], root[b]
            apart = x != y
            a, b, x, y = a[apart], b[apart], x[apart], y[apart]
            np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
            while True:
                up = root[root]
                if np.array_equal(up, root):
                    break
                root[:] = up

    held, size = [], 0
    for a, b in links:
        if len(a):
            held.append((a, b))
            size += len(a)
        if size >= most:
            put(*map(np.concatenate, zip(*held, strict=True)))
            held, size = [], 0
    if held:
        put(*map(np.concatenate, zip(*held, strict=True)))
    return root


def stars(edges: pa.Table) -> pa.Table:
    """Edges a, b of one block as (node, smallest node reachable in the block), other than itself."""
    ends = np.concatenate([edges.column(c).to_numpy() for c in ("a", "b")])
    nodes, at = np.unique(ends, return_inverse=True)
    root = roots(len(nodes), [np.split(at, 2)])
    moved = np.flatnonzero(root != np.arange(len(nodes)))
    return pa.table({"a": nodes[moved], "b": nodes[root[moved]]})


#: Edges that one task of ``components`` holds at most, about: 16 bytes each.
BLOCK_EDGES = 1 << 20


def components(edges: DataFrame, most_rounds: int = 60, block: int = BLOCK_EDGES) -> DataFrame:
    """Connected components: blocks of edges become stars, then large and small stars over all.

    edges: a, b (long, no nulls). Result: node, root (the smallest node
    reachable); nodes without an edge are absent. In each round the edges are
    dealt by their hash into as many blocks as hold about ``block`` of them, and
    each block is put together on its own, whatever a node's number of edges; one
    block is the whole answer, of several the stars are joined over all edges and
    dealt anew. Each round is written to shared storage and replaces the one
    before; only a row of sums per round comes to the driver. Labels that still
    change after most_rounds are an error.
    """
    spark = edges.sparkSession
    work, path = written(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")

    def replaced(by: DataFrame) -> tuple[DataFrame, str]:
        new = written(by, "edges")
        removed(spark, path)
        return new

    before = None
    for i in range(most_rounds):
        blocks = max(1, -(-work.count() // block))
        dealt = work.withColumn("block", F.pmod(F.xxhash64("a", "b", F.lit(i)), F.lit(blocks)))
        work, path = replaced(dealt.groupBy("block").applyInArrow(lambda t: stars(t), "a long, b long"))
        if blocks == 1:
            break
        both = work.union(work.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a")
        work, path = replaced(
            small.select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        )
        now = tuple(work.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components still change after {most_rounds} rounds")
    # at rest each a has one b, and no b is an a
    return work.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(work.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
