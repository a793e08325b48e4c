"""Operator 4: exact duplicates by progressive refinement, DataFrame functions only.

Rows are grouped by length, those of lengths that occur twice by a hash of their
first characters, and those still open by the full hash. Each step counts with
map-side aggregation, so a large group of copies is a few rows before any shuffle.

Defined results: null text is the empty text; a null doc_id never wins over
another; of rows that repeat both doc_id and text one is kept; an empty table
gives no rows; other columns are untouched.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from roadmatch.llm.common import ASCII_SPACE, documents, join_hot, matching, stored, text_of, without

PREFIX_CHARS = 64


def normalised(column: str = "text") -> Column:
    return F.regexp_replace(text_of(column), ASCII_SPACE, " ")


def measured(docs: DataFrame, *more: Column) -> DataFrame:
    """doc_id, n (length), p (prefix hash) of the normalised text t, and more columns: one pass over the texts."""
    norm = docs.select("doc_id", normalised().alias("t"))
    return norm.select("doc_id", F.length("t").alias("n"), F.xxhash64(F.substring("t", 1, PREFIX_CHARS)).alias("p"), *more)


def bounded(small: DataFrame) -> DataFrame:
    """Marked for broadcast up to MOST_OPEN rows of 12 bytes; beyond, the join is left to the plan."""
    return F.broadcast(small) if small.limit(MOST_OPEN + 1).count() <= MOST_OPEN else small


def still_open(rows: DataFrame) -> DataFrame:
    """Distinct (n, p) that hold two rows or more. Prefixes are counted only where the length alone leaves the rows open.

    Lengths are counted by length, prefixes by (length, prefix): a large group is
    one row of each task before the shuffle.
    """
    lengths = bounded(rows.groupBy("n").agg(F.count("*").alias("rows")).where("rows > 1").select("n"))
    return rows.join(lengths, "n", "left_semi").groupBy("n", "p").agg(F.count("*").alias("rows")).where("rows > 1").select("n", "p")


def groups_of(hashed: DataFrame) -> DataFrame:
    """text_sha256, keep_id, group_size, ties (rows that carry keep_id) of the groups of at least two rows."""
    counted = hashed.groupBy("text_sha256", "doc_id").agg(F.count("*").alias("rows"))
    groups = counted.groupBy("text_sha256").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", F.col("rows"))).alias("least"), F.sum("rows").alias("group_size"))
    return groups.where("group_size > 1").select("text_sha256", F.col("least.doc_id").alias("keep_id"), "group_size", F.col("least.rows").alias("ties"))


def full_hash(text: Column) -> Column:
    return F.sha2(text.cast("binary"), 256).alias("text_sha256")


def exact_dedup(docs: DataFrame) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256: one row a document.

    The result carries every hash, so it is taken in the one pass over the texts;
    the rows that length and prefix leave open are grouped by it.
    """
    rows = stored(measured(docs, full_hash(F.col("t"))), "hashes")
    groups = stored(groups_of(rows.join(bounded(still_open(rows)), ["n", "p"], "left_semi")), "copies")
    told = join_hot(rows.select("doc_id", "text_sha256"), groups, ["text_sha256"], "group_size")
    single, first = F.col("group_size").isNull(), F.col("doc_id").eqNullSafe(F.col("keep_id"))
    told = told.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.when(single, F.col("doc_id")).otherwise(F.col("keep_id")).cast("long").alias("keep_id"),
        F.coalesce("group_size", F.lit(1)).cast("long").alias("group_size"), (single | first).alias("kept"), "text_sha256", (first & (F.col("ties") > 1)).alias("tied"),
    )
    if groups.where("ties > 1").isEmpty():
        return told.drop("tied")
    # Rows that repeat both id and text differ in nothing: they are numbered, and the least number stays.
    tied = stored(told.where("tied").withColumn("number", F.monotonically_increasing_id()), "tied")
    least = tied.groupBy("text_sha256").agg(F.min("number").alias("first"), F.count("*").alias("rows"))
    tied = join_hot(tied, least, ["text_sha256"], "rows").select("doc_id", "keep_id", "group_size", (F.col("number") == F.col("first")).alias("kept"), "text_sha256")
    return told.where("NOT coalesce(tied, false)").drop("tied").unionByName(tied)


def without_copies(docs: DataFrame) -> DataFrame:
    """docs without the rows whose text is that of a row with a smaller doc_id; of rows that repeat both id and text one stays.

    Only rows that length and prefix leave open are hashed in full. Decisions are
    made on ids and hashes; whole rows are moved once, by an anti join on
    (id, hash of the raw text) that no group of copies can skew.
    """
    raw = F.xxhash64(text_of())
    rows = stored(measured(docs), "lengths")
    texts = docs.select("doc_id", raw.alias("raw"), normalised().alias("t"))
    texts = texts.select("*", F.length("t").alias("n"), F.xxhash64(F.substring("t", 1, PREFIX_CHARS)).alias("p"))
    left = still_open(rows)
    survivors = texts.join(bounded(left), ["n", "p"], "left_semi")
    hashed = stored(survivors.select("doc_id", "raw", full_hash(F.col("t"))), "hashes")
    groups = stored(groups_of(hashed), "copies")
    told = join_hot(hashed, groups, ["text_sha256"], "group_size").where("group_size IS NOT NULL")
    gone = told.where(~F.col("doc_id").eqNullSafe(F.col("keep_id"))).select("doc_id", "raw").distinct()
    kept = without(docs, gone, {"doc_id": docs.doc_id, "raw": raw})
    tied = groups.where("ties > 1")
    if tied.isEmpty():
        return kept
    # One row of each (id, normalised text) that repeats; all others are left as they are.
    again = told.where("ties > 1").where(F.col("doc_id").eqNullSafe(F.col("keep_id"))).select("doc_id", "raw").distinct()
    name = next(n for n in (f"norm_{i}" for i in range(len(docs.columns) + 1)) if n not in docs.columns)
    keys = {"doc_id": docs.doc_id, "raw": raw}
    repeated = matching(kept, again, keys)
    one = repeated.withColumn(name, full_hash(normalised())).dropDuplicates(["doc_id", name]).drop(name)
    return without(kept, again, {"doc_id": kept.doc_id, "raw": raw}).unionByName(one)


#: (n, p) groups are broadcast up to so many, 12 bytes each.
MOST_OPEN = 1_000_000


def op4_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(documents(spark, sf_dir))


SQL = """
WITH t AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]+', ' ', 'g') AS norm FROM documents),
h AS (SELECT doc_id, sha256(norm) AS text_sha256 FROM t),
g AS (SELECT text_sha256, min(doc_id) AS keep_id, count(*) AS group_size FROM h GROUP BY text_sha256)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, text_sha256 FROM h JOIN g USING (text_sha256)
"""
