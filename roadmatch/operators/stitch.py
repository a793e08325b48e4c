"""Which pieces can follow each other, and how well."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _total(ids: Column, lens: Column) -> Column:
    return F.aggregate(lens, F.lit(0.0), lambda a, x: a + x)


def overlap(a: Column, b: Column) -> Column:
    """Number of edges that a's end shares with b's start when a is consistent with b, else 0.

    Edges never repeat in a piece, so b's first edge is at one place of a at most.
    """
    j = F.array_position(a, F.element_at(b, 1)).cast("int")
    n = F.size(a) - j + 1
    fits = (j > 0) & (n <= F.size(b))
    same = F.slice(a, F.greatest(j, F.lit(1)), F.size(a)) == F.slice(b, 1, F.greatest(n, F.lit(1)))
    return F.when(fits & same, n).otherwise(0)


def score(a: Column, a_lens: Column, b: Column, b_lens: Column) -> Column:
    """1 less the share of common edge length if a is consistent with b, else 1."""
    n = overlap(a, b)
    both = F.aggregate(F.filter(F.arrays_zip(a.alias("e"), a_lens.alias("l")), lambda z: F.array_contains(b, z["e"])), F.lit(0.0), lambda t, z: t + z["l"])
    every = _total(a, a_lens) + _total(b, b_lens) - both
    return F.when(n > 0, 1 - both / every).otherwise(F.lit(1.0))


def pairs(segments: DataFrame, others: DataFrame | None = None) -> DataFrame:
    """Consistent ordered pairs with shared and joint length and score; absent pairs score 1.

    Joined on an edge of the first that is the first edge of the second.
    """
    own = segments.select(F.col("seg_id").alias("seg_a"), F.col("edge_ids").alias("ea"), F.col("edge_lens").alias("la"))
    to = (others if others is not None else segments).select(F.col("seg_id").alias("seg_b"), F.col("edge_ids").alias("eb"), F.col("edge_lens").alias("lb"), F.element_at("edge_ids", 1).alias("first"))
    joined = own.select("*", F.explode("ea").alias("first")).join(to, "first").where(overlap(F.col("ea"), F.col("eb")) > 0)
    both = F.aggregate(F.filter(F.arrays_zip("ea", "la"), lambda z: F.array_contains("eb", z["ea"])), F.lit(0.0), lambda t, z: t + z["la"])
    every = _total(F.col("ea"), F.col("la")) + _total(F.col("eb"), F.col("lb")) - both
    return joined.select("seg_a", "seg_b", both.alias("shared_m"), every.alias("union_m")).withColumn("score", 1 - F.col("shared_m") / F.col("union_m"))


def merge(a: Column, b: Column) -> Column:
    """Edges of the piece that two consistent pieces make; null when they are not."""
    n = overlap(a, b)
    return F.when(n > 0, F.concat(a, F.slice(b, n + 1, F.size(b))))


def relation(a: Column, b: Column) -> Column:
    """same, consistent, overlapping or apart."""
    return F.when(a == b, "same").when(overlap(a, b) > 0, "consistent").when(F.arrays_overlap(a, b), "overlapping").otherwise("apart")
