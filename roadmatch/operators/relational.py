"""General operators around the methods: filters, joins, windows, rollups, pivots and set operations on fixes and pieces."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

def by_seq():
    """The order of fixes in their trip."""
    return Window.partitionBy("trip_id").orderBy("seq")


def bbox(fixes: DataFrame, x0: float, y0: float, x1: float, y1: float) -> DataFrame:
    return fixes.where(F.col("x").between(x0, x1) & F.col("y").between(y0, y1))


def min_samples(fixes: DataFrame, least: int) -> DataFrame:
    return fixes.withColumn("n", F.count("*").over(Window.partitionBy("trip_id"))).where(F.col("n") >= least).drop("n")


def steps(fixes: DataFrame) -> DataFrame:
    """Each fix with the distance from the one before, the distance so far, and the rolling mean of three steps."""
    d = F.sqrt(F.pow(F.col("x") - F.lag("x").over(by_seq()), F.lit(2.0)) + F.pow(F.col("y") - F.lag("y").over(by_seq()), F.lit(2.0)))
    s = fixes.withColumn("step_m", d)
    return s.withColumn("so_far_m", F.coalesce(F.sum("step_m").over(by_seq().rowsBetween(Window.unboundedPreceding, 0)), F.lit(0.0))).withColumn("rolling_m", F.avg("step_m").over(by_seq().rowsBetween(-2, 0)))


def split_by_gap(rows: DataFrame, key: str, ts: str, most_seconds: int, order: str) -> DataFrame:
    """Rows with a session number that grows where the time since the row before exceeds most_seconds."""
    w = Window.partitionBy(key).orderBy(ts, order)
    gap = F.unix_seconds(ts) - F.lag(F.unix_seconds(ts)).over(w)
    return rows.withColumn("session", F.sum(F.when(gap > most_seconds, 1).otherwise(0)).over(w))


def top_candidates(candidates: DataFrame, most: int) -> DataFrame:
    """The nearest pieces of each fix, as a report."""
    w = Window.partitionBy("trip_id", "seq").orderBy(F.round("d_curve", 6), "seg_id")
    return candidates.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= most)


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, seen: str, value: str) -> DataFrame:
    """left with the last value of right at or before its time: a union sorted once per key, no pair join."""
    one = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("_side"), F.col(at).alias("_t"))
    more = [c for c in left.columns if c != key]
    two = right.select(F.col(key), *(F.lit(None).cast(left.schema[c].dataType).alias(c) for c in more), F.col(value), F.lit(0).alias("_side"), F.col(seen).alias("_t"))
    w = Window.partitionBy(key).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return one.select(*two.columns).unionByName(two).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_t")


def overlapping(left: DataFrame, right: DataFrame, bucket_s: int = 3600) -> DataFrame:
    """Pairs of (id, lo, hi) rows whose closed intervals of seconds meet: an equi-join on the buckets they cover."""
    cover = lambda df, p: df.select(*(F.col(c).alias(f"{p}_{c}") for c in ("id", "lo", "hi")), F.explode(F.sequence(F.floor(F.col("lo") / bucket_s), F.floor(F.col("hi") / bucket_s))).alias("b"))
    met = cover(left, "l").join(cover(right, "r"), "b").where((F.col("l_lo") <= F.col("r_hi")) & (F.col("r_lo") <= F.col("l_hi")))
    return met.where(F.col("b") == F.floor(F.greatest("l_lo", "r_lo") / bucket_s)).drop("b")  # each pair once: in the bucket where both have begun
