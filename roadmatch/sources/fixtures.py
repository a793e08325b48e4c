"""Road maps, trips and true routes, derived from key columns of the given tables."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roadmatch.sources.tables import table


def grid_width(spark: SparkSession, sf_dir: str) -> int:
    return int(math.sqrt(table(spark, sf_dir, "customer").count()))


def grid_edges(v: DataFrame, width: int, height: int) -> DataFrame:
    """Edges in both directions between neighbours of a grid (columns col, row), straight."""
    moves = F.array(*(F.struct(F.lit(d).alias("dir"), F.lit(dc).alias("dc"), F.lit(dr).alias("dr")) for d, (dc, dr) in enumerate(((1, 0), (0, 1), (-1, 0), (0, -1)))))
    step = v.select("vertex_id", "x", "y", "col", "row", F.explode(moves).alias("m"))
    step = step.where((F.col("col") + F.col("m.dc")).between(0, width - 1) & (F.col("row") + F.col("m.dr")).between(0, height - 1))
    step = step.withColumn("dst", F.col("vertex_id") + F.col("m.dc") + F.col("m.dr") * width)
    to = v.select(F.col("vertex_id").alias("dst"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    main = ((F.col("m.dir") % 2 == 0) & (F.col("row") % 5 == 0)) | ((F.col("m.dir") % 2 == 1) & (F.col("col") % 5 == 0))
    dx, dy = F.col("x2") - F.col("x"), F.col("y2") - F.col("y")
    return step.join(to, "dst").select(
        (F.col("vertex_id") * 4 + F.col("m.dir")).alias("edge_id"),
        F.col("vertex_id").alias("src"),
        "dst",
        (F.col("dst") * 4 + (F.col("m.dir") + 2) % 4).alias("twin_id"),
        F.sqrt(dx * dx + dy * dy).alias("length_m"),
        F.array(F.struct("x", "y"), F.struct(F.col("x2").alias("x"), F.col("y2").alias("y"))).alias("shape"),
        F.when(main, "arterial").otherwise("local").alias("road_class"),
    )


def city_vertices(spark: SparkSession, sf_dir: str, width: int | None = None) -> DataFrame:
    w = width or grid_width(spark, sf_dir)
    ct = F.round(F.col("c_acctbal") * 100).cast("long")
    v = table(spark, sf_dir, "customer").where(F.col("c_custkey") < w * w).select(F.col("c_custkey").cast("long").alias("vertex_id"), ct.alias("ct"))
    v = v.withColumn("col", F.col("vertex_id") % w).withColumn("row", F.floor(F.col("vertex_id") / w).cast("long"))
    return v.select(
        "vertex_id",
        (200 * F.col("col") + F.pmod("ct", F.lit(61)) - 30).cast("double").alias("x"),
        (200 * F.col("row") + F.pmod(37 * F.col("vertex_id") + 17 * F.col("ct"), F.lit(61)) - 30).cast("double").alias("y"),
        F.col("col").cast("int").alias("col"),
        F.col("row").cast("int").alias("row"),
    )


def city_edges(spark: SparkSession, sf_dir: str, variant: str = "straight") -> DataFrame:
    """variant: straight; curved (some roads bend by 15 m); oneway (west-bound local streets of odd rows are gone)."""
    w = grid_width(spark, sf_dir)
    v = city_vertices(spark, sf_dir, w)
    e = grid_edges(v, w, w)
    if variant == "oneway":
        west = (F.col("edge_id") % 4 == 2) & (F.floor(F.col("src") / w) % 2 == 1) & (F.col("road_class") == "local")
        return e.where(~west)
    if variant == "curved":
        a, b = F.least("src", "dst"), F.greatest("src", "dst")
        p, q = F.col("shape")[0], F.col("shape")[1]
        way = F.when(F.col("src") < F.col("dst"), 1).otherwise(-1)  # both directions bend to one side
        mx = (p["x"] + q["x"]) / 2 - way * 15 * (q["y"] - p["y"]) / F.col("length_m")
        my = (p["y"] + q["y"]) / 2 + way * 15 * (q["x"] - p["x"]) / F.col("length_m")
        half = F.hypot(mx - p["x"], my - p["y"]) + F.hypot(q["x"] - mx, q["y"] - my)
        bent = F.pmod(7 * a + b, F.lit(4)) == 0
        return e.select(
            "edge_id", "src", "dst", "twin_id", F.when(bent, half).otherwise(F.col("length_m")).alias("length_m"),
            F.when(bent, F.array(p, F.struct(mx.alias("x"), my.alias("y")), q)).otherwise(F.col("shape")).alias("shape"), "road_class",
        )
    return e


def route(start: Column, minor: Column, step: Column, w: int) -> tuple[Column, Column]:
    """Column and row of a trip's step: first toward a main road, or three rows along first."""
    x0, y0 = start % w, F.floor(start / w)
    low = x0 % 5
    up = x0 - low + 5
    a = F.when((low <= 2) | (up > w - 1), x0 - low).otherwise(up)
    h, sign = F.abs(a - x0), F.signum((a - x0).cast("double")).cast("long")
    dr = F.when(y0 < w // 2, 1).otherwise(-1)
    before = F.when(minor, 3).otherwise(0)
    across = F.least(F.greatest(step - before, F.lit(0)), h)
    along = F.least(step, before) + F.greatest(step - before - h, F.lit(0))
    return x0 + sign * across, F.least(F.greatest(y0 + dr * along, F.lit(0)), F.lit(w - 1))


def vertex_at(start: Column, minor: Column, step: Column, w: int) -> Column:
    col, row = route(start, minor, step, w)
    return (row * w + col).cast("long")


def ranked_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each line item with its place in its order and the order's size."""
    own = Window.partitionBy("l_orderkey")
    order = own.orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    return li.withColumn("seq", F.row_number().over(order) - 1).withColumn("n_fixes", F.count("*").over(own))


def _placed(rows: DataFrame, v: DataFrame, w: int) -> DataFrame:
    """Fixes from rows of trip_id, seq, ts, start, minor, part, dx, dy."""
    here = v.select(F.col("vertex_id").alias("va"), F.col("x").alias("xa"), F.col("y").alias("ya"))
    there = v.select(F.col("vertex_id").alias("vb"), F.col("x").alias("xb"), F.col("y").alias("yb"))
    seq = F.col("seq").cast("long")
    rows = rows.withColumn("va", vertex_at(F.col("start"), F.col("minor"), 2 * seq, w)).withColumn("vb", vertex_at(F.col("start"), F.col("minor"), 2 * seq + 1, w))
    return rows.join(here, "va").join(there, "vb").select(
        "trip_id", F.col("seq").cast("int").alias("seq"), "ts",
        (F.col("xa") + F.col("part") * (F.col("xb") - F.col("xa")) + F.col("dx")).alias("x"),
        (F.col("ya") + F.col("part") * (F.col("yb") - F.col("ya")) + F.col("dy")).alias("y"),
    )


def order_fixes(spark: SparkSession, sf_dir: str, least: int = 1, most: int = 1 << 30, noise: int = 1) -> DataFrame:
    """Fixes of the orders with ``least`` to ``most`` items; noise multiplies the offsets."""
    w = grid_width(spark, sf_dir)
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    li = ranked_items(spark, sf_dir).where(F.col("n_fixes").between(least, most))
    rows = li.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        F.col("o_orderkey").cast("long").alias("trip_id"), "seq",
        F.timestamp_micros(F.unix_micros(F.col("o_orderdate").cast("timestamp")) + F.col("seq").cast("long") * 120_000_000).alias("ts"),
        F.pmod(F.col("o_custkey").cast("long"), F.lit(w * w)).alias("start"), (F.pmod(F.col("o_orderkey"), F.lit(10)) == 9).alias("minor"),
        (F.col("l_quantity") / 51).alias("part"),
        (noise * (F.pmod(13 * F.col("l_partkey") + F.col("l_suppkey"), F.lit(41)) - 20)).cast("double").alias("dx"),
        (noise * (F.pmod(29 * F.col("l_suppkey") + F.col("l_partkey"), F.lit(41)) - 20)).cast("double").alias("dy"),
    )
    return _placed(rows, city_vertices(spark, sf_dir, w), w)


def order_truth(spark: SparkSession, sf_dir: str, least: int = 1, most: int = 1 << 30) -> DataFrame:
    """trip_id, step, vertex_id, and the edge that leads to it (null at the start); standing still is left out."""
    w = grid_width(spark, sf_dir)
    sizes = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n")).where(F.col("n").between(least, most))
    trips = table(spark, sf_dir, "orders").join(sizes, F.col("o_orderkey") == F.col("l_orderkey"))
    steps = trips.select(
        F.col("o_orderkey").cast("long").alias("trip_id"), F.pmod(F.col("o_custkey").cast("long"), F.lit(w * w)).alias("start"), (F.pmod(F.col("o_orderkey"), F.lit(10)) == 9).alias("minor"),
        F.explode(F.sequence(F.lit(0), 2 * F.col("n").cast("int") - 1)).alias("step"),
    )
    return _truth(steps.withColumn("vertex_id", vertex_at(F.col("start"), F.col("minor"), F.col("step").cast("long"), w)), w)


def _truth(steps: DataFrame, w: int) -> DataFrame:
    before = F.lag("vertex_id").over(Window.partitionBy("trip_id").orderBy("step"))
    t = steps.withColumn("before", before).where(F.col("before").isNull() | (F.col("before") != F.col("vertex_id")))
    gap = F.col("vertex_id") - F.col("before")
    way = F.when(gap == 1, 0).when(gap == w, 1).when(gap == -1, 2).when(gap == -w, 3)
    return t.select("trip_id", F.col("step").cast("int").alias("step"), "vertex_id", (F.col("before") * 4 + way).alias("edge_id"))


def benchmark_trips(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Held-out trips: eligible orders with a key divisible by 97; the 100 lowest by a fixed shuffle are labelled."""
    sizes = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n")).where(F.col("n").between(4, 8))
    own = sizes.where(F.pmod("l_orderkey", F.lit(97)) == 0).select(F.col("l_orderkey").cast("long").alias("trip_id"))
    rank = F.row_number().over(Window.orderBy(F.pmod(7919 * F.col("trip_id"), F.lit(10007)), "trip_id")) - 1
    return own.withColumn("rank", rank).select("trip_id", F.col("rank").cast("int").alias("rank"), (F.col("rank") % 4).cast("int").alias("labeler"), (F.col("rank") < 100).alias("labelled"))


def toy_vertices(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = F.col("n_nationkey").cast("long")
    col, row = v % 5, F.floor(v / 5).cast("long")
    return table(spark, sf_dir, "nation").select(
        v.alias("vertex_id"), (200 * col + (7 * v) % 13 - 6).cast("double").alias("x"), (200 * row + (11 * v) % 13 - 6).cast("double").alias("y"), col.cast("int").alias("col"), row.cast("int").alias("row")
    )


def toy_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grid_edges(toy_vertices(spark, sf_dir), 5, 5)


def toy_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One trip through the centre for each order: trip_id, seq, vertex_id and the noise of the fix."""
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("trip_id"), F.col("o_custkey").cast("long").alias("c"))
    move = lambda side: F.element_at(F.array(*map(F.lit, (1, 5, -1, -5))), side.cast("int") + 1)
    enter, leave = move(F.col("trip_id") % 4), move((F.col("trip_id") + 1 + F.col("c") % 3) % 4)
    o = o.select("trip_id", "c", F.posexplode(F.array(12 + 2 * enter, 12 + enter, F.lit(12), 12 + leave, 12 + 2 * leave)).alias("seq", "v"))
    t, c, s = F.col("trip_id"), F.col("c"), F.col("seq")
    return o.select(
        "trip_id", "seq", F.col("v").cast("long").alias("vertex_id"),
        (F.pmod(31 * t + 7 * c + 17 * s, F.lit(121)) - 60).cast("double").alias("dx"), (F.pmod(13 * t + 29 * c + 41 * s, F.lit(121)) - 60).cast("double").alias("dy"),
    )


def toy_fixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toy_steps(spark, sf_dir).join(toy_vertices(spark, sf_dir), "vertex_id").select(
        "trip_id", "seq", F.timestamp_micros(F.col("seq").cast("long") * 120_000_000).alias("ts"), (F.col("x") + F.col("dx")).alias("x"), (F.col("y") + F.col("dy")).alias("y")
    )


def event_fixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trips of six fixes out of each user's events: trips that no fit has seen."""
    w = grid_width(spark, sf_dir)
    ev = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value", F.from_json("props", "k int").alias("p"))
    ranked = ev.withColumn("r", F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id")))
    trip = F.col("user_id").cast("long") * 1000 + F.floor((F.col("r") - 1) / 6)
    rows = ranked.withColumn("trip_id", trip).withColumn("seq", (F.col("r") - 1) % 6)
    first = F.min(F.struct("seq", "event_id")).over(Window.partitionBy("trip_id"))["event_id"]
    cents = F.round(F.col("value") * 100).cast("long")
    rows = rows.select(
        "trip_id", "seq", F.col("ts").cast("timestamp").alias("ts"), F.pmod(F.col("user_id") * 7 + F.col("trip_id"), F.lit(w * w)).alias("start"), (F.pmod(first, F.lit(10)) == 9).alias("minor"),
        ((F.pmod(cents, F.lit(50)) + 1) / 51).alias("part"), (F.pmod(F.col("p.k"), F.lit(41)) - 20).cast("double").alias("dx"), (F.pmod(3 * F.col("p.k") + F.col("event_id"), F.lit(41)) - 20).cast("double").alias("dy"),
    )
    return _placed(rows, city_vertices(spark, sf_dir, w), w)
