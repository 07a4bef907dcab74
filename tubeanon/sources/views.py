"""Trajectory views over event-like tables. Every view yields long rows: raw ones (traj_id, h, x, y), h a fractional tick, or
gridded ones (traj_id, t, x, y), t an integer tick. Only the columns that a view needs reach the scan."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Hour number since the epoch of the first tick of `events` (2024-01-01T00:00).
ORIGIN_HOUR = 473_352
WEEK_HOURS = 168


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def hour_of(ts: Column) -> Column:
    return F.unix_micros(ts.cast("timestamp")) / 3_600_000_000.0 - ORIGIN_HOUR


def month_of(ts: Column) -> Column:
    return ((F.year(ts) - 1995) * 12 + F.month(ts) - 1).cast("long")


def prop_k(props: Column) -> Column:
    return F.get_json_object(props, "$.k").cast("double")


def events_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select(F.col("user_id").alias("traj_id"), hour_of(F.col("ts")).alias("h"), F.col("value").alias("x"), prop_k(F.col("props")).alias("y"))


def events_week_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One object for each user and week: shorter objects bound the length of every later array."""
    e = events_raw(spark, sf_dir)
    return e.withColumn("traj_id", F.col("traj_id") * 8 + F.floor(F.col("h") / WEEK_HOURS).cast("long"))


def events_day_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One object for each user and day, in ticks of ten minutes since midnight: many short objects of one day, as a day of traffic has."""
    e = events_raw(spark, sf_dir)
    day = F.floor(F.col("h") / 24).cast("long")
    return e.select((F.col("traj_id") * 32 + day).alias("traj_id"), ((F.col("h") - day * 24) * 6).alias("h"), "x", "y")


def walk_raw(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running sums, in whole hundredths and halves so that they don't depend on the order of addition."""
    w = Window.partitionBy("traj_id").orderBy("h").rowsBetween(Window.unboundedPreceding, 0)
    e = events_raw(spark, sf_dir)
    x = F.sum(F.round((F.col("x") - 50) * 100).cast("long")).over(w) / 100.0
    y = F.sum((2 * F.col("y") - 99).cast("long")).over(w) / 2.0
    return e.select("traj_id", "h", x.alias("x"), y.alias("y"))


def embed_points(spark: SparkSession, sf_dir: str, below: int | None = None) -> DataFrame:
    """A vector of 64 components read as 32 ticks of a plane walk."""
    e = table(spark, sf_dir, "embeddings")
    if below is not None:
        e = e.where(F.col("vec_id") < below)
    at = F.explode(F.sequence(F.lit(0), F.lit(31)))
    e = e.select(F.col("vec_id").alias("traj_id"), "embedding", at.alias("i"))
    part = lambda j: F.col("embedding")[2 * F.col("i") + j].cast("double")
    return e.select("traj_id", F.col("i").cast("long").alias("t"), part(0).alias("x"), part(1).alias("y"))


def supplier_points(spark: SparkSession, sf_dir: str, below: int | None = None) -> DataFrame:
    li = table(spark, sf_dir, "lineitem")
    if below is not None:
        li = li.where(F.col("l_suppkey") < below)
    g = li.groupBy(F.col("l_suppkey").alias("traj_id"), month_of(F.col("l_shipdate")).alias("t"))
    # Whole units and hundredths add up exactly in any order.
    return g.agg(
        (F.sum(F.col("l_quantity").cast("long")) / F.count("*")).alias("x"),
        (10.0 * F.sum(F.round(F.col("l_discount") * 100).cast("long")) / F.count("*")).alias("y"),
    )


def customer_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    g = o.groupBy(F.col("o_custkey").alias("traj_id"), month_of(F.col("o_orderdate")).alias("t"))
    return g.agg((F.sum(F.round(F.col("o_totalprice") * 100).cast("long")) / F.count("*") / 100_000.0).alias("x"), F.count("*").cast("double").alias("y"))


def conv_points(spark: SparkSession, sf_dir: str, shift: int = 0) -> DataFrame:
    c = table(spark, sf_dir, "conversations")
    words = F.size(F.split("text", " "))
    return c.select(F.col("conv_id").alias("traj_id"), (F.col("turn") + shift).alias("t"), F.length("text").cast("double").alias("x"), words.cast("double").alias("y"))


def as_raw(points: DataFrame) -> DataFrame:
    """Gridded rows as raw ones, for resampling over gaps."""
    return points.select("traj_id", F.col("t").cast("double").alias("h"), "x", "y")


VIEWS = {
    "traj_events": events_raw,
    "traj_events_week": events_week_raw,
    "traj_events_day": events_day_raw,
    "walk_events": walk_raw,
    "traj_embed": lambda s, d: as_raw(embed_points(s, d)),
    "traj_supplier": lambda s, d: as_raw(supplier_points(s, d)),
    "traj_customer": lambda s, d: as_raw(customer_points(s, d)),
    "traj_conv": lambda s, d: as_raw(conv_points(s, d)),
}


def load_points(spark: SparkSession, sf_dir: str, view: str) -> DataFrame:
    return VIEWS[view](spark, sf_dir)
