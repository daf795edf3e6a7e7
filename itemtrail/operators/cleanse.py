"""Readings to visits: runs of readings of a tag at one place.

One exchange, on the tag: the change flag, the running number of the run and the run's aggregation
all use that partitioning.  Readings that are bucketed by tag need none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def dedup(readings: DataFrame) -> DataFrame:
    return readings.dropDuplicates(["tag", "loc", "ts"])


def visits(readings: DataFrame, tie: tuple[str, ...] = ("loc",), leave: str = "last_read", open_tail: bool = False, max_gap: Column | None = None, gap_of=None) -> DataFrame:
    """tag, loc, t_in, t_out, n_reads.

    leave: ``last_read`` (latest reading at the place) or ``next_arrival`` (the next visit's t_in).
    open_tail: the last visit of a tag has a null t_out.  max_gap with gap_of(previous, ts): a
    longer absence starts a new visit.  A null place is a place of its own, unlike any other.
    """
    if leave not in ("last_read", "next_arrival"):
        raise ValueError(leave)
    own = Window.partitionBy("tag").orderBy("ts", *tie)
    change = (F.row_number().over(own) == 1) | ~F.lag("loc").over(own).eqNullSafe(F.col("loc"))
    if max_gap is not None:
        change = change | (gap_of(F.lag("ts").over(own), F.col("ts")) > max_gap)
    marked = readings.withColumn("change", change.cast("int")).withColumn("run", F.sum("change").over(own))
    out = marked.groupBy("tag", "run").agg(F.first("loc").alias("loc"), F.min("ts").alias("t_in"), F.max("ts").alias("t_out"), F.count(F.lit(1)).alias("n_reads"))
    runs = Window.partitionBy("tag").orderBy("run")
    if leave == "next_arrival":
        out = out.withColumn("t_out", F.coalesce(F.lead("t_in").over(runs), F.col("t_out")))
    if open_tail:
        out = out.withColumn("t_out", F.when(F.lead("t_in").over(runs).isNotNull(), F.col("t_out")))
    return out.select("tag", "loc", "t_in", "t_out", "n_reads")


def closed(v: DataFrame) -> DataFrame:
    return v.where(F.col("t_out").isNotNull())


def reduction(readings: DataFrame, v: DataFrame) -> DataFrame:
    """One row: readings, visits, readings a visit."""
    a, b = readings.agg(F.count(F.lit(1)).alias("n_readings")), v.agg(F.count(F.lit(1)).alias("n_visits"))
    return a.crossJoin(b).withColumn("ratio", F.round(F.col("n_readings") / F.col("n_visits"), 6))  # one row by one row
