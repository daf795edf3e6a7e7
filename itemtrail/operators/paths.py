"""Generalisation of places and times, and simplification of paths."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def lift(v: DataFrame, loc: Callable[[Column], Column] | DataFrame | None = None, time: Callable[[Column], Column] | None = None) -> DataFrame:
    """Visits at a higher level.  loc: a column function, or a table (loc, up) that has every place."""
    if isinstance(loc, DataFrame):
        v = v.join(loc, "loc").withColumn("loc", F.col("up")).drop("up")
    elif loc is not None:
        v = v.withColumn("loc", loc(F.col("loc")))
    if time is not None:
        v = v.withColumns({"t_in": time(F.col("t_in")), "t_out": time(F.col("t_out"))})
    return v


def collapse(v: DataFrame, tie: tuple[str, ...] = ("t_out", "loc"), key: str = "tag", weight: str | None = None) -> DataFrame:
    """Adjacent stages at one place become one: first t_in, last t_out; n_stages counts them.

    A null place is a place of its own.
    """
    own = Window.partitionBy(key).orderBy("t_in", *tie)
    change = (F.row_number().over(own) == 1) | ~F.lag("loc").over(own).eqNullSafe(F.col("loc"))
    keep = [F.first(weight).alias(weight)] if weight else []
    return v.withColumn("change", change.cast("int")).withColumn("run", F.sum("change").over(own)).groupBy(key, "run").agg(F.first("loc").alias("loc"), F.min("t_in").alias("t_in"), F.max("t_out").alias("t_out"), F.count(F.lit(1)).alias("n_stages"), *keep).drop("run")


def drop_stages(v: DataFrame, unimportant: Column) -> DataFrame:
    """Moves that do not matter vanish; what they parted grows together."""
    return collapse(v.where(~unimportant))


def merge_prefix(v: DataFrame, until: Column, as_loc: str) -> DataFrame:
    """All stages before the first one that meets ``until`` become one stage."""
    own = Window.partitionBy("tag").orderBy("t_in", "t_out", "loc").rowsBetween(Window.unboundedPreceding, 0)
    reached = F.max(until.cast("int")).over(own) == 1
    return collapse(v.withColumn("reached", reached).withColumn("loc", F.when(F.col("reached"), F.col("loc")).otherwise(F.lit(as_loc))).drop("reached"))


def merge_segment(v: DataFrame, places: list[str], as_loc: str) -> DataFrame:
    return collapse(v.withColumn("loc", F.when(F.col("loc").isin(places), F.lit(as_loc)).otherwise(F.col("loc"))))


def _overlaps_within(v: DataFrame, keys: list[str]) -> DataFrame:
    """tag, n: stays of the same keys that overlap a tag's stays, the stays themselves counted too.

    Those begun by a stay's end, less those ended before its start: running counts over the points
    of time, so no pair is made.
    """
    points = v.groupBy(*keys, F.col("t_in").alias("t")).agg(F.sum("m").alias("s"), F.lit(0).cast("long").alias("e"))
    points = points.unionByName(v.groupBy(*keys, F.col("t_out").alias("t")).agg(F.lit(0).cast("long").alias("s"), F.sum("m").alias("e")))
    points = points.groupBy(*keys, "t").agg(F.sum("s").alias("s"), F.sum("e").alias("e"))
    w = Window.partitionBy(*keys).orderBy("t").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    runs = points.select(*keys, "t", F.sum("s").over(w).alias("begun"), (F.sum("e").over(w) - F.col("e")).alias("ended"))
    begun, ended = runs.select(*keys, F.col("t").alias("t_out"), "begun"), runs.select(*keys, F.col("t").alias("t_in"), "ended")
    met = v.join(begun, [*keys, "t_out"]).join(ended, [*keys, "t_in"])
    return met.groupBy("tag").agg(F.sum(F.col("m") * (F.col("begun") - F.col("ended"))).alias("n"))


def overlaps(v: DataFrame) -> DataFrame:
    """tag, n: pairs of a tag's stay and another tag's stay at the same place that share a time."""
    v = v.groupBy("tag", "loc", "t_in", "t_out").agg(F.count(F.lit(1)).alias("m"))
    own = _overlaps_within(v, ["tag", "loc"]).withColumnRenamed("n", "own")
    return _overlaps_within(v, ["loc"]).join(own, "tag").select("tag", (F.col("n") - F.col("own")).alias("n")).where("n > 0")
