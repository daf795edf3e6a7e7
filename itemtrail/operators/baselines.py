"""The designs that path cuboids are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def tag_list_stays(v: DataFrame, lists: bool = True) -> DataFrame:
    """Stays with tag lists.  ``lists=False`` leaves the lists out: at scale a popular stay's list has no bound."""
    aggs = [F.collect_list("tag").alias("tags")] if lists else []
    return v.groupBy("loc", "t_in", "t_out").agg(F.count(F.lit(1)).alias("n_items"), *aggs)


def transitions(v: DataFrame) -> DataFrame:
    """tag, origin, dest, t_leave, t_arrive of each move; the first origin and the last dest are null."""
    own = Window.partitionBy("tag").orderBy("t_in", "t_out", "loc")
    moves = v.select("tag", F.lag("loc").over(own).alias("origin"), F.col("loc").alias("dest"), F.lag("t_out").over(own).alias("t_leave"), F.col("t_in").alias("t_arrive"))
    last = v.withColumn("next", F.lead("loc").over(own)).where(F.col("next").isNull())
    return moves.unionByName(last.select("tag", F.col("loc").alias("origin"), F.lit(None).cast("string").alias("dest"), F.col("t_out").alias("t_leave"), F.lit(None).cast(dict(v.dtypes)["t_in"]).alias("t_arrive")))


def transition_dwell(moves: DataFrame) -> DataFrame:
    """loc, n_items, total dwell from transition records: a self-join of arrivals and departures."""
    arrive = moves.where(F.col("dest").isNotNull()).select("tag", F.col("dest").alias("loc"), "t_arrive")
    leave = moves.where(F.col("origin").isNotNull()).select("tag", F.col("origin").alias("loc"), "t_leave")
    own = Window.partitionBy("tag", "loc")
    a = arrive.withColumn("k", F.row_number().over(own.orderBy("t_arrive")))
    b = leave.withColumn("k", F.row_number().over(own.orderBy("t_leave")))
    return a.join(b, ["tag", "loc", "k"]).groupBy("loc").agg(F.count(F.lit(1)).alias("n_items"), F.sum(F.col("t_leave") - F.col("t_arrive")).alias("dwell"))


def trie(v: DataFrame) -> DataFrame:
    """path_text, n_items: prefixes of places alone, which cannot tell when items were together."""
    own = Window.partitionBy("tag").orderBy("t_in", "t_out", "loc").rowsBetween(Window.unboundedPreceding, 0)
    return v.select(F.array_join(F.collect_list("loc").over(own), ">").alias("path_text")).groupBy("path_text").agg(F.count(F.lit(1)).alias("n_items"))


def visit_cube(v: DataFrame, *dims: str) -> DataFrame:
    return v.cube(*dims).agg(F.grouping_id().alias("grp"), F.count(F.lit(1)).alias("n"))


def list_intersections(v: DataFrame) -> DataFrame:
    """loc, t_in, next_loc, next_in, n_items of stays that share tags, by intersecting tag lists of neighbouring places.

    What a plain group-by has to do for want of links: every pair of stays, the later begun first after
    the earlier ended, is intersected.  For small tables only; the path design never does it.
    """
    stays = tag_list_stays(v)
    a = stays.select("loc", "t_in", "t_out", "tags")
    b = stays.select(F.col("loc").alias("next_loc"), F.col("t_in").alias("next_in"), F.col("tags").alias("next_tags"))
    met = a.join(b, F.col("next_in") > F.col("t_out")).withColumn("n_items", F.size(F.array_intersect("tags", "next_tags")))
    return met.where("n_items > 0").select("loc", "t_in", "next_loc", "next_in", F.col("n_items").cast("long").alias("n_items"))
