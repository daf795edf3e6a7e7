"""Levels of a build, measures of bundles, and what a build must keep to."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .paths import lift


@dataclass(frozen=True)
class Lift:
    """Places, times and item dimensions at a higher level; None leaves a dimension as it is."""

    loc: Callable[[Column], Column] | DataFrame | None = None
    time: Callable[[Column], Column] | None = None
    dims: dict[str, Callable[[Column], Column] | None] = field(default_factory=dict)

    def visits(self, v: DataFrame, key: str = "tag", weight: str | None = None, measures: tuple[str, ...] = ()) -> DataFrame:
        """Lifted visits, adjacent ones at a place merged; measures of merged stages are added."""
        v = lift(v, self.loc, self.time)
        own = Window.partitionBy(key).orderBy("t_in", "t_out", "loc")
        change = (F.row_number().over(own) == 1) | ~F.lag("loc").over(own).eqNullSafe(F.col("loc"))
        runs = v.withColumn("change", change.cast("int")).withColumn("run", F.sum("change").over(own))
        keep = [F.first(weight).alias(weight)] if weight else []
        return runs.groupBy(key, "run").agg(F.first("loc").alias("loc"), F.min("t_in").alias("t_in"), F.max("t_out").alias("t_out"), *keep, *[F.sum(m).alias(m) for m in measures]).drop("run")

    def information(self, info: DataFrame | None) -> DataFrame | None:
        """tag and lifted dimensions; a dimension lifted by None is dropped, that is, any value."""
        if info is None:
            return None
        gone = [d for d, f in self.dims.items() if f is None]
        return info.drop(*gone).withColumns({d: f(F.col(d)) for d, f in self.dims.items() if f is not None})


def information_records(info: DataFrame, measures: dict[str, str]) -> DataFrame:
    """The information table: a row for each combination of dimensions with its number of tags and sums of measures."""
    dims = [c for c in info.columns if c != "tag" and c not in measures]
    return info.groupBy(*dims).agg(F.count(F.lit(1)).alias("n_tags"), *[F.expr(f"{how}({m})").alias(f"{how}_{m}") for m, how in measures.items()])


def node_facts(staged: DataFrame, nodes: DataFrame, tag_leaf: DataFrame, info: DataFrame | None, measures: tuple[str, ...], key: str = "tag") -> DataFrame:
    """gid, leaf, dims, n, and sum, min, max of each measure: one row for items of one leaf and info record in a bundle.

    Sums and counts, not means, are kept, so that means survive a roll-up.
    """
    dims = [c for c in info.columns if c != key] if info is not None else []
    items = staged.join(tag_leaf.select(key, F.col("gid").alias("leaf")), key)
    if dims:
        items = items.join(info, key)
    named = nodes.select("digest", "gid")
    aggs = [f(m).alias(f"{how}_{m}") for m in measures for how, f in (("sum", F.sum), ("min", F.min), ("max", F.max))]
    return items.groupBy("digest", "leaf", *dims).agg(F.count(F.lit(1)).alias("n"), *aggs).join(named, "digest").drop("digest")


def fact_means(facts: DataFrame, by: list[str], measure: str) -> DataFrame:
    """by, n, mean, least and greatest of a measure, from the kept sums."""
    return facts.groupBy(*by).agg(F.sum("n").alias("n"), F.round(F.sum(f"sum_{measure}") / F.sum("n"), 6).alias("mean"), F.min(f"min_{measure}").alias("least"), F.max(f"max_{measure}").alias("greatest"))


def stays_by_measure(nodes: DataFrame, facts: DataFrame, measure: str) -> DataFrame:
    """loc, t_in, t_out, value, n_labels, n_items: a row for each distinct measure of the bundles that share a stay."""
    own = facts.withColumn("value", F.col(f"sum_{measure}")).join(nodes.select("gid", "loc", "t_in", "t_out"), "gid")
    return own.groupBy("loc", "t_in", "t_out", "value").agg(F.count_distinct("gid").alias("n_labels"), F.sum("n").alias("n_items"))


def travel(nodes: DataFrame) -> DataFrame:
    """gid, loc, n_items, travel: time from leaving the parent's place to entering this one; null at the first."""
    parent = nodes.select(F.col("digest").alias("parent"), F.col("t_out").alias("left"))
    return nodes.join(parent, "parent", "left").select("gid", "loc", "n_items", (F.col("t_in") - F.col("left")).alias("travel"))


def compactness(nodes: DataFrame, v: DataFrame, info: DataFrame, records: DataFrame) -> DataFrame:
    """One row: stays and info records in and out; neither may grow."""
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    stays = nodes.select("loc", "t_in", "t_out").distinct()
    out = one(v, "visits").crossJoin(one(stays, "stays")).crossJoin(one(info, "info_in")).crossJoin(one(records, "info_out"))  # one row each
    return out.withColumn("compact", (F.col("stays") <= F.col("visits")) & (F.col("info_out") <= F.col("info_in")))
