"""Path selection: bundles that visit places in order, by label prefix instead of list intersection.

A direct prefix join would be a Cartesian product, so the last stage's labels are exploded to their
ancestors (at most the path's length) and equi-joined with the first stage's.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import labels as L
from .cuboid import PathCuboid


@dataclass(frozen=True)
class Stage:
    """Conditions on one stay: place, entry within [t_from, t_to], any other predicate."""

    loc: str | None = None
    t_from: object = None
    t_to: object = None
    where: Column | None = None
    range_on: str = "t_in"

    def condition(self) -> Column:
        c = F.lit(True)
        if self.loc is not None:
            c = c & (F.col("loc") == self.loc)
        if self.t_from is not None:
            c = c & (F.col(self.range_on) >= self.t_from)
        if self.t_to is not None:
            c = c & (F.col(self.range_on) <= self.t_to)
        return c if self.where is None else c & self.where


@dataclass(frozen=True)
class PathQuery:
    stages: list[Stage]
    info: Column | None = None
    gaps: bool = True
    extra: dict = field(default_factory=dict)


def stage_gids(c: PathCuboid, s: Stage) -> DataFrame:
    return c.nodes.where(s.condition()).select("gid", "loc", "t_in", "t_out", "n_items", "depth")


def matching_items(c: PathCuboid, info: Column) -> DataFrame:
    """gid, n_match: tags below each bundle whose info meets the condition."""
    tags = c.info.where(info).select("tag")
    leaves = c.tag_leaf.join(tags, "tag", "left_semi").groupBy("gid").agg(F.count(F.lit(1)).alias("n"))
    return leaves.select(F.explode(L.ancestors(F.col("gid"), own=True)).alias("gid"), "n").groupBy("gid").agg(F.sum("n").alias("n_match"))


def select(c: PathCuboid, q: PathQuery) -> DataFrame:
    """start_gid, end_gid, n_items, start_in, start_out, end_in, end_out of matching bundle pairs."""
    first, *middle = q.stages
    last = q.stages[-1]
    ends = stage_gids(c, last)
    if q.info is not None:
        ends = ends.join(matching_items(c, q.info), "gid").withColumn("n_items", F.col("n_match")).drop("n_match")
    ends = ends.select(F.col("gid").alias("end_gid"), "n_items", F.col("t_in").alias("end_in"), F.col("t_out").alias("end_out"), F.col("depth").alias("end_depth"))
    if len(q.stages) == 1:
        return ends.select(F.col("end_gid").alias("start_gid"), "end_gid", "n_items", F.col("end_in").alias("start_in"), F.col("end_out").alias("start_out"), "end_in", "end_out")
    starts = stage_gids(c, first).select(F.col("gid").alias("start_gid"), F.col("t_in").alias("start_in"), F.col("t_out").alias("start_out"), F.col("depth").alias("start_depth"))
    pairs = ends.select("*", F.explode(L.ancestors(F.col("end_gid"))).alias("start_gid")).join(starts, "start_gid")
    for k, s in enumerate(middle[:-1]):
        # the earliest stay after the stage before that meets the condition; greedy is complete here
        hits = stage_gids(c, s).select(F.col("gid").alias("mid_gid"), F.col("depth").alias("mid_depth"))
        after = "start_depth" if k == 0 else f"at{k - 1}"
        opened = pairs.select("*", F.explode(L.ancestors(F.col("end_gid"))).alias("mid_gid")).join(hits, "mid_gid").where(F.col("mid_depth") > F.col(after))
        if not q.gaps:
            opened = opened.where(F.col("mid_depth") == F.col(after) + 1)
        keep = [x for x in pairs.columns if x not in ("start_gid", "end_gid")]
        pairs = opened.groupBy("start_gid", "end_gid").agg(*[F.first(x).alias(x) for x in keep], F.min("mid_depth").alias(f"at{k}"))
    if not q.gaps:
        reached = F.col(f"at{len(middle) - 2}") if len(middle) > 1 else F.col("start_depth")
        pairs = pairs.where(F.col("end_depth") == reached + 1)
    return pairs.select("start_gid", "end_gid", "n_items", "start_in", "start_out", "end_in", "end_out")


KINDS = {"enter_enter": ("start_in", "end_in"), "enter_leave": ("start_in", "end_out"), "leave_enter": ("start_out", "end_in")}


def measure(paths: DataFrame, kind: str = "enter_enter") -> DataFrame:
    """One row: items, item-weighted sum and mean, least and greatest transit."""
    a, b = KINDS[kind]
    t = F.col(b) - F.col(a)
    return paths.agg(
        F.coalesce(F.sum("n_items"), F.lit(0)).alias("n_items"), F.coalesce(F.sum(F.col("n_items") * t), F.lit(0)).alias("sum_transit"),
        F.round(F.sum(F.col("n_items") * t) / F.sum("n_items"), 6).alias("avg_transit"), F.min(t).alias("min_transit"), F.max(t).alias("max_transit"),
    )


def distinct_items(paths: DataFrame) -> DataFrame:
    """Of nested pairs the one that starts and ends first on each end bundle."""
    own = Window.partitionBy("end_gid").orderBy(L.depth(F.col("start_gid")))
    return paths.withColumn("k", F.row_number().over(own)).where("k = 1").drop("k")


def raw_select(v: DataFrame, q: PathQuery, info: DataFrame | None = None) -> DataFrame:
    """The raw design: visits of each stage joined on the tag with ordered times; a row an item."""
    if q.info is not None:
        v = v.join(info.where(q.info).select("tag"), "tag", "left_semi")
    out = None
    for k, s in enumerate(q.stages):
        one = v.where(s.condition()).select("tag", F.col("t_in").alias(f"in{k}"), F.col("t_out").alias(f"out{k}"))
        out = one if out is None else out.join(one, "tag").where(F.col(f"in{k}") > F.col(f"in{k - 1}"))
    last = len(q.stages) - 1
    return out.select("tag", F.col("in0").alias("start_in"), F.col("out0").alias("start_out"), F.col(f"in{last}").alias("end_in"), F.col(f"out{last}").alias("end_out")).distinct()


def nomap_select(stays: DataFrame, q: PathQuery) -> DataFrame:
    """The tag-list design: lists of each stage's stays, exploded and joined on the tag."""
    out = None
    for k, s in enumerate(q.stages):
        one = stays.where(s.condition()).select(F.explode("tags").alias("tag"), F.col("t_in").alias(f"in{k}"), F.col("t_out").alias(f"out{k}"))
        out = one if out is None else out.join(one, "tag").where(F.col(f"in{k}") > F.col(f"in{k - 1}"))
    last = len(q.stages) - 1
    return out.select("tag", F.col("in0").alias("start_in"), F.col("out0").alias("start_out"), F.col(f"in{last}").alias("end_in"), F.col(f"out{last}").alias("end_out")).distinct()
