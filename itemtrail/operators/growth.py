"""Growing and fading stores: appended visits, linked continuation of paths, coarser old data."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import labels as L
from ..plans.staging import stage
from . import prefix
from .cuboid import PathCuboid, build, number_siblings, roll_up
from .measures import Lift
from .paths import lift


def split_late(new: DataFrame, high_water) -> tuple[DataFrame, DataFrame]:
    """Visits after the stored high-water mark, and the late ones for quarantine."""
    return new.where(F.col("t_in") >= high_water), new.where(F.col("t_in") < high_water)


def append_union(c: PathCuboid, new: DataFrame) -> PathCuboid:
    """New visits as paths of their own, numbered past the existing ones; old labels never change."""
    start = c.nodes.where("depth = 1").agg(F.max("ord")).first()[0]
    more = build(new, start=0 if start is None else start + 1)
    return PathCuboid(c.nodes.unionByName(more.nodes), c.tag_leaf.unionByName(more.tag_leaf), c.info)


def append_linked(c: PathCuboid, new: DataFrame, high_water=None) -> PathCuboid:
    """New visits of known tags go on below their leaf, those of new tags from the root.

    Only the new visits are scanned: a tag's chain starts from its leaf's digest, so new bundles get
    digests as if the whole path had been chained; old bundles keep their labels, new children are
    numbered past their siblings.  ``n_items`` of old bundles stays, as their tags only move on;
    ``n_ends`` falls by those that do.  Visits before ``high_water`` are an error.
    """
    if high_water is not None and not new.where(F.col("t_in") < high_water).isEmpty():
        raise ValueError("visits before the stored high-water mark; split_late() sets them apart")
    digests = c.nodes.select("gid", F.col("digest").alias("prior"), F.col("depth").alias("base"))
    leaf = new.select("tag").distinct().join(c.tag_leaf, "tag").join(digests, "gid").select("tag", "gid", "prior", "base")
    leaf = stage(leaf, "touched-leaves")
    staged = stage(prefix.stages_below(new.select("tag", "loc", "t_in", "t_out"), leaf.select("tag", "prior", "base")), "new-stages")
    fresh = prefix.nodes(staged).join(c.nodes.select("digest"), "digest", "left_anti")
    again = prefix.nodes(staged).join(c.nodes.select("digest"), "digest", "left_semi").select("digest", F.col("n_items").alias("more"), F.col("n_ends").alias("more_ends"))
    moved = leaf.groupBy(F.col("prior").alias("digest")).agg(F.count(F.lit(1)).alias("gone"))
    used = c.nodes.groupBy("parent").agg((F.max("ord") + 1).alias("used"))
    numbered = number_siblings(stage(fresh, "new-bundles")).join(used, "parent", "left")
    numbered = stage(numbered.withColumn("ord", (F.col("ord") + F.coalesce("used", F.lit(0))).cast("int")).drop("used"), "new-numbered")
    tops = c.nodes.select(F.col("digest").alias("parent"), F.col("gid").alias("top"))
    named = prefix.climb_from(numbered, F.col("ord"), ".", tops, F.lit("0"))
    more = numbered.join(named.select("digest", F.col("text").alias("gid")), "digest").select(*c.nodes.columns)
    old = c.nodes.join(again, "digest", "left").join(moved, "digest", "left")
    old = old.withColumns({"n_items": F.col("n_items") + F.coalesce("more", F.lit(0)), "n_ends": F.col("n_ends") + F.coalesce("more_ends", F.lit(0)) - F.coalesce("gone", F.lit(0))}).select(*c.nodes.columns)
    nodes = stage(old.unionByName(more), "grown-nodes")
    ends = staged.where("last").select("tag", "digest").join(nodes.select("digest", "gid"), "digest").select("tag", "gid")
    still = c.tag_leaf.join(new.select("tag").distinct(), "tag", "left_anti").select("tag", "gid")
    return PathCuboid(nodes, stage(still.unionByName(ends), "grown-leaves"), c.info)


def fade_cuboid(c: PathCuboid, old: Column, to: Lift) -> tuple[PathCuboid, PathCuboid]:
    """Old leaves at a coarser level by roll-up, the others as they are: two cuboids that share no tag.

    old: a condition on the last stage of a path (loc, t_in, t_out).
    """
    leaves = c.tag_leaf.join(c.nodes.where(old).select("gid"), "gid", "left_semi").select("tag", "gid")
    rest = c.tag_leaf.join(leaves.select("tag"), "tag", "left_anti").select("tag", "gid")
    return roll_up(PathCuboid(c.nodes, leaves, c.info), lambda v: lift(v, to.loc, to.time)), with_leaves(c, rest)


def with_leaves(c: PathCuboid, tag_leaf: DataFrame) -> PathCuboid:
    """The part of a cuboid that the given tags make up, labels as they are."""
    counts = tag_leaf.groupBy("gid").agg(F.count(F.lit(1)).alias("w"))
    along = counts.select(F.col("gid").alias("leaf"), "w", F.explode(L.ancestors(F.col("gid"), own=True)).alias("gid"))
    n = along.groupBy("gid").agg(F.sum("w").alias("n_items"), F.sum(F.when(F.col("leaf") == F.col("gid"), F.col("w")).otherwise(0)).alias("n_ends"))
    return PathCuboid(c.nodes.drop("n_items", "n_ends").join(n, "gid").select(*c.nodes.columns), tag_leaf, c.info)


def fade(v: DataFrame, old: Column, loc: Callable | DataFrame | None = None, time: Callable | None = None) -> DataFrame:
    """Visits that meet ``old`` at a coarser level, the others as they are; ``faded`` tells which."""
    return lift(v.where(old), loc, time).withColumn("faded", F.lit(True)).unionByName(v.where(~old).withColumn("faded", F.lit(False)))
