"""Path cuboids: labelled bundles, stays, links and the tags' leaves at one level."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import labels as L
from ..plans.staging import scratch, stage
from . import prefix


@dataclass(frozen=True)
class PathCuboid:
    """nodes (gid, digest, ...), tag_leaf (tag, gid), and what follows from them."""

    nodes: DataFrame
    tag_leaf: DataFrame
    info: DataFrame | None = None  # tag and its dimensions
    facts: DataFrame | None = None  # gid, leaf, dims, n and aggregates of each measure

    @property
    def stays(self) -> DataFrame:
        return stays(self.nodes)

    @property
    def stay_gid(self) -> DataFrame:
        """The long form of the label sets of stays: never one long array for a popular stay."""
        return self.nodes.select("gid", "loc", "t_in", "t_out", (F.col("t_out") - F.col("t_in")).alias("dwell"), "n_items")

    @property
    def links(self) -> DataFrame:
        return links(self.nodes, self.tag_leaf)


def number_siblings(nodes: DataFrame) -> DataFrame:
    """nodes with ``ord``: the place among siblings by (loc, t_in, t_out), from 0.

    Any parent may have more children than fit one task, so all are numbered in two phases: ranges
    of (parent, order), each counted by itself; a parent that spans ranges is shifted by what the ranges
    before hold of it.  A range has at most two such parents, so the shifts are few.
    """
    order = ["loc", "t_in", "t_out"]
    ranged = nodes.repartitionByRange("parent", *order)
    ranged = stage(ranged.withColumn("range", F.spark_partition_id()), "ranged-nodes")
    counts = ranged.groupBy("parent", "range").agg(F.count(F.lit(1)).alias("n"))
    wide = counts.join(counts.groupBy("parent").agg(F.count(F.lit(1)).alias("spans")).where("spans > 1"), "parent")
    before = wide.withColumn("before", F.coalesce(F.sum("n").over(Window.partitionBy("parent").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    local = ranged.withColumn("k", F.row_number().over(Window.partitionBy("parent", "range").orderBy(*order)) - 1)
    shifted = local.join(F.broadcast(before.select("parent", "range", "before")), ["parent", "range"], "left")  # at most two rows a range
    return shifted.withColumn("ord", (F.col("k") + F.coalesce("before", F.lit(0))).cast("int")).drop("range", "k", "before")


def label(nodes: DataFrame, start: int = 0) -> DataFrame:
    """nodes with dotted labels ``gid``: the sibling numbers of all stages below the root ``0``."""
    with scratch() as keep:
        numbered = keep(stage(number_siblings(nodes), "numbered"))
    numbered = numbered.withColumn("ord", F.col("ord") + F.when(F.col("depth") == 1, F.lit(start)).otherwise(0))
    named = prefix.climb(numbered, F.col("ord"), ".")
    return numbered.join(named.select("digest", F.concat(F.lit("0."), "text").alias("gid")), "digest")


def build(v: DataFrame, info: DataFrame | None = None, key: str = "tag", weight: str | None = None, start: int = 0, level=None, measures: tuple[str, ...] = ()) -> PathCuboid:
    """The cuboid of visits and item information at a level; everything after one scan of the visits works on what it staged.

    level: a ``measures.Lift`` of places, times and dimensions, after which stages at one place are merged.
    measures: numeric columns of the visits, kept for each bundle, leaf and info record in ``facts``.
    """
    if level is not None:
        v, info = level.visits(v, key, weight, measures), level.information(info)
    facts = None
    with scratch() as keep:
        with scratch() as on:
            staged = stage(prefix.stages(v, key, weight, extra=measures), "stages")
            counted = on(stage(prefix.nodes(staged, weight), "counted"))
            leaf = on(stage(staged.where("last").select(key, *([weight] if weight else []), "digest"), "leaf-digests"))
            if measures:
                on(staged)
        nodes = keep(stage(label(counted, start), "nodes"))
        tag_leaf = keep(stage(leaf.join(nodes.select("digest", "gid"), "digest").drop("digest"), "tag-leaf"))
        if measures:
            from .measures import node_facts

            facts = keep(stage(node_facts(staged, nodes, tag_leaf, info, measures, key), "facts"))
    return PathCuboid(nodes, tag_leaf, info, facts)


def links(nodes: DataFrame, tag_leaf: DataFrame, key: str = "tag") -> DataFrame:
    """gid, child, kind: bundles to bundles, to the rest that stops there, and to tags."""
    parent = L.parent(F.col("gid"))
    down = nodes.select(parent.alias("gid"), F.col("gid").alias("child"), F.lit("node").alias("kind"))
    inner = nodes.where("n_ends < n_items")
    stop = inner.where("n_ends > 0").select("gid", F.concat(F.lit("s"), "gid").alias("child"), F.lit("stop").alias("kind"))
    ends = tag_leaf.join(inner.select("gid", F.lit(True).alias("goes_on")), "gid", "left")
    tags = ends.select(F.when(F.col("goes_on"), F.concat(F.lit("s"), "gid")).otherwise(F.col("gid")).alias("gid"), F.col(key).cast("string").alias("child"), F.lit("tag").alias("kind"))
    return down.unionByName(stop).unionByName(tags)


def stays(nodes: DataFrame, measure=None) -> DataFrame:
    """loc, t_in, t_out, dwell, gids_text, n_bundles, n_items: bundles that share a stay, merged."""
    m = F.col("t_out") - F.col("t_in") if measure is None else measure
    grouped = nodes.withColumn("dwell", m).groupBy("loc", "t_in", "t_out", "dwell")
    return grouped.agg(F.array_join(F.sort_array(F.collect_list("gid")), ",").alias("gids_text"), F.count(F.lit(1)).alias("n_bundles"), F.sum("n_items").alias("n_items"))


def stay_rows(nodes: DataFrame) -> DataFrame:
    """As ``stays`` without the label list, for places whose set of bundles has no bound."""
    return nodes.groupBy("loc", "t_in", "t_out").agg(F.count(F.lit(1)).alias("n_bundles"), F.sum("n_items").alias("n_items"))


def reconstruct(c: PathCuboid) -> DataFrame:
    """Visits again: each tag's leaf label names all stages above it."""
    steps = c.tag_leaf.select("tag", F.explode(L.ancestors(F.col("gid"), own=True)).alias("gid"))
    return steps.join(c.nodes.select("gid", "loc", "t_in", "t_out"), "gid").select("tag", "loc", "t_in", "t_out")


def expand(c: PathCuboid, gids: DataFrame) -> DataFrame:
    """gid, tag: all tags below the given labels, by an equi-join on exploded ancestors."""
    leaves = c.tag_leaf.select("tag", F.explode(L.ancestors(F.col("gid"), own=True)).alias("gid"))
    return leaves.join(gids.select("gid").distinct(), "gid").select("gid", "tag")


def compact_links(nodes: DataFrame, tag_leaf: DataFrame, key: str = "tag") -> DataFrame:
    """As ``links``, but chains of single children shrink to their lowest bundle; labels stay as they are.

    A bundle is kept if it branches or items end there; each kept one hangs below the nearest kept
    one above it, and a leaf of one tag is that tag.
    """
    children = nodes.groupBy("parent").agg(F.count(F.lit(1)).alias("n_children")).withColumnRenamed("parent", "digest")
    marked = nodes.join(children, "digest", "left")
    kept = stage(marked.where("coalesce(n_children, 0) <> 1 or n_ends > 0").select("gid", "n_items", "n_ends"), "kept-bundles")
    above = kept.select(F.col("gid").alias("child"), F.explode(L.ancestors(F.col("gid"))).alias("gid")).join(kept.select("gid"), "gid", "left_semi")
    lowest = above.groupBy("child").agg(F.max_by("gid", F.length("gid")).alias("gid"))
    single = (F.col("n_items") == 1) & (F.col("n_ends") == 1)
    tags = tag_leaf.select("gid", F.col(key).cast("string").alias("tag"))
    down = kept.select(F.col("gid").alias("child"), single.alias("single")).join(lowest, "child", "left").withColumn("gid", F.coalesce("gid", F.lit("0")))
    nodes_down = down.where(~F.col("single")).select("gid", "child", F.lit("node").alias("kind"))
    ones = down.where("single").join(tags.withColumnRenamed("gid", "child"), "child").select("gid", F.col("tag").alias("child"), F.lit("tag").alias("kind"))
    inner = kept.where("n_ends > 0 and n_ends < n_items")
    stop = inner.select("gid", F.concat(F.lit("s"), "gid").alias("child"), F.lit("stop").alias("kind"))
    ends = tags.join(kept.where(~single).select("gid", (F.col("n_ends") < F.col("n_items")).alias("goes_on")), "gid")
    own = ends.select(F.when(F.col("goes_on"), F.concat(F.lit("s"), "gid")).otherwise(F.col("gid")).alias("gid"), F.col("tag").alias("child"), F.lit("tag").alias("kind"))
    return nodes_down.unionByName(ones).unionByName(stop).unionByName(own)


def collapse_tree(nodes: DataFrame) -> DataFrame:
    """gid, into: the bundle that stands for each one when bundles at their parent's place merge with it.

    The whole run of bundles at one place is one after it, from the earliest entry to the latest
    leaving; found on the labels, in one step, for runs of any length.
    """
    parent = nodes.select(F.col("gid").alias("up"), F.col("loc").alias("up_loc"))
    heads = nodes.withColumn("up", L.parent(F.col("gid"))).join(parent, "up", "left")
    heads = stage(heads.where("up_loc is null or up_loc <> loc").select("gid"), "run-heads")
    above = nodes.select("gid", F.explode(L.ancestors(F.col("gid"), own=True)).alias("into")).join(heads.withColumnRenamed("gid", "into"), "into", "left_semi")
    return above.groupBy("gid").agg(F.max_by("into", F.length("into")).alias("into"))


def merged_tree(nodes: DataFrame) -> DataFrame:
    """into, loc, t_in, t_out, n_items, n_merged of the tree after ``collapse_tree``."""
    met = nodes.join(collapse_tree(nodes), "gid")
    head = F.col("gid") == F.col("into")
    return met.groupBy("into", "loc").agg(F.min("t_in").alias("t_in"), F.max("t_out").alias("t_out"), F.max(F.when(head, F.col("n_items"))).alias("n_items"), F.count(F.lit(1)).alias("n_merged"))


def intervals(nodes: DataFrame) -> DataFrame:
    """gid, lo, hi: places in the order of labels of a bundle and of the last one below it."""
    below = nodes.select(F.explode(L.ancestors(F.col("gid"), own=True)).alias("gid")).groupBy("gid").agg(F.count(F.lit(1)).alias("size"))
    keyed = nodes.select("gid", L.sort_key(F.col("gid")).alias("k")).repartitionByRange("k")
    ranged = stage(keyed.withColumn("range", F.spark_partition_id()), "label-ranges")
    counts = ranged.groupBy("range").agg(F.count(F.lit(1)).alias("n"))
    shift = counts.withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))  # one row a range
    local = ranged.withColumn("i", F.row_number().over(Window.partitionBy("range").orderBy("k")) - 1)
    placed = local.join(F.broadcast(shift), "range").select("gid", (F.col("i") + F.col("before")).alias("lo"))
    return placed.join(below, "gid").select("gid", "lo", (F.col("lo") + F.col("size") - 1).alias("hi"))


def roll_up(c: PathCuboid, lift, level=None) -> PathCuboid:
    """A higher cuboid from this one: a leaf fixes its tags' path, so one weighted path a leaf.

    level: a ``measures.Lift`` whose dimensions are applied to the information.
    """
    from .paths import collapse

    leaves = c.tag_leaf.groupBy("gid").agg(F.count(F.lit(1)).alias("w")).withColumnRenamed("gid", "leaf")
    steps = leaves.select("leaf", "w", F.explode(L.ancestors(F.col("leaf"), own=True)).alias("gid"))
    path = steps.join(c.nodes.select("gid", "loc", "t_in", "t_out"), "gid").drop("gid")
    up = build(collapse(lift(path), key="leaf", weight="w"), key="leaf", weight="w")
    moved = c.tag_leaf.withColumnRenamed("gid", "leaf").join(up.tag_leaf.select("leaf", "gid"), "leaf").select("tag", "gid")
    return PathCuboid(up.nodes, moved, c.info if level is None else level.information(c.info))
