"""Level-wise mining: frequent itemsets, their deepening along a hierarchy, frequent path segments."""

from __future__ import annotations

from itertools import count

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.staging import stage


def apriori(baskets: DataFrame, least: int, longest: int | None = None) -> DataFrame:
    """itemset_text, size, support of sets of items in at least ``least`` baskets (basket, item).

    Each round makes candidates from the frequent sets alone: two that differ in their last item, all
    of whose other subsets are frequent too.  Baskets are then counted against candidates only: a
    basket's frequent sets of the round before, grown by one of its items to a candidate.  Rounds go on
    until no set is frequent, or up to ``longest`` items if that is given.
    """
    b = stage(baskets.select("basket", F.col("item").cast("string").alias("item")).distinct(), "baskets")
    one = b.groupBy("item").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= least)
    items = stage(b.join(one.select("item"), "item", "left_semi"), "frequent-items")
    level = stage(one.select(F.array("item").alias("items"), "support"), "frequent1")
    out = level.select(F.array_join("items", ",").alias("itemset_text"), F.lit(1).alias("size"), "support")
    held = items.select("basket", F.array("item").alias("items"))
    for k in count(2) if longest is None else range(2, longest + 1):
        found = candidates(level.select("items"), k)
        if found.isEmpty():
            break
        grow = found.select(F.slice("items", 1, k - 1).alias("items"), F.element_at("items", -1).alias("item"), F.col("items").alias("grown"))
        grown = held.join(grow, "items").join(items, ["basket", "item"], "left_semi").select("basket", F.col("grown").alias("items"))
        level = stage(grown.groupBy("items").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= least), f"frequent{k}")
        if level.isEmpty():
            break
        out = out.unionByName(level.select(F.array_join("items", ",").alias("itemset_text"), F.lit(k).alias("size"), "support"))
        held = stage(grown.join(level.select("items"), "items", "left_semi"), f"sets{k}")
    return out


def candidates(frequent: DataFrame, k: int) -> DataFrame:
    """items: sets of k sorted items all of whose subsets of k - 1 are frequent."""
    head = F.slice("items", 1, k - 2) if k > 2 else F.array().cast("array<string>")
    a = frequent.select(head.alias("head"), F.element_at("items", -1).alias("x"))
    joined = a.join(a.select("head", F.col("x").alias("y")), "head").where("x < y")
    made = stage(joined.select(F.concat("head", F.array("x", "y")).alias("items")), f"candidates{k}")
    if k == 2:
        return made
    subsets = made.select("items", F.posexplode("items").alias("at", "_")).select("items", F.filter("items", lambda _, i: i != F.col("at")).alias("subset"))
    whole = subsets.join(frequent.select(F.col("items").alias("subset")), "subset", "left_semi").groupBy("items").agg(F.count(F.lit(1)).alias("n"))
    return whole.where(F.col("n") == k).select("items")


def deepen(baskets: DataFrame, parent: DataFrame, least_high: int, least_low: int) -> DataFrame:
    """Frequent low-level items, looked at only below frequent high-level ones: item, parent, support."""
    up = baskets.join(parent, "item").select("basket", "parent").distinct()
    high = up.groupBy("parent").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least_high).select("parent")
    low = baskets.join(parent.join(high, "parent", "left_semi"), "item").select("basket", "item", "parent").distinct()
    return low.groupBy("item", "parent").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= least_low)


def frequent_segments(v: DataFrame, length: int, least: int) -> DataFrame:
    """segment, n: runs of places along paths that at least ``least`` tags show."""
    own = Window.partitionBy("tag").orderBy("t_in", "t_out", "loc")
    steps = [F.lead("loc", k).over(own).alias(f"p{k}") for k in range(length)]
    runs = v.select("tag", *steps).where(F.col(f"p{length - 1}").isNotNull())
    named = runs.select("tag", F.concat_ws(">", *[f"p{k}" for k in range(length)]).alias("segment")).distinct()
    return named.groupBy("segment").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)


def deviation(paths: DataFrame, period: str, path: str) -> DataFrame:
    """period, path, n, share of the period's items; share_before of the period before (0: new)."""
    counts = paths.groupBy(period, path).agg(F.count(F.lit(1)).alias("n"))
    totals = counts.groupBy(period).agg(F.sum("n").alias("all"))  # a row a period; no window over all its paths
    shares = counts.join(totals, period).withColumn("share", F.round(F.col("n") / F.col("all"), 6)).drop("all")
    before = shares.select((F.col(period) + 1).alias(period), path, F.col("share").alias("share_before"))
    return shares.join(before, [period, path], "left").withColumn("share_before", F.coalesce("share_before", F.lit(0.0)))


def deepen_sets(baskets: DataFrame, parent: DataFrame, least_high: int, least_low: int, size: int = 2) -> DataFrame:
    """itemset_text, size, support of low-level sets whose parents' set is frequent: nothing else is drilled into.

    Items of one parent are not paired, as a set of parents has each once.
    """
    up = baskets.join(parent, "item").select("basket", F.col("parent").alias("item")).distinct()
    high = apriori(up, least_high, size).where(F.col("size") == size).select(F.col("itemset_text").alias("parents"))
    low = baskets.join(parent, "item").select("basket", "item", "parent").distinct()
    kept = low.join(high.select(F.explode(F.split("parents", ",")).alias("parent")).distinct(), "parent", "left_semi")
    kept = stage(kept, "below-frequent")
    sets = kept.select("basket", F.array("item").alias("items"), F.array("parent").alias("of"))
    for _ in range(size - 1):
        joined = sets.join(kept, "basket").where(F.col("parent") > F.element_at("of", -1))
        sets = joined.select("basket", F.concat("items", F.array("item")).alias("items"), F.concat("of", F.array("parent")).alias("of"))
    sets = sets.withColumn("parents", F.array_join("of", ",")).join(high, "parents", "left_semi")
    counted = sets.groupBy("items").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= least_low)
    return counted.select(F.array_join("items", ",").alias("itemset_text"), F.lit(size).alias("size"), "support")


def rare_paths(nodes: DataFrame, most: int) -> DataFrame:
    """gid, loc, depth, n_items: ends of paths that at most so many items took all the way, by the cuboid's counts alone."""
    return nodes.where((F.col("n_ends") > 0) & (F.col("n_ends") <= most)).select("gid", "loc", "depth", F.col("n_ends").alias("n_items"))


def trend(stays: DataFrame, period: Column) -> DataFrame:
    """loc, n_periods, slope: least-squares change of a place's items from one period to the next."""
    by = stays.groupBy("loc", period.alias("t")).agg(F.sum("n_items").alias("n"))
    return by.groupBy("loc").agg(F.count(F.lit(1)).alias("n_periods"), F.round(F.regr_slope(F.col("n").cast("double"), F.col("t").cast("double")), 6).alias("slope"))


def lift_of(items: DataFrame, bad: str, place: str) -> DataFrame:
    """place, n, n_bad, lift: how much more often bad items passed a place than items do at large."""
    total = items.agg(F.avg(F.col(bad).cast("int")).alias("rate"))
    by = items.groupBy(place).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col(bad).cast("long")).alias("n_bad"))
    return by.crossJoin(F.broadcast(total)).select(place, "n", "n_bad", F.round(F.col("n_bad") / F.col("n") / F.col("rate"), 6).alias("lift"))  # total is one row
