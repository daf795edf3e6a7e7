"""Cost measures: sizes of the designs, list storage units, page reads of path queries, bulkiness."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import labels as L
from ..operators.cuboid import PathCuboid

WIDTH, PAGE = 4, 4096  # bytes of an identifier and of a page


def sizes(c: PathCuboid, v: DataFrame | None, compact: bool = False) -> DataFrame:
    """design, n_rows, n_list_entries, n_bytes for raw visits, tag lists, path labels, and these with compact links.

    Every identifier, place, time, count and measure weighs WIDTH bytes.  Where v is None, the visits are those
    that the cuboid stands for, which its bundles' counts give.
    """
    if v is None:
        groups = c.nodes.groupBy("loc", "t_in", "t_out").agg(F.sum("n_items").alias("n"))
        n_visits = c.nodes.agg(F.coalesce(F.sum("n_items"), F.lit(0)).alias("n_rows"))
    else:
        groups = v.groupBy("loc", "t_in", "t_out").agg(F.count(F.lit(1)).alias("n"))
        n_visits = v.agg(F.count(F.lit(1)).alias("n_rows"))
    raw = n_visits.select(F.lit("raw").alias("design"), "n_rows", F.lit(0).cast("long").alias("n_list_entries"), (F.col("n_rows") * 4 * WIDTH).alias("n_bytes"))
    nomap = groups.agg(F.count(F.lit(1)).alias("n_rows"), F.sum("n").alias("n_list_entries")).select(F.lit("nomap").alias("design"), "n_rows", "n_list_entries", (F.col("n_rows") * 5 * WIDTH + F.col("n_list_entries") * WIDTH).alias("n_bytes"))
    merged = c.nodes.groupBy("loc", "t_in", "t_out").agg(F.count(F.lit(1)).alias("g")).agg(F.count(F.lit(1)).alias("n_rows"), F.sum("g").alias("labels"))
    # one row by one row
    mapped = [merged.crossJoin(units).select(F.lit(name).alias("design"), "n_rows", (F.col("labels") + F.col("units")).alias("n_list_entries"), (F.col("n_rows") * 5 * WIDTH + (F.col("labels") + F.col("units")) * WIDTH).alias("n_bytes")) for name, units in (("map", plain_units(c.nodes)), ("compact", compact_units(c.nodes)))]
    return raw.unionByName(nomap).unionByName(mapped[0]).unionByName(mapped[1]) if compact else raw.unionByName(nomap).unionByName(mapped[0])


def link_units(links: DataFrame) -> DataFrame:
    """One row, units: a unit for each link key (the root's aside) and one for each child."""
    return links.where("gid <> '0'").groupBy("gid").agg(F.count(F.lit(1)).alias("k")).agg((F.count(F.lit(1)) + F.sum("k")).alias("units"))


def plain_units(nodes: DataFrame) -> DataFrame:
    """As ``link_units`` of ``links``, by the bundles' counts: no row a tag is joined.

    Below the root, a bundle is a child; one that items go on from is a key; one where items end is the key
    of their tags, by its stop if others go on, and the stop is a child.
    """
    goes, ends = F.col("n_ends") < F.col("n_items"), F.col("n_ends") > 0
    return nodes.agg(_total((F.col("depth") > 1).cast("long") + goes.cast("long") + (goes & ends).cast("long") + ends.cast("long") + F.col("n_ends")))


def compact_units(nodes: DataFrame) -> DataFrame:
    """As ``link_units`` of ``compact_links``, by the bundles' counts.

    Of the bundles kept, each hangs below another but for one a bundle of the first stage, where the chain
    below that first branches or ends.
    """
    own = nodes.select("gid", "n_items", "n_ends", F.lit(0).cast("long").alias("child"))
    up = nodes.where("depth > 1").select(L.parent(F.col("gid")).alias("gid"), F.lit(None).cast("long").alias("n_items"), F.lit(None).cast("long").alias("n_ends"), F.lit(1).cast("long").alias("child"))
    met = own.unionByName(up).groupBy("gid").agg(F.max("n_items").alias("n_items"), F.max("n_ends").alias("n_ends"), F.sum("child").alias("n_children"))
    kept = met.where("n_children <> 1 or n_ends > 0")
    goes, ends = F.col("n_ends") < F.col("n_items"), F.col("n_ends") > 0
    single = (F.col("n_items") == 1) & (F.col("n_ends") == 1)
    units = kept.agg(_total(1 + goes.cast("long") + (goes & ends).cast("long") + F.when(ends & ~single, F.col("n_ends") + 1).otherwise(0)).alias("all"))
    first = nodes.where("depth = 1").agg(F.count(F.lit(1)).alias("first"))
    return units.crossJoin(first).select((F.col("all") - F.col("first")).alias("units"))  # one row by one row


def _total(units):
    return F.coalesce(F.sum(units), F.lit(0)).alias("units")


def compression(size: DataFrame) -> DataFrame:
    raw = size.where("design = 'raw'").select(F.col("n_bytes").alias("raw_bytes"))
    return size.crossJoin(F.broadcast(raw)).select("design", "n_bytes", F.round(1 - F.col("n_bytes") / F.col("raw_bytes"), 6).alias("saved"))  # raw is one row


def bulkiness(nodes: DataFrame) -> DataFrame:
    return nodes.groupBy("depth").agg(F.count(F.lit(1)).alias("n_nodes"), F.round(F.avg("n_items"), 6).alias("mean_items"))


def storage_units(groups: list[int], items: int) -> dict[str, int]:
    """Units of full tag lists, of labels, and of links, for nested groups of the given sizes."""
    counts = [items // g for g in groups]
    return {"full": items * len(groups), "labels": sum(counts), "links": sum(a + b for a, b in zip(counts, [*counts[1:], items], strict=True))}


def pages(matches, entry: int):
    return F.ceil(matches * entry / PAGE).cast("long")
