"""Pages that path queries read in the three designs: index leaves, records, tag lists and links.

All inner index pages are held in memory, so an index predicate costs the leaf pages of its entries:
(tag, record) pairs for visits and for stays with tag lists, labels for the path design.  A record that
is fetched costs a page, or as many as its table has.  Lists and links are read in runs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import labels as L
from ..operators.cuboid import PathCuboid
from .cost import PAGE, WIDTH
from .staging import stage

N_QUERIES, AROUND = 100, 600


def random_queries(spark: SparkSession, v: DataFrame, base: int, block: int, products: int, n: int = N_QUERIES) -> tuple[DataFrame, DataFrame]:
    """Queries (qid, product, k, t0, t1) and their places (qid, pos, loc, k).

    Query i follows tag i * 7919 modulo ``base`` through two to four of its stages, the last included, and
    asks for an entry there within ``AROUND`` of the tag's own.  Every fifth asks the places backwards, every
    seventh another product, so some answers are empty.
    """
    tags = {i: i * 7919 % base for i in range(n)}
    wanted = spark.createDataFrame([(t,) for t in set(tags.values())], "tag long")
    stops: dict[int, list] = {}
    for r in v.join(F.broadcast(wanted), "tag").select("tag", "t_in", "loc").collect():  # the stages of n tags
        stops.setdefault(r["tag"], []).append((r["t_in"], r["loc"]))
    queries, places = [], []
    for i, tag in tags.items():
        own, k = sorted(stops[tag]), 2 + i % 3
        picked = sorted({(i + j) % 4 for j in range(k - 1)} | {4})
        asked = [own[s] for s in (picked[::-1] if i % 5 == 0 else picked)]
        around = asked[-1][0]
        queries.append((i, tag // block % products + (i % 7 == 0), k, around - AROUND, around + AROUND))
        places += [(i, pos, loc, k) for pos, (_, loc) in enumerate(asked, 1)]
    q = spark.createDataFrame(queries, "qid long, product long, k int, t0 long, t1 long")
    return q, spark.createDataFrame(places, "qid long, pos int, loc string, k int")


def _leaves(n, entry: int):
    return F.ceil(n * entry / PAGE)


def _index(rows: DataFrame, q: DataFrame, places: DataFrame, entry: int) -> DataFrame:
    """qid, pages of the place and time predicates over an index of ``rows`` (loc, t_in)."""
    by_place = rows.groupBy("loc").agg(F.count(F.lit(1)).alias("n"))
    at = places.join(by_place, "loc", "left").groupBy("qid").agg(F.sum(_leaves(F.coalesce("n", F.lit(0)), entry)).alias("place_pages"))
    times = rows.groupBy("t_in").agg(F.count(F.lit(1)).alias("n"))  # a row a time, not a row a visit, meets the ranges
    within = times.join(F.broadcast(q), F.col("t_in").between(F.col("t0"), F.col("t1"))).groupBy("qid").agg(_leaves(F.sum("n"), entry).alias("time_pages"))
    return at.join(within, "qid", "left").select("qid", (F.col("place_pages") + F.coalesce("time_pages", F.lit(0))).alias("pages"))


def _ordered(hits: DataFrame, key: str, order: str) -> DataFrame:
    """qid, key of those that meet all places of a query in its order."""
    seen = hits.groupBy("qid", "k", key).agg(F.sort_array(F.collect_list(F.struct("pos", order))).alias("s"))  # at most four places
    rising = F.forall(F.sequence(F.lit(1), F.col("k") - 1), lambda i: F.get(F.col("s"), i)[order] > F.get(F.col("s"), i - 1)[order])
    return seen.where((F.size("s") == F.col("k")) & rising).select("qid", key)


def reads(v: DataFrame, c: PathCuboid, info: DataFrame, q: DataFrame, places: DataFrame) -> DataFrame:
    """design, qid, pages for every query in every design; v: visits (tag, loc, t_in, t_out), info: tag, product."""
    q, places = F.broadcast(q), F.broadcast(places)  # as many rows as queries ask places
    in_range = (F.col("pos") < F.col("k")) | F.col("t_in").between(F.col("t0"), F.col("t1"))
    asked = stage(info.join(q, "product").select("tag", "qid", "t0", "t1"), "asked-tags")  # records are only read of tags of the product
    met = v.join(asked, "tag").join(places, ["qid", "loc"]).where(in_range)
    met = stage(met.select("qid", "k", "pos", "tag", "loc", "t_in", "t_out"), "met")
    tags = info.groupBy("product").agg(F.count(F.lit(1)).alias("n"))
    by_product = q.join(tags, "product", "left").select("qid", _leaves(F.coalesce("n", F.lit(0)), 2 * WIDTH).alias("product_pages"))
    index = _index(v, q, places, 2 * WIDTH).join(by_product, "qid").select("qid", (F.col("pages") + F.col("product_pages")).alias("pages"))
    records = met.join(_ordered(met, "tag", "t_in"), ["qid", "tag"])
    raw_pages = v.agg(F.ceil(F.count(F.lit(1)) * 4 * WIDTH / PAGE).alias("all"))
    raw = records.groupBy("qid").agg(F.count(F.lit(1)).alias("n")).crossJoin(raw_pages).select("qid", F.least("n", "all").alias("more"))  # one row
    counted = v.groupBy("loc", "t_in", "t_out").agg(F.count(F.lit(1)).alias("n_items"))
    stay_pages = counted.agg(F.ceil(F.count(F.lit(1)) * 5 * WIDTH / PAGE).alias("all"))
    lists = records.select("qid", "loc", "t_in", "t_out").distinct().join(counted, ["loc", "t_in", "t_out"])
    nomap = lists.groupBy("qid").agg(F.count(F.lit(1)).alias("n"), F.sum(_leaves(F.col("n_items"), WIDTH)).alias("lists")).crossJoin(stay_pages).select("qid", (F.least("n", "all") + F.col("lists")).alias("more"))  # one row
    times = q.select("qid", "t0", "t1")
    ends = c.nodes.join(places.where("pos = k"), "loc").join(times, "qid").where(in_range)
    ends = stage(ends.select("qid", F.col("gid").alias("end_gid"), F.col("n_items").alias("end_items")), "path-ends")
    # only bundles above those ends meet the queries' places
    above = ends.select("qid", "end_gid", F.explode(L.ancestors(F.col("end_gid"), own=True)).alias("gid"))
    along = above.join(c.nodes.select("gid", "loc", "t_in", "t_out", "depth"), "gid").join(places, ["qid", "loc"]).join(times, "qid").where(in_range)
    along = stage(along.select("qid", "k", "pos", "end_gid", "loc", "t_in", "t_out", "depth"), "along")
    good = _ordered(along, "end_gid", "depth")
    stays = along.where("pos = 1 or pos = k").join(good, ["qid", "end_gid"]).select("qid", "loc", "t_in", "t_out").distinct().groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    under = ends.join(good, ["qid", "end_gid"]).groupBy("qid").agg(_leaves(F.sum("end_items"), WIDTH).alias("links"))
    paths = stays.join(under, "qid").crossJoin(stay_pages).select("qid", (F.least("n", "all") + F.col("links")).alias("more"))  # one row
    label_index = _index(c.nodes, q, places, WIDTH)
    total = lambda design, first, more: first.join(more, "qid", "left").select(F.lit(design).alias("design"), "qid", (F.col("pages") + F.coalesce("more", F.lit(0))).cast("long").alias("pages"))
    return total("raw", index, raw).unionByName(total("nomap", index, nomap)).unionByName(total("map", label_index, paths))


def mean_reads(pages: DataFrame) -> DataFrame:
    return pages.groupBy("design").agg(F.round(F.avg("pages"), 6).alias("mean_pages"))
