"""The path tree as a table: one row for each distinct path prefix.

Each tag's stages are chained into 128-bit digests, so two tags share a digest exactly where their
first stages agree; grouping by digest, with partial aggregation, makes bulk collapse before it is
sent.  A visit row carries its own digest and its parent's, nothing of the path above; whatever is
needed along paths is found on the much smaller node table by doubling steps (``climb``).  Stages are
chained ``max_depth`` at a time, each part going on from the digest before it, so a tag of any length
stays one path from the root.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.staging import drop, stage

ROOT = b"root".ljust(16, b"\0")
MAX_DEPTH = 4096


def _digest(before, s):
    none = F.lit("-")
    return F.unhex(F.md5(F.concat(before, F.concat_ws("|", F.coalesce(s["loc"], F.lit("\0")), F.coalesce(s["t_in"].cast("string"), none), F.coalesce(s["t_out"].cast("string"), none)).cast("binary"))))


def stages(v: DataFrame, key: str = "tag", weight: str | None = None, max_depth: int = MAX_DEPTH, extra: tuple[str, ...] = ()) -> DataFrame:
    """key, depth, digest, parent, loc, t_in, t_out, last, and the ``extra`` columns of each stage."""
    order = Window.partitionBy(key).orderBy("t_in", "t_out", "loc")
    cut = v.withColumn("part", F.floor((F.row_number().over(order) - 1) / max_depth).cast("int"))
    own = [key, *([weight] if weight else [])]
    keep = [F.first(weight).alias(weight)] if weight else []
    rows = cut.groupBy(key, "part").agg(F.sort_array(F.collect_list(F.struct("t_in", "t_out", "loc", *extra))).alias("path"), *keep)
    most = v.groupBy(key).count().agg(F.max("count")).first()[0] or 0
    root = F.lit(ROOT)
    if most <= max_depth:
        return _steps(_chained(rows.withColumn("prior", root)).withColumn("ends", F.lit(True)), own, max_depth, extra)
    ends = rows.groupBy(key).agg(F.max("part").alias("last_part"))
    rows = stage(rows.join(ends, key).withColumn("ends", F.col("part") == F.col("last_part")).drop("last_part"), "path-parts")
    out, prior = None, None
    for k in range(-(-most // max_depth)):
        part = rows.where(F.col("part") == k)
        part = part.withColumn("prior", root) if prior is None else part.join(prior, key)
        part = stage(_chained(part), "chained-part")
        prior = part.where(~F.col("ends")).select(key, F.element_at("chain", -1).alias("prior"))
        steps = _steps(part, own, max_depth, extra)
        out = steps if out is None else out.unionByName(steps)
    return out


def _chained(rows: DataFrame) -> DataFrame:
    """rows with ``chain``: the digest before the path's first stage, then each stage's."""
    start = F.array("prior")
    return rows.withColumn("chain", F.aggregate("path", start, lambda acc, s: F.concat(acc, F.array(_digest(F.element_at(acc, -1), s)))))


def _steps(chained: DataFrame, own: list[str], max_depth: int, extra: tuple[str, ...]) -> DataFrame:
    out = chained.select(*own, "chain", "part", "ends", F.size("path").alias("length"), F.posexplode("path").alias("at", "s"))
    return out.select(
        *own, (F.col("part") * max_depth + F.col("at") + 1).alias("depth"), F.element_at("chain", F.col("at") + 2).alias("digest"), F.element_at("chain", F.col("at") + 1).alias("parent"),
        "s.loc", "s.t_in", "s.t_out", (F.col("ends") & (F.col("at") + 1 == F.col("length"))).alias("last"), *[F.col(f"s.{x}").alias(x) for x in extra],
    )


def nodes(staged: DataFrame, weight: str | None = None) -> DataFrame:
    """digest, parent, depth, loc, t_in, t_out, n_items, n_ends: grouped by what a digest fixes, so counts alone are aggregated."""
    w = F.col(weight) if weight else F.lit(1).cast("long")
    return staged.groupBy("digest", "parent", "depth", "loc", "t_in", "t_out").agg(F.sum(w).alias("n_items"), F.sum(F.when(F.col("last"), w).otherwise(0)).alias("n_ends"))


def climb(nodes: DataFrame, piece: Column, sep: str) -> DataFrame:
    """digest, text: the pieces of all nodes from the root's child down to each node.

    Each round joins every node with the node that many steps above, so a path of k stages takes
    log2(k) equi-joins on the node table.
    """
    most = nodes.agg(F.max("depth")).first()[0] or 0
    at, last = nodes.select("digest", F.col("parent").alias("up"), piece.cast("string").alias("text")), None
    for _ in range(max(0, most - 1).bit_length()):
        at = stage(at, "climbed")
        if last is not None:
            drop(last)
        last = at
        above = at.select(F.col("digest").alias("up"), F.col("up").alias("further"), F.col("text").alias("before"))
        at = at.join(above, "up", "left").select("digest", F.coalesce("further", F.lit(ROOT)).alias("up"), F.concat_ws(sep, "before", "text").alias("text"))
    return at.select("digest", "text")


def climb_from(nodes: DataFrame, piece: Column, sep: str, tops: DataFrame, root: Column) -> DataFrame:
    """As ``climb``, but texts start from ``tops`` (parent, top) where a parent is not among the nodes, else from ``root``."""
    inside = nodes.select(F.col("digest").alias("parent")).withColumn("inside", F.lit(True))
    least = nodes.join(inside, "parent", "left").where("inside is null").join(tops, "parent", "left")
    heads = stage(least.select("digest", F.concat_ws(sep, F.coalesce("top", root), piece.cast("string")).alias("text")), "heads")
    most, low = nodes.agg(F.max("depth"), F.min("depth")).first()
    at = nodes.join(heads.select("digest", F.col("text").alias("head")), "digest", "left")
    at = at.select("digest", F.when(F.col("head").isNull(), F.col("parent")).alias("up"), F.coalesce("head", piece.cast("string")).alias("text"))
    for _ in range(max(0, (most or 0) - (low or 0)).bit_length()):
        at = stage(at, "climbed")
        above = at.select(F.col("digest").alias("up"), F.col("up").alias("further"), F.col("text").alias("before"))
        at = at.join(above, "up", "left").select("digest", F.col("further").alias("up"), F.concat_ws(sep, "before", "text").alias("text"))
    return at.select("digest", "text")


def stages_below(v: DataFrame, tops: DataFrame, key: str = "tag") -> DataFrame:
    """As ``stages`` for visits that go on below known ends (key, prior, base): only these visits are scanned."""
    rows = v.groupBy(key).agg(F.sort_array(F.collect_list(F.struct("t_in", "t_out", "loc"))).alias("path")).join(tops, key, "left")
    chained = _chained(rows.withColumns({"prior": F.coalesce("prior", F.lit(ROOT)), "part": F.lit(0), "ends": F.lit(True)}))
    below = _steps(chained, [key], 0, ())
    base = tops.select(key, "base")
    return below.join(base, key, "left").withColumn("depth", F.col("depth") + F.coalesce("base", F.lit(0))).drop("base")


def nodes_by_level(v: DataFrame, depth: int | None = None) -> DataFrame:
    """The same tree by exact keys, one round a level, all if no depth is given: a check of the digests."""
    if depth is None:
        depth = max(1, v.groupBy("tag").count().agg(F.max("count")).first()[0] or 0)
    order = Window.partitionBy("tag").orderBy("t_in", "t_out", "loc")
    at = v.withColumn("depth", F.row_number().over(order)).withColumn("path", F.lit("").cast("string"))
    out, paths = None, at.where("depth = 1").select("tag", F.lit("").alias("path"))
    for k in range(1, depth + 1):
        level = at.where(F.col("depth") == k).drop("path").join(paths, "tag")
        level = level.withColumn("path", F.concat_ws(">", F.when(F.col("path") != "", F.col("path")), F.concat_ws("@", "loc", F.concat_ws("-", F.col("t_in").cast("string"), F.col("t_out").cast("string")))))
        level = stage(level.select("tag", "depth", "path"), "level")
        counted = level.groupBy("path", "depth").agg(F.count(F.lit(1)).alias("n_items"))
        out = counted if out is None else out.unionByName(counted)
        paths = level.select("tag", "path")
    return out
