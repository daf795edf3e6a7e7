"""Stage order of a path query: which stages' labels to fetch first, from small statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import labels as L
from ..operators.cuboid import PathCuboid
from ..operators.pathquery import PathQuery, select, stage_gids


def place_statistics(nodes: DataFrame) -> dict[str, int]:
    """Rows by place: as many as there are places, a dimension table's size."""
    return {r[0]: r[1] for r in nodes.groupBy("loc").count().collect()}


def order(q: PathQuery, statistics: dict[str, int]) -> list[int]:
    """Middle stages worth fetching before the pairs are made: those rarer than the end's place."""
    worth = [(statistics.get(s.loc, 0), k) for k, s in enumerate(q.stages[1:-1], 1) if s.loc is not None]
    limit = statistics.get(q.stages[-1].loc, 0)
    return [k for n, k in sorted(worth) if n < limit]


def pruned(c: PathCuboid, q: PathQuery, statistics: dict[str, int]) -> DataFrame:
    """As select(), but ends are first cut to those below a stay of a rare middle stage."""
    nodes = c.nodes
    for k in order(q, statistics):
        hits = stage_gids(c, q.stages[k]).select(F.col("gid").alias("up"))
        able = nodes.where(q.stages[-1].condition()).select("gid", F.explode(L.ancestors(F.col("gid"))).alias("up")).join(hits, "up", "left_semi").select("gid").distinct()
        ends = nodes.where(q.stages[-1].condition()).join(able, "gid", "left_semi")
        nodes = ends.unionByName(nodes.where(~F.coalesce(q.stages[-1].condition(), F.lit(False))))
    return select(PathCuboid(nodes, c.tag_leaf, c.info), q)


def scans(df: DataFrame, path_part: str) -> int:
    """Scans of files whose path holds ``path_part`` in the physical plan."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return sum("FileScan" in line and path_part in line for line in plan.splitlines())
