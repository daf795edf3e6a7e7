"""Queries over the item-movement operators, each with its SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import labels as L
from .operators import baselines, cleanse, cuboid, growth, measures, mining, olap, paths, pathquery, prefix
from .operators.pathquery import PathQuery, Stage
from .plans import cost, lattice, pages, planner, warehouse
from .plans.staging import scratch, stage
from .sources import fixtures as fx

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


# Shared pieces of SQL: readings, runs, visits.
EVENTS = "(SELECT user_id tag, event_type loc, ts FROM events)"
PARTS = "(SELECT l_partkey tag, n_name loc, r_name region, l_shipdate ts, l_returnflag = 'R' returned, l_orderkey, l_linenumber FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
CONV = "(SELECT CAST(conv_id AS BIGINT) tag, role loc, CAST(turn AS BIGINT) t_in, CAST(turn AS BIGINT) t_out FROM conversations)"
ORDERS = """(SELECT o_orderkey tag, n_name loc, r_name region, o_orderdate ts, 0 kind FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
 UNION ALL SELECT o_orderkey, n_name, r_name, l_shipdate, 1 FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE l_shipdate >= o_orderdate)"""
SYNTH, SYNTH_SHARED = fx.synth_sql(), fx.synth_sql(shared=True)


def _runs(readings: str, order: str, extra: str = "") -> str:
    return f"""(SELECT tag, loc, min(ts) t_in, max(ts) t_out, count(*) n_reads, run FROM (
 SELECT *, sum(ch) OVER (PARTITION BY tag ORDER BY {order} ROWS UNBOUNDED PRECEDING) run FROM (
 SELECT *, CASE WHEN lag(loc) OVER (PARTITION BY tag ORDER BY {order}) = loc {extra} THEN 0 ELSE 1 END ch FROM {readings} r) a) b GROUP BY tag, loc, run)"""


def _collapsed(v: str, order: str) -> str:
    return f"""(SELECT tag, loc, min(t_in) t_in, max(t_out) t_out, count(*) n_stages, run FROM (
 SELECT *, sum(ch) OVER (PARTITION BY tag ORDER BY {order} ROWS UNBOUNDED PRECEDING) run FROM (
 SELECT *, CASE WHEN lag(loc) OVER (PARTITION BY tag ORDER BY {order}) = loc THEN 0 ELSE 1 END ch FROM {v} r) a) b GROUP BY tag, loc, run)"""


REGION_YEARS = _collapsed(f"(SELECT tag, region loc, CAST(year(ts) AS BIGINT) t_in, CAST(year(ts) AS BIGINT) t_out, ts \"at\", kind FROM {ORDERS} o)", 't_in, "at", kind, loc')


def _node_paths(v: str) -> str:
    """tag, depth, loc, t_in, t_out, path: the prefix of stages as text, independent of labels."""
    w = "(PARTITION BY tag ORDER BY t_in, t_out, loc ROWS UNBOUNDED PRECEDING)"
    return f"(SELECT tag, loc, t_in, t_out, count(*) OVER {w} AS depth, string_agg(loc || '@' || t_in || '-' || t_out, '>') OVER {w} AS path FROM {v} v)"


def _labels(v: str, depth: int) -> str:
    """path, gid, depth, loc, t_in, t_out, n_items, n_ends by ranking siblings, a level at a time."""
    steps = [f"p AS {_node_paths(v)}", "n AS (SELECT path, any_value(depth) depth, any_value(loc) loc, any_value(t_in) t_in, any_value(t_out) t_out, count(*) n_items FROM p GROUP BY path)",
             "u AS (SELECT n.*, CASE WHEN depth = 1 THEN '' ELSE left(path, length(path) - length(loc || '@' || t_in || '-' || t_out) - 1) END up FROM n)",
             "o AS (SELECT *, row_number() OVER (PARTITION BY up ORDER BY loc, t_in, t_out) - 1 ord FROM u)",
             "g1 AS (SELECT path, '0.' || ord gid FROM o WHERE depth = 1)"]
    for k in range(2, depth + 1):
        steps.append(f"g{k} AS (SELECT o.path, g{k - 1}.gid || '.' || ord gid FROM o JOIN g{k - 1} ON o.up = g{k - 1}.path WHERE depth = {k})")
    union = " UNION ALL ".join(f"SELECT * FROM g{k}" for k in range(1, depth + 1))
    last = "e AS (SELECT path, count(*) n_ends FROM (SELECT path, depth, max(depth) OVER (PARTITION BY tag) m FROM p) x WHERE depth = m GROUP BY path)"
    return f"(WITH {', '.join(steps)}, g AS ({union}), {last} SELECT g.gid, o.*, coalesce(n_ends, 0) n_ends FROM g JOIN o ON g.path = o.path LEFT JOIN e ON e.path = o.path)"


def _conv(spark, sf_dir):
    return warehouse.kept(spark, "conversations", sf_dir, make=lambda: cuboid.build(fx.conversation_visits(spark, sf_dir)))


def _synth(spark, sf_dir, shared=False, vector="c"):
    sizes = fx.BULKINESS[vector]
    return warehouse.kept(spark, f"synth-{vector}", sf_dir, shared, make=lambda: cuboid.build(fx.synth_visits(spark, sf_dir, sizes, shared=shared), fx.synth_info(spark, sf_dir, sizes)))


def _orders(spark, sf_dir):
    return warehouse.kept(spark, "orders", sf_dir, make=lambda: cuboid.build(fx.order_region_visits(spark, sf_dir), fx.order_info(spark, sf_dir)))


def _event_visits(spark, sf_dir):
    return cleanse.visits(fx.event_readings(spark, sf_dir))


PART_TIE = ("loc", "l_orderkey", "l_linenumber")


def _part_visits(spark, sf_dir):
    return cleanse.visits(fx.part_readings(spark, sf_dir), tie=PART_TIE)


EVENT_VISITS = _runs(EVENTS, "ts, loc")
PART_VISITS = _runs(PARTS, "ts, loc, l_orderkey, l_linenumber")

# --- cleansing


@query(f"SELECT tag, loc, t_in, t_out, n_reads FROM {EVENT_VISITS} x")
def cleanse_events(spark, sf_dir):
    return _event_visits(spark, sf_dir)


@query(f"SELECT tag, loc, t_in, t_out, n_reads FROM {_runs('(SELECT CAST(conv_id AS BIGINT) tag, role loc, CAST(turn AS BIGINT) ts FROM conversations)', 'ts, loc')} x")
def cleanse_conversations(spark, sf_dir):
    c = fx.table(spark, sf_dir, "conversations")
    return cleanse.visits(c.select(F.col("conv_id").cast("long").alias("tag"), F.col("role").alias("loc"), F.col("turn").cast("long").alias("ts")))


@query(f"SELECT tag, loc, t_in, t_out, n_reads FROM {PART_VISITS} x")
def cleanse_part_moves(spark, sf_dir):
    return _part_visits(spark, sf_dir)


@query(f"SELECT tag, loc, t_in, CASE WHEN lead(t_in) OVER (PARTITION BY tag ORDER BY run) IS NULL THEN t_out ELSE lead(t_in) OVER (PARTITION BY tag ORDER BY run) END t_out, n_reads FROM {EVENT_VISITS} x")
def next_arrival_visits(spark, sf_dir):
    return cleanse.visits(fx.event_readings(spark, sf_dir), leave="next_arrival")


@query(f"SELECT tag, loc, t_in, CASE WHEN lead(t_in) OVER (PARTITION BY tag ORDER BY run) IS NULL THEN NULL ELSE t_out END t_out, n_reads FROM {EVENT_VISITS} x")
def open_visits(spark, sf_dir):
    return cleanse.visits(fx.event_readings(spark, sf_dir), open_tail=True)


@query(f"SELECT tag, loc, t_in, t_out, n_reads FROM {_runs(EVENTS, 'ts, loc', 'AND epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY tag ORDER BY ts, loc)) <= 86400000000')} x")
def gap_split_visits(spark, sf_dir):
    us = lambda c: F.unix_micros(c.cast("timestamp"))
    return cleanse.visits(fx.event_readings(spark, sf_dir), max_gap=F.lit(86_400_000_000), gap_of=lambda a, b: us(b) - us(a))


@query("SELECT DISTINCT user_id tag, event_type loc, ts FROM events")
def dedup_readings(spark, sf_dir):
    e = fx.event_readings(spark, sf_dir)
    return cleanse.dedup(e.unionByName(e))


@query(f"SELECT (SELECT count(*) FROM events) n_readings, count(*) n_visits, round((SELECT count(*) FROM events) / count(*), 6) ratio FROM {EVENT_VISITS} x")
def reduction_ratio(spark, sf_dir):
    e = fx.event_readings(spark, sf_dir)
    return cleanse.reduction(e, cleanse.visits(e))


@query(f"SELECT loc, count(*) n_visits, CAST(sum(epoch_us(t_out) - epoch_us(t_in)) AS BIGINT) dwell FROM {EVENT_VISITS} x GROUP BY loc")
def dwell_by_place(spark, sf_dir):
    us = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    return _event_visits(spark, sf_dir).groupBy("loc").agg(F.count(F.lit(1)).alias("n_visits"), F.sum(us("t_out") - us("t_in")).alias("dwell"))


# --- generalisation


@query(f"SELECT loc, date_trunc('day', t_in) t_in, count(*) n FROM {EVENT_VISITS} x GROUP BY 1, 2")
def lift_time_visits(spark, sf_dir):
    day = lambda c: F.date_trunc("day", c.cast("timestamp")).cast("timestamp_ntz")
    return paths.lift(_event_visits(spark, sf_dir), time=day).groupBy("loc", "t_in").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT tag, loc, t_in, t_out FROM {REGION_YEARS} x")
def collapse_region_path(spark, sf_dir):
    return fx.order_region_visits(spark, sf_dir)


_NO_VIEWS = f"(SELECT tag, loc, t_in, t_out FROM {EVENT_VISITS} y WHERE loc <> 'view')"


@query(f"SELECT tag, loc, t_in, t_out, n_stages FROM {_collapsed(_NO_VIEWS, 't_in, t_out, loc')} x")
def drop_stage_path(spark, sf_dir):
    return paths.drop_stages(_event_visits(spark, sf_dir), F.col("loc") == "view")


_REACHED = f"(SELECT tag, CASE WHEN max(CASE WHEN loc = 'purchase' THEN 1 ELSE 0 END) OVER (PARTITION BY tag ORDER BY t_in, t_out, loc ROWS UNBOUNDED PRECEDING) = 1 THEN loc ELSE 'before' END loc, t_in, t_out FROM {EVENT_VISITS} y)"


@query(f"SELECT tag, loc, t_in, t_out, n_stages FROM {_collapsed(_REACHED, 't_in, t_out, loc')} x")
def merge_prefix_path(spark, sf_dir):
    return paths.merge_prefix(_event_visits(spark, sf_dir), F.col("loc") == "purchase", "before")


_SEGMENT = f"(SELECT tag, CASE WHEN loc IN ('view', 'click') THEN 'browse' ELSE loc END loc, t_in, t_out FROM {EVENT_VISITS} y)"


@query(f"SELECT tag, loc, t_in, t_out, n_stages FROM {_collapsed(_SEGMENT, 't_in, t_out, loc')} x")
def merge_segment_path(spark, sf_dir):
    return paths.merge_segment(_event_visits(spark, sf_dir), ["view", "click"], "browse")


@query("SELECT p_brand, p_type, count(*) n, round(avg(p_retailprice), 6) avg_price FROM part GROUP BY 1, 2")
def info_rollup(spark, sf_dir):
    return fx.table(spark, sf_dir, "part").groupBy("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("p_retailprice"), 6).alias("avg_price"))


# --- path trees, labels, links, stays


def _by_text(nodes: DataFrame) -> DataFrame:
    own = F.concat_ws("", "loc", F.lit("@"), F.col("t_in").cast("string"), F.lit("-"), F.col("t_out").cast("string"))
    named = prefix.climb(nodes, own, ">")
    return nodes.join(named, "digest").select(F.col("text").alias("path_text"), F.col("depth").cast("long").alias("depth"), "n_items")


@query(f"SELECT path path_text, depth, count(*) n_items FROM {_node_paths(CONV)} p GROUP BY 1, 2")
def path_nodes_conversations(spark, sf_dir):
    return _by_text(_conv(spark, sf_dir).nodes)


@query(f"SELECT path path_text, CAST(depth AS INTEGER) depth, count(*) n_items FROM {_node_paths(CONV)} p GROUP BY 1, 2")
def path_nodes_by_level(spark, sf_dir):
    return prefix.nodes_by_level(fx.conversation_visits(spark, sf_dir)).withColumnRenamed("path", "path_text")


@query(f"SELECT path path_text, depth, count(*) n_items FROM {_node_paths('(SELECT tag, loc, t_in, t_out FROM ' + REGION_YEARS + ' y)')} p GROUP BY 1, 2")
def path_nodes_orders(spark, sf_dir):
    return _by_text(_orders(spark, sf_dir).nodes)


@query(f"SELECT gid, loc, t_in, t_out, n_items FROM {_labels(CONV, 8)} l")
def path_labels_conversations(spark, sf_dir):
    return _conv(spark, sf_dir).nodes.select("gid", "loc", "t_in", "t_out", "n_items")


@query(f"""WITH l AS MATERIALIZED (SELECT * FROM {_labels(CONV, 8)} x), t AS (SELECT tag, path FROM (SELECT *, max(depth) OVER (PARTITION BY tag) m FROM {_node_paths(CONV)} p) WHERE depth = m)
SELECT regexp_replace(gid, '\\.[0-9]+$', '') gid, gid child, 'node' kind FROM l
UNION ALL SELECT gid, 's' || gid, 'stop' FROM l WHERE n_ends > 0 AND n_ends < n_items
UNION ALL SELECT CASE WHEN n_ends < n_items THEN 's' || gid ELSE gid END, CAST(tag AS VARCHAR), 'tag' FROM t JOIN l ON t.path = l.path""")
def links_conversations(spark, sf_dir):
    return _conv(spark, sf_dir).links


@query(f"SELECT tag, gid FROM (SELECT *, max(depth) OVER (PARTITION BY tag) m FROM {_node_paths(CONV)} p) t JOIN {_labels(CONV, 8)} l ON t.path = l.path WHERE t.depth = m")
def tag_leaf_conversations(spark, sf_dir):
    return _conv(spark, sf_dir).tag_leaf.select("tag", "gid")


@query(f"SELECT loc, t_in, t_out, t_out - t_in dwell, string_agg(gid, ',' ORDER BY gid) gids_text, count(*) n_bundles, CAST(sum(n_items) AS BIGINT) n_items FROM {_labels(CONV, 8)} l GROUP BY 1, 2, 3, 4")
def stays_conversations(spark, sf_dir):
    return _conv(spark, sf_dir).stays


@query(f"SELECT loc, t_in, t_out, count(*) n_bundles, CAST(sum(n) AS BIGINT) n_items FROM (SELECT path, loc, t_in, t_out, count(*) n FROM {_node_paths(SYNTH_SHARED)} p GROUP BY 1, 2, 3, 4) x GROUP BY 1, 2, 3")
def stays_synth(spark, sf_dir):
    return cuboid.stay_rows(_synth(spark, sf_dir, shared=True).nodes)


@query(f"SELECT loc, t_in, t_out, count(*) n_bundles, CAST(sum(n) AS BIGINT) n_items FROM (SELECT path, loc, t_in, t_out, count(*) n FROM {_node_paths('(SELECT tag, loc, t_in, t_out FROM ' + REGION_YEARS + ' y)')} p GROUP BY 1, 2, 3, 4) x GROUP BY 1, 2, 3")
def stays_orders_region_year(spark, sf_dir):
    return cuboid.stay_rows(_orders(spark, sf_dir).nodes)


@query(f"SELECT tag, loc, t_in, t_out FROM {SYNTH} v")
def rebuild_visits_synth(spark, sf_dir):
    return cuboid.reconstruct(_synth(spark, sf_dir))


@query(f"SELECT loc, t_in, t_out, count(*) n_bundles, CAST(sum(n) AS BIGINT) n_items FROM (SELECT path, loc, t_in, t_out, count(*) n FROM {_node_paths('(SELECT tag, loc, t_in, t_out FROM ' + _collapsed('(SELECT tag, CASE WHEN loc IN (SELECT n_name FROM nation WHERE n_regionkey <= 1) THEN ' + chr(39) + 'upstream' + chr(39) + ' ELSE ' + chr(39) + 'downstream' + chr(39) + ' END loc, t_in // 1440 t_in, t_out // 1440 t_out FROM ' + SYNTH_SHARED + ' s)', 't_in, t_out, loc') + ' y)')} p GROUP BY 1, 2, 3, 4) x GROUP BY 1, 2, 3")
def rollup_from_lower(spark, sf_dir):
    c = _synth(spark, sf_dir, shared=True)
    up = fx.table(spark, sf_dir, "nation").select(F.col("n_name").alias("loc"), F.when(F.col("n_regionkey") <= 1, "upstream").otherwise("downstream").alias("up"))
    return cuboid.stay_rows(cuboid.roll_up(c, lambda v: paths.lift(v, up, lambda t: F.floor(t / 1440))).nodes)


@query(f"SELECT CAST(depth AS INTEGER) depth, count(*) n_nodes, round(avg(n), 6) mean_items FROM (SELECT path, depth, count(*) n FROM {_node_paths(SYNTH)} p GROUP BY 1, 2) x GROUP BY 1")
def bulkiness_synth(spark, sf_dir):
    return cost.bulkiness(_synth(spark, sf_dir).nodes)


# --- costs


_MAP = f"(SELECT path, loc, t_in, t_out, depth, count(*) n FROM {_node_paths(SYNTH)} p GROUP BY 1, 2, 3, 4, 5)"
_UNITS = f"(SELECT (SELECT count(*) FROM {_MAP} a WHERE depth > 1) + (SELECT count(*) FROM {_MAP} b) + (SELECT count(*) FROM orders) + 0 units)"


@query(f"""SELECT 'raw' design, count(*) n_rows, 0::BIGINT n_list_entries, count(*) * 16 n_bytes FROM {SYNTH} v
UNION ALL SELECT 'nomap', count(*), CAST(sum(n) AS BIGINT), CAST(count(*) * 20 + sum(n) * 4 AS BIGINT) FROM (SELECT count(*) n FROM {SYNTH} v GROUP BY loc, t_in, t_out) x
UNION ALL SELECT 'map', m.n_rows, m.g + u.units, m.n_rows * 20 + (m.g + u.units) * 4 FROM (SELECT count(*) n_rows, CAST(sum(g) AS BIGINT) g FROM (SELECT count(*) g FROM {_MAP} k GROUP BY loc, t_in, t_out) y) m, {_UNITS} u""")
def cuboid_sizes(spark, sf_dir):
    return cost.sizes(_synth(spark, sf_dir), fx.synth_visits(spark, sf_dir))


@query(f"SELECT units FROM {_UNITS} u")
def storage_units(spark, sf_dir):
    return cost.link_units(_synth(spark, sf_dir).links)


def _sizes_sql(v: str) -> str:
    """design, n_bytes of raw visits, tag lists, labels with links, and labels with compact links; all paths equally long."""
    return f"""(WITH p AS MATERIALIZED (SELECT * FROM {_node_paths(v)} x), n AS (SELECT path, any_value(loc) loc, any_value(t_in) t_in, any_value(t_out) t_out, any_value(depth) depth, count(*) n FROM p GROUP BY path),
 last AS (SELECT max(depth) d FROM p), kids AS (SELECT a.path, count(DISTINCT b.path) kids FROM p a JOIN p b ON a.tag = b.tag AND b.depth = a.depth + 1 GROUP BY a.path),
 k AS MATERIALIZED (SELECT n.path, n.depth, n.n, n.depth = (SELECT d FROM last) ends FROM n LEFT JOIN kids ON n.path = kids.path WHERE coalesce(kids, 0) <> 1),
 top AS (SELECT p.tag, min(p.depth) d FROM p JOIN k ON p.path = k.path GROUP BY p.tag), lowest AS (SELECT count(DISTINCT k.path) c FROM k JOIN p ON p.path = k.path JOIN top ON top.tag = p.tag WHERE p.depth = top.d),
 raw AS (SELECT count(*) * 16 b FROM p), stays AS (SELECT count(*) r, sum(c) e FROM (SELECT count(*) c FROM p GROUP BY loc, t_in, t_out) y),
 mapped AS (SELECT sum(g) g FROM (SELECT count(*) g FROM n GROUP BY loc, t_in, t_out) z), tags AS (SELECT count(DISTINCT tag) t FROM p),
 plain AS (SELECT (SELECT count(*) FROM n WHERE depth > 1) + (SELECT count(*) FROM n) + (SELECT t FROM tags) u),
 compact AS (SELECT count(*) - (SELECT c FROM lowest) + coalesce(sum(CASE WHEN ends AND n > 1 THEN n ELSE 0 END), 0) + count(*) - coalesce(sum(CASE WHEN ends AND n = 1 THEN 1 ELSE 0 END), 0) u FROM k)
 SELECT 'raw' design, CAST(b AS BIGINT) n_bytes FROM raw UNION ALL SELECT 'nomap', CAST(r * 20 + e * 4 AS BIGINT) FROM stays
 UNION ALL SELECT 'map', CAST(r * 20 + (g + u) * 4 AS BIGINT) FROM stays, mapped, plain UNION ALL SELECT 'compact', CAST(r * 20 + (g + u) * 4 AS BIGINT) FROM stays, mapped, compact)"""


def _saved_sql(v: str, column: str, value: str) -> str:
    return f"SELECT {value} AS {column}, s.design, s.n_bytes, round(1 - s.n_bytes / r.n_bytes, 6) saved FROM {_sizes_sql(v)} s, (SELECT count(*) * 16 n_bytes FROM {v} y) r"


def _sizes_of(c: cuboid.PathCuboid, v: DataFrame) -> DataFrame:
    return cost.compression(cost.sizes(c, v, compact=True).select("design", "n_bytes"))


@query(" UNION ALL ".join(_saved_sql(fx.synth_sql(sizes, shared=True), "vector", f"'{name}'") for name, sizes in fx.BULKINESS.items()))
def compression_by_bulkiness(spark, sf_dir):
    out = None
    for name, sizes in fx.BULKINESS.items():
        one = stage(_sizes_of(_synth(spark, sf_dir, True, name), fx.synth_visits(spark, sf_dir, sizes, shared=True)).withColumn("vector", F.lit(name)), "sizes")  # four rows
        if name != "c":  # which other queries read
            warehouse.release(spark, f"synth-{name}", sf_dir, True)
        out = one if out is None else out.unionByName(one)
    return out


def _part_sql(v: str, parts: int) -> str:
    return f"(SELECT * FROM {v} q WHERE tag < (SELECT count(*) // {parts} FROM orders))"


@query(" UNION ALL ".join(_saved_sql(_part_sql(SYNTH_SHARED, k), "parts", str(k)) for k in (20, 5, 2, 1)))
def compression_by_size(spark, sf_dir):
    """The designs' sizes over a twentieth, a fifth, a half and all of the visits."""
    v, n, out = fx.synth_visits(spark, sf_dir, shared=True), fx.table(spark, sf_dir, "orders").count(), None
    for k in (20, 5, 2, 1):
        part = v.where(F.col("tag") < n // k)
        c = _synth(spark, sf_dir, True) if k == 1 else warehouse.kept(spark, f"synth-part-{k}", sf_dir, make=lambda part=part: cuboid.build(part))
        one = _sizes_of(c, part).withColumn("parts", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


LEVELS = (0, 1, 2, 3)
MINUTES = (1, 60, 1440, 10080)


def _zone(level: int) -> str:
    """The place at a level, in SQL that both engines read: nation, region, zone, anywhere."""
    return {1: "r_name", 2: "CASE WHEN n_regionkey <= 1 THEN 'upstream' WHEN n_regionkey = 2 THEN 'midstream' ELSE 'retail' END", 3: "'*'"}[level]


def _level_sql(level: int) -> str:
    if not level:
        return SYNTH_SHARED
    m = MINUTES[level]
    lifted = f"(SELECT tag, {_zone(level)} loc, t_in // {m} t_in, t_out // {m} t_out, t_in \"at\" FROM {SYNTH_SHARED} s JOIN nation ON n_name = s.loc JOIN region ON n_regionkey = r_regionkey)"
    return "(SELECT tag, loc, t_in, t_out FROM " + _collapsed(lifted, 't_in, t_out, loc, "at"') + " w)"


def _lift(spark, sf_dir, level: int) -> measures.Lift:
    n, r = fx.table(spark, sf_dir, "nation"), fx.table(spark, sf_dir, "region")
    places = n.join(r, n["n_regionkey"] == r["r_regionkey"]).select(F.col("n_name").alias("loc"), F.expr(_zone(level)).alias("up"))
    return measures.Lift(places, lambda t: F.floor(t / MINUTES[level]), {"product": (lambda c: F.floor(c / 10**level)) if level < 3 else None})


def _at_level(spark, sf_dir, level: int, direct: bool = False) -> cuboid.PathCuboid:
    """The level's cuboid: from the base cuboid, or directly from the visits; kept either way."""
    if not level:
        return _synth(spark, sf_dir, True)
    if direct:
        return warehouse.kept(spark, f"synth-direct-{level}", sf_dir, make=lambda: cuboid.build(fx.synth_visits(spark, sf_dir, shared=True), fx.synth_info(spark, sf_dir), level=_lift(spark, sf_dir, level)))
    return warehouse.kept(spark, f"synth-level-{level}", sf_dir, make=lambda: cuboid.roll_up(_synth(spark, sf_dir, True), lambda v: paths.lift(v, _lift(spark, sf_dir, level).loc, _lift(spark, sf_dir, level).time), _lift(spark, sf_dir, level)))


@query(" UNION ALL ".join(_saved_sql(_level_sql(k), "level", str(k)).replace(f"(SELECT count(*) * 16 n_bytes FROM {_level_sql(k)} y)", f"(SELECT count(*) * 16 n_bytes FROM {SYNTH_SHARED} y)") for k in LEVELS))
def compression_by_level(spark, sf_dir):
    """Sizes at four levels of places, times and products, against the raw visits at level 0."""
    raw = fx.synth_visits(spark, sf_dir, shared=True).agg((F.count(F.lit(1)) * 16).alias("raw_bytes"))
    out = None
    for k in LEVELS:
        c = _at_level(spark, sf_dir, k)
        size = cost.sizes(c, None, compact=True)
        one = size.crossJoin(F.broadcast(raw)).select(F.lit(k).alias("level"), "design", "n_bytes", F.round(1 - F.col("n_bytes") / F.col("raw_bytes"), 6).alias("saved"))  # raw is one row
        out = one if out is None else out.unionByName(one)
    return out


@query(" UNION ALL ".join(f"SELECT {k} AS level, count(*) stay_rows, CAST(sum(g) AS BIGINT) labels, CAST(sum(n) AS BIGINT) n_items FROM (SELECT count(*) g, sum(n) n FROM (SELECT path, loc, t_in, t_out, count(*) n FROM {_node_paths(_level_sql(k))} p GROUP BY 1, 2, 3, 4) a GROUP BY loc, t_in, t_out) b" for k in LEVELS))
def stay_rows_by_level(spark, sf_dir):
    out = None
    for k in LEVELS:
        one = cuboid.stay_rows(_at_level(spark, sf_dir, k).nodes).agg(F.count(F.lit(1)).alias("stay_rows"), F.sum("n_bundles").alias("labels"), F.sum("n_items").alias("n_items")).withColumn("level", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


@query(" UNION ALL ".join(f"SELECT {k} AS level, loc, t_in, t_out, count(*) n_bundles, CAST(sum(n) AS BIGINT) n_items FROM (SELECT path, loc, t_in, t_out, count(*) n FROM {_node_paths(_level_sql(k))} p GROUP BY 1, 2, 3, 4) x GROUP BY 1, 2, 3, 4" for k in (1, 2, 3)))
def direct_levels(spark, sf_dir):
    """Each level built from the visits; the same as by roll-up."""
    out = None
    for k in (1, 2, 3):
        one = cuboid.stay_rows(_at_level(spark, sf_dir, k, direct=True).nodes).withColumn("level", F.lit(k))
        out = one if out is None else out.unionByName(one)
    return out


@query()
def build_times(spark, sf_dir):
    """level, source, seconds of building each level from the visits and from the level below; a measurement, so without SQL."""
    from time import perf_counter

    v, info = fx.synth_visits(spark, sf_dir, shared=True), fx.synth_info(spark, sf_dir)
    below, rows = _synth(spark, sf_dir, True), []
    for k in (1, 2, 3):
        level = _lift(spark, sf_dir, k)
        began = perf_counter()
        cuboid.build(v, info, level=level)
        rows.append((k, "visits", perf_counter() - began))
        step = _lift(spark, sf_dir, k) if k == 1 else _step(spark, sf_dir, k)
        began = perf_counter()
        below = cuboid.roll_up(below, lambda x, step=step: paths.lift(x, step.loc, step.time), step)
        rows.append((k, "level below", perf_counter() - began))
    return spark.createDataFrame(rows, "level int, source string, seconds double")


def _step(spark, sf_dir, k: int) -> measures.Lift:
    """From level k - 1 to k."""
    n, r = fx.table(spark, sf_dir, "nation"), fx.table(spark, sf_dir, "region")
    places = n.join(r, n["n_regionkey"] == r["r_regionkey"]).select(F.expr(_zone(k - 1)).alias("loc"), F.expr(_zone(k)).alias("up")).distinct()
    return measures.Lift(places, lambda t: F.floor(t / (MINUTES[k] // MINUTES[k - 1])), {"product": (lambda c: F.floor(c / 10)) if k < 3 else None})


# --- page reads


def _io_sql(sizes: tuple[int, ...], parts: int = 1) -> str:
    """design, mean_pages of the random path queries, matched on tags and path texts."""
    p = _node_paths(_part_sql(fx.synth_sql(sizes), parts))
    return f"""(WITH p AS MATERIALIZED (SELECT * FROM {p} x), np AS (SELECT least(1000, count(*)) np FROM part), base AS (SELECT count(*) // 20 b FROM orders),
 t0 AS (SELECT i qid, (i * 7919) % b tag, 2 + i % 3 k FROM range({pages.N_QUERIES}) r(i), base),
 picked AS (SELECT DISTINCT qid, tag, k, (qid + j) % 4 + 1 stage FROM t0, range(3) r(j) WHERE j < k - 1 UNION SELECT qid, tag, k, 5 FROM t0),
 qp AS MATERIALIZED (SELECT qid, k, CASE WHEN qid % 5 = 0 THEN k + 1 - r ELSE r END pos, loc, t_in FROM (SELECT c.*, p.loc, p.t_in, row_number() OVER (PARTITION BY qid ORDER BY stage) r FROM picked c JOIN p ON p.tag = c.tag AND p.depth = c.stage) a),
 q AS MATERIALIZED (SELECT t0.qid, t0.k, t0.tag // {sizes[0]} % np + CASE WHEN t0.qid % 7 = 0 THEN 1 ELSE 0 END product, qp.t_in - {pages.AROUND} a, qp.t_in + {pages.AROUND} z FROM t0 JOIN qp ON qp.qid = t0.qid AND qp.pos = t0.k, np),
 n AS MATERIALIZED (SELECT path, any_value(loc) loc, any_value(t_in) t_in, count(*) n FROM p GROUP BY path), s AS MATERIALIZED (SELECT loc, t_in, t_out, count(*) n FROM p GROUP BY 1, 2, 3),
 place AS (SELECT qid, sum(ceil(coalesce(v, 0) * 8 / 4096)) v, sum(ceil(coalesce(g, 0) * 4 / 4096)) g FROM qp LEFT JOIN (SELECT loc, count(*) v FROM p GROUP BY 1) x ON x.loc = qp.loc LEFT JOIN (SELECT loc, count(*) g FROM n GROUP BY 1) y ON y.loc = qp.loc GROUP BY qid),
 times AS (SELECT qid, ceil((SELECT count(*) FROM p WHERE t_in BETWEEN a AND z) * 8 / 4096) v, ceil((SELECT count(*) FROM n WHERE t_in BETWEEN a AND z) * 4 / 4096) g FROM q),
 prod AS (SELECT qid, ceil(coalesce(c, 0) * 8 / 4096) c FROM q LEFT JOIN (SELECT CAST(o_orderkey AS BIGINT) // {sizes[0]} % np product, count(*) c FROM orders, np GROUP BY 1) x ON x.product = q.product),
 hit AS MATERIALIZED (SELECT qp.qid, qp.pos, qp.k, p.* FROM qp JOIN p ON p.loc = qp.loc JOIN q ON q.qid = qp.qid WHERE qp.pos < qp.k OR p.t_in BETWEEN q.a AND q.z),
 good AS MATERIALIZED (SELECT qid, tag FROM (SELECT *, lag(t_in) OVER (PARTITION BY qid, tag ORDER BY pos) before FROM hit) x GROUP BY qid, tag, k HAVING count(*) = k AND bool_and(coalesce(t_in > before, true))),
 rec AS MATERIALIZED (SELECT h.* FROM hit h JOIN good g ON g.qid = h.qid AND g.tag = h.tag JOIN q ON q.qid = h.qid, np WHERE h.tag // {sizes[0]} % np = q.product),
 raw AS (SELECT qid, least(count(*), (SELECT ceil(count(*) * 16 / 4096) FROM p)) m FROM rec GROUP BY qid),
 lists AS (SELECT qid, least(count(*), (SELECT ceil(count(*) * 20 / 4096) FROM s)) + sum(ceil(n * 4 / 4096)) m FROM (SELECT DISTINCT r.qid, s.* FROM rec r JOIN s ON s.loc = r.loc AND s.t_in = r.t_in AND s.t_out = r.t_out) x GROUP BY qid),
 ends AS (SELECT x.qid, ceil(sum(n.n) * 4 / 4096) u FROM (SELECT DISTINCT h.qid, h.path FROM hit h JOIN good g ON g.qid = h.qid AND g.tag = h.tag WHERE h.pos = h.k) x JOIN n ON n.path = x.path GROUP BY x.qid),
 st AS (SELECT qid, count(*) c FROM (SELECT DISTINCT h.qid, loc, t_in, t_out FROM hit h JOIN good g ON g.qid = h.qid AND g.tag = h.tag WHERE h.pos = 1 OR h.pos = h.k) x GROUP BY qid),
 map AS (SELECT st.qid, least(st.c, (SELECT ceil(count(*) * 20 / 4096) FROM s)) + u m FROM st JOIN ends ON ends.qid = st.qid)
 SELECT 'raw' design, round(avg(place.v + times.v + prod.c + coalesce(m, 0)), 6) mean_pages FROM place JOIN times ON times.qid = place.qid JOIN prod ON prod.qid = place.qid LEFT JOIN raw ON raw.qid = place.qid
 UNION ALL SELECT 'nomap', round(avg(place.v + times.v + prod.c + coalesce(m, 0)), 6) FROM place JOIN times ON times.qid = place.qid JOIN prod ON prod.qid = place.qid LEFT JOIN lists ON lists.qid = place.qid
 UNION ALL SELECT 'map', round(avg(place.g + times.g + coalesce(m, 0)), 6) FROM place JOIN times ON times.qid = place.qid LEFT JOIN map ON map.qid = place.qid)"""


def _io(spark, sf_dir, vector: str, parts: int = 1) -> DataFrame:
    sizes = fx.BULKINESS[vector]
    n, products = fx.table(spark, sf_dir, "orders").count(), min(1000, fx.table(spark, sf_dir, "part").count())
    v, info = fx.synth_visits(spark, sf_dir, sizes).where(F.col("tag") < n // parts), fx.synth_info(spark, sf_dir, sizes)
    c = _synth(spark, sf_dir, False, vector) if parts == 1 else warehouse.kept(spark, f"synth-read-{parts}", sf_dir, make=lambda: cuboid.build(v, info))
    q, places = pages.random_queries(spark, v, n // 20, sizes[0], products)
    with scratch() as keep:
        return keep(stage(pages.mean_reads(pages.reads(v, c, info, q, places)), "reads"))  # three rows


@query(" UNION ALL ".join(f"SELECT {k} AS parts, design, mean_pages FROM {_io_sql(fx.BULKINESS['c'], k)} z" for k in (5, 2, 1)))
def io_by_size(spark, sf_dir):
    """Mean pages of 100 random path queries over a fifth, a half and all of the visits."""
    out = None
    for k in (5, 2, 1):
        one = _io(spark, sf_dir, "c", k).withColumn("parts", F.lit(k))
        if k > 1:
            warehouse.release(spark, f"synth-read-{k}", sf_dir)
        out = one if out is None else out.unionByName(one)
    return out


@query(" UNION ALL ".join(f"SELECT '{k}' AS vector, design, mean_pages FROM {_io_sql(sizes)} z" for k, sizes in fx.BULKINESS.items()))
def io_by_bulkiness(spark, sf_dir):
    out = None
    for k in fx.BULKINESS:
        one = _io(spark, sf_dir, k).withColumn("vector", F.lit(k))
        if k != "c":  # which other queries read
            warehouse.release(spark, f"synth-{k}", sf_dir, False)
        out = one if out is None else out.unionByName(one)
    return out


# --- baselines


@query(f"SELECT loc, t_in, t_out, count(*) n_items FROM {SYNTH_SHARED} v GROUP BY 1, 2, 3")
def nomap_stays(spark, sf_dir):
    return baselines.tag_list_stays(fx.synth_visits(spark, sf_dir, shared=True), lists=False)


@query(f"""SELECT tag, origin, dest, t_leave, t_arrive FROM (SELECT tag, lag(loc) OVER w origin, loc dest, lag(t_out) OVER w t_leave, t_in t_arrive FROM {SYNTH} v WINDOW w AS (PARTITION BY tag ORDER BY t_in, t_out, loc)) x
UNION ALL SELECT tag, loc, NULL, t_out, NULL FROM (SELECT *, lead(loc) OVER (PARTITION BY tag ORDER BY t_in, t_out, loc) nx FROM {SYNTH} v) y WHERE nx IS NULL""")
def transition_records(spark, sf_dir):
    return baselines.transitions(fx.synth_visits(spark, sf_dir))


@query(f"SELECT loc, count(*) n_items, CAST(sum(t_out - t_in) AS BIGINT) dwell FROM {SYNTH} v GROUP BY loc")
def transition_dwell(spark, sf_dir):
    return baselines.transition_dwell(baselines.transitions(fx.synth_visits(spark, sf_dir)))


@query(f"SELECT path path_text, count(*) n_items FROM (SELECT string_agg(loc, '>') OVER (PARTITION BY tag ORDER BY t_in, t_out, loc ROWS UNBOUNDED PRECEDING) path FROM {CONV} v) x GROUP BY 1")
def trie_nodes(spark, sf_dir):
    return baselines.trie(fx.conversation_visits(spark, sf_dir))


@query(f"SELECT loc, t_in, CAST(grouping(loc) * 2 + grouping(t_in) AS BIGINT) grp, count(*) n FROM {CONV} v GROUP BY CUBE (loc, t_in)")
def visit_cube(spark, sf_dir):
    return baselines.visit_cube(fx.conversation_visits(spark, sf_dir), "loc", "t_in")


# --- OLAP


@query(f"SELECT loc, c_mktsegment, count(*) n_items, CAST(sum(t_out - t_in) AS BIGINT) dwell FROM {REGION_YEARS} v JOIN orders ON o_orderkey = tag JOIN customer ON c_custkey = o_custkey WHERE loc = 'ASIA' AND c_mktsegment = 'MACHINERY' GROUP BY 1, 2")
def dice_orders(spark, sf_dir):
    return olap.dice(_orders(spark, sf_dir), F.col("loc") == "ASIA", F.col("c_mktsegment") == "MACHINERY", ["c_mktsegment"])


@query(f"SELECT loc, t_in, t_out, count(*) n_bundles, CAST(sum(n) AS BIGINT) n_items FROM (SELECT path, loc, t_in, t_out, count(*) n FROM {_node_paths('(SELECT tag, loc, t_in, t_out FROM ' + REGION_YEARS + ' y)')} p GROUP BY 1, 2, 3, 4) x WHERE loc = 'EUROPE' AND t_in >= 1996 GROUP BY 1, 2, 3")
def slice_orders(spark, sf_dir):
    c = _orders(spark, sf_dir)
    return cuboid.stay_rows(olap.slice_stays(c, (F.col("loc") == "EUROPE") & (F.col("t_in") >= 1996)))


@query(f"SELECT p_brand, count(*) n_items, round(avg(epoch_us(t_out) - epoch_us(t_in)), 6) avg_dwell FROM (SELECT tag, loc, min(ts) t_in, max(ts) t_out FROM (SELECT *, sum(ch) OVER (PARTITION BY tag ORDER BY ts, loc, l_orderkey, l_linenumber ROWS UNBOUNDED PRECEDING) run FROM (SELECT tag, region loc, ts, l_orderkey, l_linenumber, CASE WHEN lag(region) OVER (PARTITION BY tag ORDER BY ts, region, l_orderkey, l_linenumber) = region THEN 0 ELSE 1 END ch FROM {PARTS} r) a) b GROUP BY tag, loc, run) v JOIN part ON p_partkey = tag WHERE loc = 'ASIA' AND year(t_in) = 1996 GROUP BY 1")
def q1_dwell_by_brand(spark, sf_dir):
    r = fx.part_readings(spark, sf_dir).withColumn("loc", F.col("region"))
    v = cleanse.visits(r, tie=PART_TIE).where((F.col("loc") == "ASIA") & (F.year("t_in") == 1996))
    us = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    part = fx.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("tag"), "p_brand")
    return v.join(part, "tag").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n_items"), F.round(F.avg(us("t_out") - us("t_in")), 6).alias("avg_dwell"))


def _three(a: str, b: str, c: str) -> PathQuery:
    return PathQuery([Stage(a), Stage(b), Stage(c)])


def _raw_sql(v: str, places: list[str], where: str = "", items: str = "") -> str:
    """One row: items and sum of transit of pairs of first and last visits with the rest between."""
    names = [f"v{k}" for k in range(len(places))]
    joins = " ".join(f"JOIN w {n} ON {n}.tag = v0.tag AND {n}.t_in > {names[k]}.t_in" for k, n in enumerate(names[1:]))
    on = " AND ".join(f"{n}.loc = '{p}'" for n, p in zip(names, places, strict=True))
    end = names[-1]
    return f"WITH w AS (SELECT tag, loc, t_in, t_out FROM {v} y {items}) SELECT count(*) n_items, CAST(coalesce(sum(e_in - s_in), 0) AS BIGINT) sum_transit, round(avg(e_in - s_in), 6) avg_transit, min(e_in - s_in) min_transit, max(e_in - s_in) max_transit FROM (SELECT DISTINCT v0.tag, v0.t_in s_in, v0.t_out s_out, {end}.t_in e_in, {end}.t_out e_out FROM w v0 {joins} WHERE {on} {where}) z"


@query(_raw_sql(CONV, ["system", "user", "assistant"]))
def q2_three_stage(spark, sf_dir):
    return pathquery.measure(pathquery.select(_conv(spark, sf_dir), _three("system", "user", "assistant")))


@query(_raw_sql(CONV, ["system", "assistant"]))
def path_two_stage(spark, sf_dir):
    return pathquery.measure(pathquery.select(_conv(spark, sf_dir), PathQuery([Stage("system"), Stage("assistant")])))


@query(_raw_sql(CONV, ["user", "assistant", "user"]))
def path_three_stage_gap(spark, sf_dir):
    return pathquery.measure(pathquery.select(_conv(spark, sf_dir), _three("user", "assistant", "user")))


@query(f"WITH w AS (SELECT *, row_number() OVER (PARTITION BY tag ORDER BY t_in, t_out, loc) k FROM {CONV} y) SELECT count(*) n_items, CAST(coalesce(sum(c.t_in - a.t_in), 0) AS BIGINT) sum_transit, round(avg(c.t_in - a.t_in), 6) avg_transit, min(c.t_in - a.t_in) min_transit, max(c.t_in - a.t_in) max_transit FROM w a JOIN w b ON a.tag = b.tag AND b.k = a.k + 1 JOIN w c ON c.tag = b.tag AND c.k = b.k + 1 WHERE a.loc = 'system' AND b.loc = 'user' AND c.loc = 'assistant'")
def path_contiguous(spark, sf_dir):
    q = PathQuery(_three("system", "user", "assistant").stages, gaps=False)
    return pathquery.measure(pathquery.select(_conv(spark, sf_dir), q))


@query(f"SELECT v.tag, v.loc, v.t_in, v.t_out FROM {SYNTH} v WHERE tag = 7")
def tag_trace(spark, sf_dir):
    return olap.trace(_synth(spark, sf_dir), 7).select("tag", "loc", "t_in", "t_out")


@query(f"SELECT count(*) n_items, round(avg(t_out - t_in), 6) avg_dwell, max(t_out - t_in) max_dwell FROM {SYNTH} v WHERE loc = 'BRAZIL' AND t_in <= 20000 AND t_out >= 1000")
def occupancy_at(spark, sf_dir):
    return olap.at(_synth(spark, sf_dir), "BRAZIL", 1000, 20000)


def _synth_places(spark, sf_dir) -> list[str]:
    n = {r[0]: r[1] for r in fx.table(spark, sf_dir, "nation").select("n_nationkey", "n_name").collect()}  # 25 rows
    return [n[k] for k in range(25)]


def _n(k: int) -> str:
    return f"(SELECT n_name FROM nation WHERE n_nationkey = {k})"


_INFO = f"WHERE tag IN (SELECT CAST(o_orderkey AS BIGINT) FROM orders WHERE (CAST(o_orderkey AS BIGINT) // 500) % least(1000, (SELECT count(*) FROM part)) = 0)"


def _raw_keys(v: str, keys: list[int], where: str = "", items: str = "") -> str:
    sql = _raw_sql(v, ["@%d@" % k for k in keys], where, items)
    for k in keys:
        sql = sql.replace(f"'@{k}@'", _n(k))
    return sql


@query(_raw_keys(SYNTH, [0, 6, 24], items=_INFO))
def path_with_info(spark, sf_dir):
    p = _synth_places(spark, sf_dir)
    q = PathQuery([Stage(p[0]), Stage(p[6]), Stage(p[24])], info=F.col("product") == 0)
    return pathquery.measure(pathquery.select(_synth(spark, sf_dir), q))


@query(_raw_keys(SYNTH, [0, 24], where="AND v1.t_in BETWEEN 8000 AND 9000"))
def path_last_time_range(spark, sf_dir):
    p = _synth_places(spark, sf_dir)
    q = PathQuery([Stage(p[0]), Stage(p[24], t_from=8000, t_to=9000)])
    return pathquery.measure(pathquery.select(_synth(spark, sf_dir), q))


@query(_raw_keys(SYNTH, [0, 6, 24]))
def path_planned(spark, sf_dir):
    p, c = _synth_places(spark, sf_dir), _synth(spark, sf_dir)
    return pathquery.measure(planner.pruned(c, PathQuery([Stage(p[0]), Stage(p[6]), Stage(p[24])]), planner.place_statistics(c.nodes)))


@query(_raw_keys(SYNTH, [0, 6, 24]))
def path_raw_baseline(spark, sf_dir):
    p = _synth_places(spark, sf_dir)
    got = pathquery.raw_select(fx.synth_visits(spark, sf_dir), PathQuery([Stage(p[0]), Stage(p[6]), Stage(p[24])]))
    return pathquery.measure(got.withColumn("n_items", F.lit(1).cast("long")))


@query(_raw_keys(SYNTH, [0, 6, 24]))
def path_nomap_baseline(spark, sf_dir):
    p = _synth_places(spark, sf_dir)
    stays = baselines.tag_list_stays(fx.synth_visits(spark, sf_dir))  # lists of one block's tags: bounded by the group size
    got = pathquery.nomap_select(stays, PathQuery([Stage(p[0]), Stage(p[6]), Stage(p[24])]))
    return pathquery.measure(got.withColumn("n_items", F.lit(1).cast("long")))


N_QUERIES = 100


@query(f"""WITH v AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY tag ORDER BY t_in) k FROM {SYNTH} s), n AS (SELECT count(*) n, least(1000, (SELECT count(*) FROM part)) np FROM orders),
q AS (SELECT i.range qid, (i.range * 7919) % n tag, 1 + i.range % 4 first, np FROM range({N_QUERIES}) i, n),
d AS (SELECT q.qid, (a.tag // 500) % np + CASE WHEN qid % 7 = 0 THEN 1 ELSE 0 END product, CASE WHEN qid % 5 = 0 THEN b.loc ELSE a.loc END p1, CASE WHEN qid % 5 = 0 THEN a.loc ELSE b.loc END p2, CASE WHEN qid % 5 = 0 THEN a.t_in ELSE b.t_in END around, np FROM q JOIN v a ON a.tag = q.tag AND a.k = q.first JOIN v b ON b.tag = q.tag AND b.k = 5),
m AS (SELECT qid, count(*) n_items, CAST(sum(y.t_in - x.t_in) AS BIGINT) sum_transit FROM d JOIN v x ON x.loc = p1 JOIN v y ON y.tag = x.tag AND y.loc = p2 AND y.t_in > x.t_in AND y.t_in BETWEEN around - 600 AND around + 600 WHERE (x.tag // 500) % np = product GROUP BY qid)
SELECT CAST(d.qid AS BIGINT) query_id, coalesce(n_items, 0) n_items, coalesce(sum_transit, 0) sum_transit FROM d LEFT JOIN m ON d.qid = m.qid""")
def random_path_suite(spark, sf_dir):
    """All queries at once: a table of queries joined to stages by place, instead of a loop."""
    c = _synth(spark, sf_dir)
    orders, np_ = fx.table(spark, sf_dir, "orders").count(), min(1000, fx.table(spark, sf_dir, "part").count())
    q = spark.range(N_QUERIES).select(F.col("id").alias("qid"), (F.col("id") * 7919 % orders).alias("tag"), (1 + F.col("id") % 4).cast("int").alias("first"))
    traces = c.tag_leaf.join(F.broadcast(q), "tag").select("qid", "first", F.expr(f"(tag div 500) % {np_}").alias("product"), F.explode(L.ancestors(F.col("gid"), own=True)).alias("gid"))
    stops = traces.join(c.nodes.select("gid", "loc", "t_in", "depth"), "gid")
    pick = lambda k: F.struct(F.max(F.when(k, F.col("loc"))).alias("loc"), F.max(F.when(k, F.col("t_in"))).alias("t_in"))
    two = stops.groupBy("qid", "product").agg(pick(F.col("depth") == F.col("first")).alias("a"), pick(F.col("depth") == 5).alias("b"))
    flip = F.col("qid") % 5 == 0
    d = two.select("qid", (F.col("product") + (F.col("qid") % 7 == 0).cast("int")).alias("product"), F.when(flip, F.col("b.loc")).otherwise(F.col("a.loc")).alias("p1"), F.when(flip, F.col("a.loc")).otherwise(F.col("b.loc")).alias("p2"), F.when(flip, F.col("a.t_in")).otherwise(F.col("b.t_in")).alias("at"))
    d = F.broadcast(d)  # as many rows as queries
    weights = olap.leaf_info(c, "product")
    ends = c.nodes.select(F.col("gid").alias("end_gid"), "loc", F.col("t_in").alias("end_in")).join(d, (F.col("loc") == F.col("p2")) & F.col("end_in").between(F.col("at") - 600, F.col("at") + 600)).drop("loc")
    ends = ends.join(weights.select(F.col("gid").alias("end_gid"), "product", "n"), ["end_gid", "product"])
    pairs = ends.select("*", F.explode(L.ancestors(F.col("end_gid"))).alias("gid")).join(c.nodes.select("gid", "loc", F.col("t_in").alias("start_in")), "gid").where(F.col("loc") == F.col("p1"))
    m = pairs.groupBy("qid").agg(F.sum("n").alias("n_items"), F.sum(F.col("n") * (F.col("end_in") - F.col("start_in"))).alias("sum_transit"))
    return spark.range(N_QUERIES).select(F.col("id").alias("qid")).join(m, "qid", "left").select(F.col("qid").alias("query_id"), F.coalesce("n_items", F.lit(0)).alias("n_items"), F.coalesce("sum_transit", F.lit(0)).alias("sum_transit"))


_FIRST_LAST = f"(SELECT tag, max(CASE WHEN k = 1 THEN loc END) || '>' || max(CASE WHEN k = 2 THEN loc END) path, CAST(max(CASE WHEN k = 1 THEN t_in END) AS BIGINT) AS \"year\" FROM (SELECT *, row_number() OVER (PARTITION BY tag ORDER BY run) k FROM {REGION_YEARS} r) x GROUP BY tag HAVING count(*) >= 2)"


@query(f"WITH c AS (SELECT \"year\", path, count(*) n FROM {_FIRST_LAST} f GROUP BY 1, 2), s AS (SELECT *, round(n / sum(n) OVER (PARTITION BY \"year\"), 6) share FROM c) SELECT s.\"year\", s.path, s.n, s.share, coalesce(b.share, 0.0) share_before FROM s LEFT JOIN s b ON b.\"year\" + 1 = s.\"year\" AND b.path = s.path")
def path_deviation(spark, sf_dir):
    r = fx.order_readings(spark, sf_dir).select("tag", F.col("region").alias("loc"), F.year("ts").cast("long").alias("t_in"), F.year("ts").cast("long").alias("t_out"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "kind")
    own = Window.partitionBy("tag").orderBy("t_in", "at", "kind", "loc")
    last = F.lag("loc").over(own)
    moved = r.withColumn("change", last.isNull() | (last != F.col("loc"))).where("change")
    k = moved.withColumn("k", F.row_number().over(own)).where("k <= 2")
    two = k.groupBy("tag").agg(F.max(F.when(F.col("k") == 1, F.col("loc"))).alias("a"), F.max(F.when(F.col("k") == 2, F.col("loc"))).alias("b"), F.max(F.when(F.col("k") == 1, F.col("t_in"))).alias("year"))
    return mining.deviation(two.where("b is not null").select("year", F.concat_ws(">", "a", "b").alias("path")), "year", "path")


@query(f"SELECT loc, count(*) n, CAST(sum(CASE WHEN returned THEN 1 ELSE 0 END) AS BIGINT) n_bad, round(sum(CASE WHEN returned THEN 1 ELSE 0 END) / count(*) / (SELECT avg(CASE WHEN l_returnflag = 'R' THEN 1.0 ELSE 0.0 END) FROM lineitem), 6) lift FROM {PARTS} p GROUP BY loc")
def defect_lift(spark, sf_dir):
    return mining.lift_of(fx.part_readings(spark, sf_dir).select("loc", "returned"), "returned", "loc")


# --- growth, fading, mining

@query(f"SELECT loc, count(*) n_visits FROM {SYNTH} v GROUP BY loc")
def incremental_union(spark, sf_dir):
    v = fx.synth_visits(spark, sf_dir)
    half = warehouse.kept(spark, "synth-half", sf_dir, make=lambda: cuboid.build(v.where("t_in % 8000 < 4000")))
    c = growth.append_union(half, v.where("t_in % 8000 >= 4000"))
    return c.nodes.groupBy("loc").agg(F.sum("n_items").alias("n_visits"))


@query(f"SELECT tag, loc, t_in, t_out FROM {CONV} v")
def incremental_linked(spark, sf_dir):
    v = fx.conversation_visits(spark, sf_dir)
    first = warehouse.kept(spark, "conversations-first", sf_dir, make=lambda: cuboid.build(v.where("t_in <= 1")))
    return cuboid.reconstruct(growth.append_linked(first, v.where("t_in > 1"), high_water=1))


@query(f"SELECT path path_text, depth, count(*) n_items FROM {_node_paths(CONV)} p GROUP BY 1, 2")
def incremental_nodes(spark, sf_dir):
    """Bundles after two linked appends, with their counts: those of one build over all visits."""
    v = fx.conversation_visits(spark, sf_dir)
    c = warehouse.kept(spark, "conversations-first", sf_dir, make=lambda: cuboid.build(v.where("t_in <= 1")))
    c = growth.append_linked(growth.append_linked(c, v.where("t_in = 2")), v.where("t_in > 2"))
    return _by_text(c.nodes)


@query(f"SELECT loc, t_in, faded, count(*) n FROM (SELECT CASE WHEN year(ts) < 1996 THEN region ELSE loc END loc, CASE WHEN year(ts) < 1996 THEN date_trunc('year', ts) ELSE date_trunc('month', ts) END t_in, year(ts) < 1996 faded FROM {ORDERS} o) x GROUP BY 1, 2, 3")
def fading_orders(spark, sf_dir):
    r = fx.order_readings(spark, sf_dir)
    month = F.date_trunc("month", F.col("ts").cast("timestamp")).cast("timestamp_ntz")
    v = r.select("tag", "loc", month.alias("t_in"), month.alias("t_out"))
    places = fx.table(spark, sf_dir, "nation").join(F.broadcast(fx.table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_name").alias("loc"), F.col("r_name").alias("up"))
    year = lambda c: F.date_trunc("year", c.cast("timestamp")).cast("timestamp_ntz")
    faded = growth.fade(v, F.year("t_in") < 1996, places, year)
    return faded.groupBy("loc", "t_in", "faded").agg(F.count(F.lit(1)).alias("n"))


_BASKETS = "(SELECT DISTINCT l_orderkey basket, p_type item FROM lineitem JOIN part ON l_partkey = p_partkey)"


@query(f"""WITH n AS (SELECT greatest(2, count(*) // 50) least FROM orders), b AS MATERIALIZED (SELECT * FROM {_BASKETS} x)
SELECT item itemset_text, 1 size, count(*) support FROM b GROUP BY item HAVING count(*) >= (SELECT least FROM n)
UNION ALL SELECT a.item || ',' || c.item, 2, count(*) FROM b a JOIN b c ON a.basket = c.basket AND a.item < c.item GROUP BY 1 HAVING count(*) >= (SELECT least FROM n)
UNION ALL SELECT a.item || ',' || c.item || ',' || d.item, 3, count(*) FROM b a JOIN b c ON a.basket = c.basket AND a.item < c.item JOIN b d ON d.basket = c.basket AND c.item < d.item GROUP BY 1 HAVING count(*) >= (SELECT least FROM n)""")
def apriori_types(spark, sf_dir):
    """Only sets of up to three types, as its SQL lists them; ``apriori_types_all`` has no such bound."""
    return mining.apriori(*_type_baskets(spark, sf_dir), longest=3)


def _type_baskets(spark, sf_dir):
    li, p = fx.table(spark, sf_dir, "lineitem"), fx.table(spark, sf_dir, "part")
    least = max(2, fx.table(spark, sf_dir, "orders").count() // 50)
    return li.join(p, li["l_partkey"] == p["p_partkey"]).select(F.col("l_orderkey").alias("basket"), F.col("p_type").alias("item")), least


@query(f"""WITH RECURSIVE b AS (SELECT * FROM {_BASKETS} x), s AS (SELECT basket, item itemset_text, item AS last_item, 1 AS size FROM b
UNION ALL SELECT s.basket, s.itemset_text || ',' || b.item, b.item, s.size + 1 FROM s JOIN b ON b.basket = s.basket AND b.item > s.last_item)
SELECT itemset_text, size, count(*) support FROM s GROUP BY 1, 2 HAVING count(*) >= (SELECT greatest(2, count(*) // 50) FROM orders)""")
def apriori_types_all(spark, sf_dir):
    return mining.apriori(*_type_baskets(spark, sf_dir))


@query("""WITH b AS MATERIALIZED (SELECT DISTINCT l_orderkey basket, p_type || ' ' || p_name item, p_type parent FROM lineitem JOIN part ON l_partkey = p_partkey), n AS (SELECT count(*) n FROM orders),
h AS (SELECT parent FROM (SELECT DISTINCT basket, parent FROM b) x GROUP BY parent HAVING count(*) >= (SELECT n // 20 FROM n))
SELECT item, parent, count(*) support FROM b WHERE parent IN (SELECT parent FROM h) GROUP BY 1, 2 HAVING count(*) >= greatest(2, (SELECT n // 2000 FROM n))""")
def deepen_items(spark, sf_dir):
    li, p = fx.table(spark, sf_dir, "lineitem"), fx.table(spark, sf_dir, "part")
    n, name = fx.table(spark, sf_dir, "orders").count(), F.concat_ws(" ", "p_type", "p_name")  # a name below each type
    baskets = li.join(p, li["l_partkey"] == p["p_partkey"]).select(F.col("l_orderkey").alias("basket"), name.alias("item"))
    return mining.deepen(baskets, p.select(name.alias("item"), F.col("p_type").alias("parent")).distinct(), n // 20, max(2, n // 2000))


@query(f"SELECT segment, count(*) n FROM (SELECT DISTINCT tag, loc || '>' || b || '>' || c segment FROM (SELECT tag, loc, lead(loc, 1) OVER w b, lead(loc, 2) OVER w c FROM {EVENT_VISITS} v WINDOW w AS (PARTITION BY tag ORDER BY t_in, t_out, loc)) x WHERE c IS NOT NULL) y GROUP BY 1 HAVING count(*) >= 10")
def frequent_segments(spark, sf_dir):
    return mining.frequent_segments(_event_visits(spark, sf_dir), 3, 10)


# --- the kept store of cuboids

QUERY_LOG = "(SELECT CAST(least(user_id % 5, 3) AS VARCHAR) || '.' || CAST(least(user_id % 7, 3) AS VARCHAR) || '.0' AS level FROM events)"


def _log(spark, sf_dir) -> DataFrame:
    """A log of asked levels, one for each event, by the user that asks."""
    u = F.col("user_id")
    return fx.table(spark, sf_dir, "events").select(F.concat_ws(".", F.least(u % 5, F.lit(3)).cast("string"), F.least(u % 7, F.lit(3)).cast("string"), F.lit("0")).alias("level"))


@query(f"SELECT level, count(*) n FROM {QUERY_LOG} l GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 3")
def popular_levels(spark, sf_dir):
    return lattice.popular(_log(spark, sf_dir), 3)


def _warehouse(spark, sf_dir, name: str) -> tuple[warehouse.Warehouse, object]:
    """A store with the base cuboid over places and times, and how to roll it up."""
    from .plans.staging import shared_folder
    from uuid import uuid4

    w = warehouse.Warehouse(spark, f"{shared_folder(spark)}/warehouse-{name}-{uuid4().hex}")
    base = lattice.Level()
    w.lattice.add(base, 1 << 62, _synth(spark, sf_dir, True))

    def roll(c, source, level):
        up = _lift(spark, sf_dir, level.loc).loc if level.loc and not source.loc else _step_places(spark, sf_dir, source.loc, level.loc) if level.loc != source.loc else None
        k = MINUTES[level.time] // MINUTES[source.time]
        return cuboid.roll_up(c, lambda v: paths.lift(v, up, (lambda t: F.floor(t / k)) if k > 1 else None))

    return w, roll


def _step_places(spark, sf_dir, a: int, b: int) -> DataFrame:
    n, r = fx.table(spark, sf_dir, "nation"), fx.table(spark, sf_dir, "region")
    return n.join(r, n["n_regionkey"] == r["r_regionkey"]).select(F.expr(_zone(a)).alias("loc"), F.expr(_zone(b)).alias("up")).distinct()


def _popular_sql(level: str) -> str:
    loc, time, _ = (int(x) for x in level.split("."))
    place = _zone(loc) if loc else "s.loc"
    lifted = f"(SELECT tag, {place} loc, t_in // {MINUTES[time]} t_in, t_out // {MINUTES[time]} t_out, t_in \"at\" FROM {SYNTH_SHARED} s JOIN nation ON n_name = s.loc JOIN region ON n_regionkey = r_regionkey)"
    v = "(SELECT tag, loc, t_in, t_out FROM " + _collapsed(lifted, 't_in, t_out, loc, "at"') + " w)"
    return f"SELECT '{level}' AS level, count(*) stay_rows, CAST(sum(n) AS BIGINT) n_items FROM (SELECT count(*) n FROM {v} p GROUP BY loc, t_in, t_out) b"


@query(" UNION ALL ".join(_popular_sql(f"{a}.{b}.0") for a, b in ((1, 1), (2, 1), (3, 3))))
def materialised_levels(spark, sf_dir):
    """Levels kept in ascending order, each from the nearest cuboid that was kept before it."""
    w, roll = _warehouse(spark, sf_dir, "levels")
    out = None
    for level in (lattice.Level(1, 1), lattice.Level(2, 1), lattice.Level(3, 3)):
        c = w.at(level, roll)
        one = cuboid.stay_rows(c.nodes).agg(F.count(F.lit(1)).alias("stay_rows"), F.sum("n_items").alias("n_items")).withColumn("level", F.lit(level.name))
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT * FROM (VALUES ('1.1.0', '0.0.0'), ('2.2.0', '1.1.0'), ('3.3.0', '2.2.0')) x(level, source)")
def nearest_levels(spark, sf_dir):
    """Which kept cuboid answers a level: the smallest that is not above it."""
    w, roll = _warehouse(spark, sf_dir, "nearest")
    rows = []
    for level in (lattice.Level(1, 1), lattice.Level(2, 2), lattice.Level(3, 3)):
        rows.append((level.name, w.lattice.source_for(level).name))
        w.at(level, roll)
    return spark.createDataFrame(rows, "level string, source string")


@query(f"SELECT s.loc, count(*) stay_rows, CAST(sum(n) AS BIGINT) n_items FROM (SELECT loc, t_in, t_out, count(*) n FROM {SYNTH_SHARED} v GROUP BY 1, 2, 3) s JOIN nation ON n_name = s.loc WHERE n_regionkey = 2 AND t_in // 1440 = 2 GROUP BY 1")
def drill_down(spark, sf_dir):
    """From the cell (midstream, day 2) of level 2 to the stays of the base cuboid behind it."""
    places = _step_places_down(spark, sf_dir).where("up = 'midstream'")
    return olap.drill_down(_synth(spark, sf_dir, True), places, F.floor(F.col("t_in") / 1440) == 2).groupBy("loc").agg(F.count(F.lit(1)).alias("stay_rows"), F.sum("n_items").alias("n_items"))


def _step_places_down(spark, sf_dir) -> DataFrame:
    return fx.table(spark, sf_dir, "nation").select(F.col("n_name").alias("loc"), F.expr(_zone(2)).alias("up"))


@query(f"SELECT coalesce(sum(CASE WHEN l IN ('1.1.0', '2.1.0') THEN 1 ELSE 0 END), 0) = 0 AS gone, count(*) FILTER (l = '3.3.0') AS n_kept FROM (VALUES ('3.3.0')) x(l)")
def raised_floor(spark, sf_dir):
    """After the floor is raised, only what is at or above it is left, also on disk."""
    w, roll = _warehouse(spark, sf_dir, "floor")
    for level in (lattice.Level(1, 1), lattice.Level(3, 3)):
        w.at(level, roll)
    w.raise_floor(lattice.Level(2, 2))
    c = w.catalogue()
    return c.agg((F.count_if(F.col("level").isin("0.0.0", "1.1.0")) == 0).alias("gone"), F.count_if((F.col("level") == "3.3.0") & (F.col("n_bytes") > 0)).alias("n_kept"))


# --- operators around the methods


@query(f"SELECT e.event_id, v.loc FROM events e ASOF LEFT JOIN (SELECT user_id tag, event_type loc, ts FROM events WHERE event_type IN ('purchase', 'signup')) v ON e.user_id = v.tag AND e.ts >= v.ts")
def asof_place(spark, sf_dir):
    """The last committed place of a tag at each reading: one sort on the tag, no range join."""
    e = fx.table(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return e.select("event_id", F.last(F.when(F.col("event_type").isin("purchase", "signup"), F.col("event_type")), ignorenulls=True).over(w).alias("loc"))


@query(f"SELECT a.tag, count(*) n FROM {CONV} a JOIN {CONV} b ON a.loc = b.loc AND a.tag <> b.tag AND a.t_in <= b.t_out AND b.t_in <= a.t_out GROUP BY 1")
def overlap_counts(spark, sf_dir):
    """With how many stays of others each tag's stays overlap, for all tags and without making pairs."""
    return paths.overlaps(fx.conversation_visits(spark, sf_dir))


@query("SELECT d.doc_id, 1 AS labelled FROM documents d SEMI JOIN labels l ON d.doc_id = l.doc_id UNION ALL SELECT d.doc_id, 0 FROM documents d ANTI JOIN labels l ON d.doc_id = l.doc_id")
def semi_anti(spark, sf_dir):
    d, l = fx.table(spark, sf_dir, "documents").select("doc_id"), fx.table(spark, sf_dir, "labels").select("doc_id")
    return d.join(l, "doc_id", "left_semi").select("doc_id", F.lit(1).alias("labelled")).unionByName(d.join(l, "doc_id", "left_anti").select("doc_id", F.lit(0).alias("labelled")))


@query(f"(SELECT loc, t_in FROM {CONV} a INTERSECT SELECT loc, t_in FROM {CONV} b WHERE t_in > 0) UNION ALL (SELECT loc, t_in FROM {CONV} a EXCEPT SELECT loc, t_in FROM {CONV} b WHERE t_in > 1)")
def set_ops(spark, sf_dir):
    v = fx.conversation_visits(spark, sf_dir).select("loc", "t_in")
    return v.intersect(v.where("t_in > 0")).unionByName(v.exceptAll(v.where("t_in > 1")).distinct())


@query("SELECT event_type, CAST(user_id % 10 AS BIGINT) bucket, count(*) n FROM events GROUP BY GROUPING SETS ((event_type), (event_type, CAST(user_id % 10 AS BIGINT)), ())")
def grouping_sets(spark, sf_dir):
    fx.table(spark, sf_dir, "events").select("event_type", (F.col("user_id") % 10).cast("long").alias("bucket")).createOrReplaceTempView("_event_cells")
    return spark.sql("SELECT event_type, bucket, count(*) n FROM _event_cells GROUP BY GROUPING SETS ((event_type), (event_type, bucket), ())")


@query(f"SELECT tag, t_in, row_number() OVER w rn, dense_rank() OVER (PARTITION BY tag ORDER BY loc) dr, CAST(sum(n_reads) OVER (PARTITION BY tag ORDER BY t_in ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) last3 FROM {EVENT_VISITS} v WINDOW w AS (PARTITION BY tag ORDER BY t_in)")
def window_frames(spark, sf_dir):
    w = Window.partitionBy("tag")
    return _event_visits(spark, sf_dir).select("tag", "t_in", F.row_number().over(w.orderBy("t_in")).alias("rn"), F.dense_rank().over(w.orderBy("loc")).alias("dr"), F.sum("n_reads").over(w.orderBy("t_in").rowsBetween(-2, 0)).alias("last3"))


@query(f"SELECT loc, count(*) n FROM {PARTS} p GROUP BY loc ORDER BY n DESC, loc LIMIT 10")
def topk_places(spark, sf_dir):
    return fx.part_readings(spark, sf_dir).groupBy("loc").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "loc").limit(10)


@query("SELECT event_type, count(*) n, count(props) n_props FROM events WHERE props LIKE '{%' GROUP BY 1")
def json_props(spark, sf_dir):
    e = fx.table(spark, sf_dir, "events").where(F.col("props").startswith("{"))
    return e.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.count(F.map_keys(F.from_json("props", "map<string,string>"))).alias("n_props"))


@query("SELECT date_trunc('hour', ts) w_start, event_type, count(*) n FROM events GROUP BY 1, 2")
def tumbling(spark, sf_dir):
    e = fx.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("w_start"), "event_type", "n")


@query("SELECT date_trunc('hour', ts) - to_hours(h) w_start, count(*) n FROM events, (SELECT unnest([0, 1]) h) GROUP BY 1")
def sliding(spark, sf_dir):
    e = fx.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("w_start"), "n")


@query("SELECT user_id, min(ts) s_start, count(*) n FROM (SELECT *, sum(ch) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END ch FROM events) a) b GROUP BY user_id, s")
def session(spark, sf_dir):
    e = fx.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy("user_id", F.session_window("ts", "12 hours")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("s_start"), "n")


# --- measures, trees, further workloads

_CONV_M = "(SELECT CAST(conv_id AS BIGINT) tag, role loc, CAST(turn AS BIGINT) t_in, CAST(turn AS BIGINT) t_out, CAST(length(text) AS BIGINT) m, CAST(conv_id % 3 AS BIGINT) AS grp FROM conversations)"
_W = "(PARTITION BY tag ORDER BY t_in, t_out, loc ROWS UNBOUNDED PRECEDING)"
_CONV_PATHS = f"(SELECT tag, grp, m, loc, t_in, t_out, string_agg(loc || '@' || t_in || '-' || t_out, '>') OVER {_W} AS path, string_agg(loc || '@' || t_in || '-' || t_out, '>') OVER (PARTITION BY tag ORDER BY t_in, t_out, loc ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS leaf FROM {_CONV_M} v)"


def _measured(spark, sf_dir):
    c = fx.table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long").alias("tag"), F.col("role").alias("loc"), F.col("turn").cast("long").alias("t_in"), F.col("turn").cast("long").alias("t_out"), F.length("text").cast("long").alias("m"))
    info = c.select("tag", (F.col("tag") % 3).alias("grp")).distinct()
    return warehouse.kept(spark, "conversations-measured", sf_dir, make=lambda: cuboid.build(c, info, measures=("m",)))


@query(f"SELECT loc, t_in, grp, count(*) n_facts, CAST(sum(n) AS BIGINT) n, CAST(sum(s) AS BIGINT) sum_m, min(lo) min_m, max(hi) max_m FROM (SELECT path, leaf, loc, t_in, grp, count(*) n, sum(m) s, min(m) lo, max(m) hi FROM {_CONV_PATHS} p GROUP BY 1, 2, 3, 4, 5) x GROUP BY 1, 2, 3")
def node_measures(spark, sf_dir):
    """One aggregate for items of one leaf and info record in a bundle, shown by place, time and group."""
    c = _measured(spark, sf_dir)
    own = c.facts.join(c.nodes.select("gid", "loc", "t_in"), "gid")
    return own.groupBy("loc", "t_in", "grp").agg(F.count(F.lit(1)).alias("n_facts"), F.sum("n").alias("n"), F.sum("sum_m").alias("sum_m"), F.min("min_m").alias("min_m"), F.max("max_m").alias("max_m"))


@query(f"SELECT loc, t_in, t_out, s AS value, count(DISTINCT path) n_labels, CAST(sum(n) AS BIGINT) n_items FROM (SELECT path, leaf, loc, t_in, t_out, grp, count(*) n, CAST(sum(m) AS BIGINT) s FROM {_CONV_PATHS} p GROUP BY 1, 2, 3, 4, 5, 6) x GROUP BY 1, 2, 3, 4")
def stays_measured(spark, sf_dir):
    c = _measured(spark, sf_dir)
    return measures.stays_by_measure(c.nodes, c.facts, "m")


@query(f"SELECT grp, count(*) n, round(avg(m), 6) mean, min(m) least, max(m) greatest FROM {_CONV_M} v GROUP BY 1")
def measure_means(spark, sf_dir):
    return measures.fact_means(_measured(spark, sf_dir).facts, ["grp"], "m")


@query(f"SELECT loc, CAST(sum(CASE WHEN w IS NULL THEN 0 ELSE 1 END) AS BIGINT) n_items, round(avg(w), 6) mean_travel, min(w) least, max(w) greatest FROM (SELECT loc, t_in - lag(t_out) OVER (PARTITION BY tag ORDER BY t_in, t_out, loc) w FROM {SYNTH} v) x GROUP BY 1 HAVING count(w) > 0")
def travel_times(spark, sf_dir):
    t = measures.travel(_synth(spark, sf_dir).nodes).where("travel is not null")
    return t.groupBy("loc").agg(F.sum("n_items").alias("n_items"), F.round(F.sum(F.col("n_items") * F.col("travel")) / F.sum("n_items"), 6).alias("mean_travel"), F.min("travel").alias("least"), F.max("travel").alias("greatest"))


@query(f"SELECT (SELECT count(*) FROM {SYNTH_SHARED} v) visits, (SELECT count(*) FROM (SELECT DISTINCT loc, t_in, t_out FROM {SYNTH_SHARED} v) x) stays, (SELECT count(*) FROM orders) info_in, (SELECT count(DISTINCT CAST(o_orderkey AS BIGINT) // 500 % least(1000, (SELECT count(*) FROM part))) FROM orders) info_out, true AS compact")
def compactness(spark, sf_dir):
    info = fx.synth_info(spark, sf_dir)
    return measures.compactness(_synth(spark, sf_dir, True).nodes, fx.synth_visits(spark, sf_dir, shared=True), info, measures.information_records(info, {}))


@query("SELECT CAST(floor(CAST(o_orderkey AS BIGINT) // 500 % least(1000, (SELECT count(*) FROM part)) / 10) AS BIGINT) product, count(*) n_tags FROM orders GROUP BY 1")
def info_lift(spark, sf_dir):
    """The information of a cuboid at level 1: tens of products."""
    return measures.information_records(_at_level(spark, sf_dir, 1).info, {})


_ZONED = f"(SELECT tag, {_zone(2)} loc, t_in, t_out FROM {SYNTH_SHARED} s JOIN nation ON n_name = s.loc)"


@query(f"""WITH p AS (SELECT *, CASE WHEN lag(loc) OVER (PARTITION BY tag ORDER BY depth) = loc THEN NULL ELSE path END head FROM {_node_paths(_ZONED)} x),
h AS (SELECT path, any_value(loc) loc, any_value(t_in) t_in, any_value(t_out) t_out, any_value(top) top, count(*) n FROM (SELECT *, last_value(head IGNORE NULLS) OVER (PARTITION BY tag ORDER BY depth ROWS UNBOUNDED PRECEDING) top FROM p) y GROUP BY path)
SELECT loc, t_in, t_out, n_items, n_merged, count(*) n FROM (SELECT top, any_value(loc) loc, min(t_in) t_in, max(t_out) t_out, max(CASE WHEN path = top THEN n END) n_items, count(*) n_merged FROM h GROUP BY top) z GROUP BY 1, 2, 3, 4, 5""")
def collapsed_tree(spark, sf_dir):
    """Bundles merged with their parent's where both are in one zone, in the tree itself."""
    v = paths.lift(fx.synth_visits(spark, sf_dir, shared=True), _step_places_down(spark, sf_dir))
    c = warehouse.kept(spark, "synth-zoned", sf_dir, make=lambda: cuboid.build(v))
    return cuboid.merged_tree(c.nodes).groupBy("loc", "t_in", "t_out", "n_items", "n_merged").agg(F.count(F.lit(1)).alias("n"))


_STEPS = f"(SELECT tag, loc, t_in, row_number() OVER (PARTITION BY tag ORDER BY t_in, t_out, loc) k FROM {REGION_YEARS} v)"


@query(f"SELECT a.loc origin, b.loc dest, c_mktsegment, count(DISTINCT a.tag) n_items FROM {_STEPS} a JOIN {_STEPS} b ON a.tag = b.tag AND a.k < b.k JOIN orders ON o_orderkey = a.tag JOIN customer ON c_custkey = o_custkey GROUP BY 1, 2, 3")
def from_to_counts(spark, sf_dir):
    """Items by where they stood and where they stood later, which counts by place cannot give."""
    return olap.from_to(_orders(spark, sf_dir), "c_mktsegment")


@query(f"SELECT c_mktsegment, CAST(count(*) AS BIGINT) n_items, round(avg(b.t_in - a.t_in), 6) mean_years FROM {_STEPS} a JOIN {_STEPS} b ON a.tag = b.tag AND a.k < b.k JOIN orders ON o_orderkey = a.tag JOIN customer ON c_custkey = o_custkey WHERE a.loc = 'AFRICA' AND b.loc = 'EUROPE' AND b.t_in >= 1994 GROUP BY 1")
def farm_to_store(spark, sf_dir):
    """From a region of origin to the stores of another, by kind of item: bundle pairs weighted by leaf information."""
    c = _orders(spark, sf_dir)
    pairs = pathquery.select(c, PathQuery([Stage("AFRICA"), Stage("EUROPE", t_from=1994)]))
    kinds = olap.leaf_info(c, "c_mktsegment").withColumnRenamed("gid", "end_gid")
    met = pairs.drop("n_items").join(kinds, "end_gid")
    return met.groupBy("c_mktsegment").agg(F.sum("n").alias("n_items"), F.round(F.sum(F.col("n") * (F.col("end_in") - F.col("start_in"))) / F.sum("n"), 6).alias("mean_years"))


@query(f"SELECT product, CAST(count(*) AS BIGINT) n_items, round(avg(t_out - t_in), 6) mean_stay FROM (SELECT *, CAST(tag AS BIGINT) // 500 % least(1000, (SELECT count(*) FROM part)) product FROM {SYNTH} v) x WHERE loc = {_n(6)} AND t_in // 43200 = 0 GROUP BY 1")
def q1_by_product(spark, sf_dir):
    """Mean stay at one place in one month by product, from the cuboid alone."""
    c, p = _synth(spark, sf_dir), _synth_places(spark, sf_dir)
    cells = olap.leaf_info(c, "product").join(c.nodes.where((F.col("loc") == p[6]) & (F.floor(F.col("t_in") / 43200) == 0)), "gid")
    return cells.groupBy("product").agg(F.sum("n").alias("n_items"), F.round(F.sum(F.col("n") * (F.col("t_out") - F.col("t_in"))) / F.sum("n"), 6).alias("mean_stay"))


@query(f"SELECT count(*) n_paths, CAST(sum(n) AS BIGINT) n_items FROM (SELECT leaf, count(DISTINCT tag) n FROM {_CONV_PATHS} p GROUP BY 1 HAVING count(DISTINCT tag) <= 5) x")
def rare_paths(spark, sf_dir):
    return mining.rare_paths(_conv(spark, sf_dir).nodes, 5).agg(F.count(F.lit(1)).alias("n_paths"), F.sum("n_items").alias("n_items"))  # null if no path is rare


@query(f"SELECT loc, count(*) n_periods, round(regr_slope(n, t), 6) slope FROM (SELECT loc, t_in t, count(*) n FROM {REGION_YEARS} v GROUP BY 1, 2) x GROUP BY 1")
def place_trend(spark, sf_dir):
    return mining.trend(cuboid.stay_rows(_orders(spark, sf_dir).nodes), F.col("t_in"))


@query(f"SELECT count(DISTINCT a.tag) n_tags FROM {CONV} a JOIN {CONV} b ON a.tag = b.tag AND a.t_in < b.t_in WHERE a.loc = 'system' AND b.loc = 'assistant'")
def tags_of_pattern(spark, sf_dir):
    """Down from the bundle pairs of a pattern to the tags."""
    c = _conv(spark, sf_dir)
    pairs = pathquery.select(c, PathQuery([Stage("system"), Stage("assistant")]))
    return cuboid.expand(c, pairs.select(F.col("end_gid").alias("gid"))).agg(F.count_distinct("tag").alias("n_tags"))


@query(f"SELECT CAST(count(*) AS BIGINT) n_items FROM (SELECT b.tag, b.t_in FROM {CONV} a JOIN {CONV} b ON a.tag = b.tag AND a.t_in < b.t_in WHERE a.loc = 'user' AND b.loc = 'assistant' GROUP BY 1, 2) x")
def distinct_path_items(spark, sf_dir):
    got = pathquery.distinct_items(pathquery.select(_conv(spark, sf_dir), PathQuery([Stage("user"), Stage("assistant")])))
    return got.agg(F.sum("n_items").alias("n_items"))


@query(f"SELECT loc, t_in, CAST(grouping(loc) * 2 + grouping(t_in) AS BIGINT) grp, CAST(count(*) AS BIGINT) n_items FROM {CONV} v GROUP BY CUBE (loc, t_in)")
def stay_cube(spark, sf_dir):
    return olap.cube(_conv(spark, sf_dir), "loc", "t_in")


@query(f"SELECT a.loc, a.t_in, b.loc next_loc, b.t_in next_in, count(*) n_items FROM {CONV} a JOIN {CONV} b ON a.tag = b.tag AND b.t_in > a.t_out GROUP BY 1, 2, 3, 4")
def list_intersections(spark, sf_dir):
    return baselines.list_intersections(fx.conversation_visits(spark, sf_dir))


@query(SQL["apriori_types_all"])
def fp_growth_types(spark, sf_dir):
    """The same frequent sets by another method, as a check."""
    from pyspark.ml.fpm import FPGrowth

    baskets, least = _type_baskets(spark, sf_dir)
    sets = baskets.groupBy("basket").agg(F.collect_set("item").alias("items"))
    n = sets.count()
    got = FPGrowth(itemsCol="items", minSupport=(least - 0.5) / n).fit(sets).freqItemsets
    return got.select(F.array_join(F.sort_array("items"), ",").alias("itemset_text"), F.size("items").alias("size"), F.col("freq").alias("support"))


@query(f"""WITH t AS MATERIALIZED (SELECT * FROM {_BASKETS} x), n AS (SELECT count(*) n FROM orders), b AS MATERIALIZED (SELECT DISTINCT l_orderkey basket, p_type || ' ' || p_name item, p_type parent FROM lineitem JOIN part ON l_partkey = p_partkey),
hi AS (SELECT a.item x, c.item y FROM t a JOIN t c ON a.basket = c.basket AND a.item < c.item GROUP BY 1, 2 HAVING count(*) >= (SELECT greatest(2, n // 50) FROM n) AND a.item IN (SELECT item FROM t GROUP BY 1 HAVING count(*) >= (SELECT greatest(2, n // 50) FROM n)))
SELECT a.item || ',' || c.item itemset_text, 2 size, count(*) support FROM b a JOIN b c ON a.basket = c.basket JOIN hi ON hi.x = a.parent AND hi.y = c.parent GROUP BY 1 HAVING count(*) >= (SELECT greatest(2, n // 3000) FROM n)""")
def deepen_pairs(spark, sf_dir):
    li, p = fx.table(spark, sf_dir, "lineitem"), fx.table(spark, sf_dir, "part")
    n, name = fx.table(spark, sf_dir, "orders").count(), F.concat_ws(" ", "p_type", "p_name")
    baskets = li.join(p, li["l_partkey"] == p["p_partkey"]).select(F.col("l_orderkey").alias("basket"), name.alias("item"))
    return mining.deepen_sets(baskets, p.select(name.alias("item"), F.col("p_type").alias("parent")).distinct(), max(2, n // 50), max(2, n // 3000))


@query(f"""SELECT faded, loc, CAST(count(*) AS BIGINT) n_items FROM (SELECT v.tag, old faded, CASE WHEN old THEN {_zone(2)} ELSE v.loc END loc, CASE WHEN old AND lag({_zone(2)}) OVER (PARTITION BY v.tag ORDER BY t_in) = {_zone(2)} THEN 0 ELSE 1 END keep
FROM {SYNTH_SHARED} v JOIN nation ON n_name = v.loc JOIN (SELECT tag, max(t_in) < 8000 old FROM {SYNTH_SHARED} w GROUP BY 1) o ON o.tag = v.tag) x WHERE keep = 1 GROUP BY 1, 2""")
def faded_cuboid(spark, sf_dir):
    """Paths that ended early are kept by zone and day, by roll-up of their part of the cuboid; the others as they are."""
    old, rest = growth.fade_cuboid(_synth(spark, sf_dir, True), F.col("t_in") < 8000, measures.Lift(_step_places_down(spark, sf_dir), lambda t: F.floor(t / 1440)))
    items = lambda c, faded: c.nodes.groupBy("loc").agg(F.sum("n_items").alias("n_items")).select(F.lit(faded).alias("faded"), "loc", "n_items")
    return items(old, True).unionByName(items(rest, False))


_HOLES = "(SELECT user_id tag, CASE WHEN event_id % 17 = 0 THEN NULL ELSE event_type END loc, ts, event_id FROM events)"


@query(f"SELECT tag, loc, min(ts) t_in, max(ts) t_out, count(*) n_reads FROM (SELECT *, sum(ch) OVER (PARTITION BY tag ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) run FROM (SELECT *, CASE WHEN row_number() OVER w > 1 AND lag(loc) OVER w IS NOT DISTINCT FROM loc THEN 0 ELSE 1 END ch FROM {_HOLES} r WINDOW w AS (PARTITION BY tag ORDER BY ts, event_id)) a) b GROUP BY tag, loc, run")
def cleanse_null_places(spark, sf_dir):
    """A reading without a place is a place of its own."""
    e = fx.table(spark, sf_dir, "events").select(F.col("user_id").alias("tag"), F.when(F.col("event_id") % 17 != 0, F.col("event_type")).alias("loc"), "ts", "event_id")
    return cleanse.visits(e, tie=("event_id",))


# --- SQL surface and further operators


@query(f"SELECT CAST(count(*) AS BIGINT) n FROM (SELECT a.tag, a.t_in, b.t_in e FROM {CONV} a JOIN {CONV} b ON a.tag = b.tag AND a.t_in < b.t_in WHERE a.loc = 'system' AND b.loc = 'assistant') x")
def path_select_udtf(spark, sf_dir):
    from .functions import tables

    tables.register(spark)
    v = fx.conversation_visits(spark, sf_dir)
    v.groupBy("tag").agg(F.transform(F.sort_array(F.collect_list(F.struct("t_in", "loc"))), lambda x: x["loc"]).alias("path")).createOrReplaceTempView("_conversation_paths")
    return spark.sql("SELECT count(*) n FROM _conversation_paths, LATERAL path_select(path, 'system>assistant')")


@query(f"SELECT loc, CAST(count(*) AS BIGINT) n_items FROM {CONV} v GROUP BY 1")
def cuboid_views(spark, sf_dir):
    warehouse.register_views(_conv(spark, sf_dir), "conv")
    return spark.sql("SELECT loc, sum(n_items) n_items FROM conv_stays GROUP BY loc")


@query(f"SELECT loc, round(quantile_cont(n_reads, 0.5), 6) median, max_by(tag, n_reads * 1000000 - tag) most_read, round(sum(n_reads * tag) / sum(n_reads), 6) weighted FROM {EVENT_VISITS} v GROUP BY 1")
def place_statistics(spark, sf_dir):
    v = _event_visits(spark, sf_dir)
    return v.groupBy("loc").agg(F.round(F.percentile("n_reads", 0.5), 6).alias("median"), F.max_by("tag", F.col("n_reads") * 1000000 - F.col("tag")).alias("most_read"), F.round(F.sum(F.col("n_reads") * F.col("tag")) / F.sum("n_reads"), 6).alias("weighted"))


@query("SELECT CAST(user_id % 10 AS BIGINT) bucket, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1")
def pivot_places(spark, sf_dir):
    e = fx.table(spark, sf_dir, "events").select((F.col("user_id") % 10).cast("long").alias("bucket"), "event_type")
    return e.groupBy("bucket").pivot("event_type", ["click", "purchase", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query(f"SELECT tag, t_in, ntile(4) OVER (PARTITION BY tag ORDER BY t_in) quart, round(avg(n_reads) OVER (PARTITION BY tag ORDER BY t_in ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 6) mean5, count(*) OVER (PARTITION BY tag ORDER BY epoch_us(t_in) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) last_day FROM {EVENT_VISITS} v")
def more_frames(spark, sf_dir):
    w = Window.partitionBy("tag")
    us = F.unix_micros(F.col("t_in").cast("timestamp"))
    return _event_visits(spark, sf_dir).select("tag", "t_in", F.ntile(4).over(w.orderBy("t_in")).alias("quart"), F.round(F.avg("n_reads").over(w.orderBy("t_in").rowsBetween(-4, 0)), 6).alias("mean5"), F.count(F.lit(1)).over(w.orderBy(us).rangeBetween(-86_400_000_000, 0)).alias("last_day"))


@query("SELECT r_name, p_type, n FROM (SELECT *, row_number() OVER (PARTITION BY r_name ORDER BY n DESC, p_type) k FROM (SELECT r_name, p_type, count(*) n FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2) a) b WHERE k <= 3")
def topk_types_by_region(spark, sf_dir):
    p = fx.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("tag"), "p_type")
    n = fx.part_readings(spark, sf_dir).join(p, "tag").groupBy(F.col("region").alias("r_name"), "p_type").agg(F.count(F.lit(1)).alias("n"))
    k = F.row_number().over(Window.partitionBy("r_name").orderBy(F.desc("n"), "p_type"))
    return n.withColumn("k", k).where("k <= 3").drop("k")


@query(f"(SELECT loc, t_in FROM {CONV} a WHERE tag % 2 = 0) INTERSECT ALL (SELECT loc, t_in FROM {CONV} b WHERE tag % 2 = 1)")
def intersect_all(spark, sf_dir):
    v = fx.conversation_visits(spark, sf_dir)
    return v.where("tag % 2 = 0").select("loc", "t_in").intersectAll(v.where("tag % 2 = 1").select("loc", "t_in"))


@query(f"SELECT format, count(*) n, CAST(sum(t_out) AS BIGINT) s FROM {CONV} v, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) f(format) GROUP BY 1")
def format_round_trips(spark, sf_dir):
    from uuid import uuid4

    from .plans.staging import shared_folder

    v, out = fx.conversation_visits(spark, sf_dir), None
    for f in ("csv", "json", "orc", "parquet"):
        path = f"{shared_folder(spark)}/trip-{uuid4().hex}"
        v.write.partitionBy("loc").format(f).save(path)
        one = spark.read.schema(v.schema).format(f).load(path).agg(F.count(F.lit(1)).alias("n"), F.sum("t_out").alias("s")).withColumn("format", F.lit(f))
        out = one if out is None else out.unionByName(one)
    return out


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations that go from the system's turn to the assistant's: bundle pairs."""
    return pathquery.select(_conv(spark, sf_dir), PathQuery([Stage("system"), Stage("assistant")]))
