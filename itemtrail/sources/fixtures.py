"""Item movements read from the given tables, and generated ones; all declarative, all of any size."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BULKINESS = {"a": (500, 230, 125, 63, 31), "b": (500, 250, 83, 27, 9), "c": (500, 150, 40, 8, 1), "d": (200, 40, 8, 1, 1), "e": (100, 10, 1, 1, 1)}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def worked_visits(spark: SparkSession) -> DataFrame:
    """Seven tags whose paths show sharing, stopping and meeting; expected results are in the tests."""
    rows = {
        "r1": [("l1", 1, 10), ("l3", 20, 30)], "r2": [("l1", 1, 10), ("l3", 20, 30), ("l5", 40, 60)], "r3": [("l1", 1, 10), ("l3", 20, 30), ("l5", 40, 60)], "r4": [("l1", 1, 10)],
        "r5": [("l2", 1, 8), ("l3", 20, 30), ("l5", 40, 60)], "r6": [("l2", 1, 8), ("l3", 20, 30), ("l6", 35, 50)], "r7": [("l2", 1, 8), ("l4", 10, 20)],
    }
    return spark.createDataFrame([(tag, *v) for tag, vs in rows.items() for v in vs], "tag string, loc string, t_in long, t_out long")


def event_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select(F.col("user_id").alias("tag"), F.col("event_type").alias("loc"), "ts")


def conversation_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations")
    return c.select(F.col("conv_id").cast("long").alias("tag"), F.col("role").alias("loc"), F.col("turn").cast("long").alias("t_in"), F.col("turn").cast("long").alias("t_out"))


def supplier_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, n, r = (table(spark, sf_dir, x) for x in ("supplier", "nation", "region"))
    n = n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"])
    return s.join(F.broadcast(n), s["s_nationkey"] == n["n_nationkey"]).select("s_suppkey", "n_name", "r_name")


def part_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts seen at supplier nations: tag, loc, ts, region, returned and the line that breaks ties."""
    li = table(spark, sf_dir, "lineitem")
    places = supplier_places(spark, sf_dir)
    j = li.join(places, li["l_suppkey"] == places["s_suppkey"])
    return j.select(F.col("l_partkey").alias("tag"), F.col("n_name").alias("loc"), F.col("l_shipdate").alias("ts"), F.col("r_name").alias("region"), (F.col("l_returnflag") == "R").alias("returned"), "l_orderkey", "l_linenumber")


def order_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders: the customer's place at the order date, then supplier places of later lines."""
    o, c, li = (table(spark, sf_dir, x) for x in ("orders", "customer", "lineitem"))
    n, r = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    n = n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"])
    start = o.join(c, o["o_custkey"] == c["c_custkey"]).join(F.broadcast(n), F.col("c_nationkey") == n["n_nationkey"])
    start = start.select(F.col("o_orderkey").alias("tag"), F.col("n_name").alias("loc"), F.col("r_name").alias("region"), F.col("o_orderdate").alias("ts"), F.lit(0).alias("kind"))
    places = supplier_places(spark, sf_dir)
    later = li.join(o, li["l_orderkey"] == o["o_orderkey"]).where(F.col("l_shipdate") >= F.col("o_orderdate")).join(places, F.col("l_suppkey") == places["s_suppkey"])
    return start.unionByName(later.select(F.col("o_orderkey").alias("tag"), F.col("n_name").alias("loc"), F.col("r_name").alias("region"), F.col("l_shipdate").alias("ts"), F.lit(1).alias("kind")))


def order_region_visits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order journeys at (region, year), adjacent stages at one region collapsed; times are years."""
    from ..operators.paths import collapse

    r = order_readings(spark, sf_dir).select("tag", F.col("region").alias("loc"), F.year("ts").cast("long").alias("t_in"), F.year("ts").cast("long").alias("t_out"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"), "kind")
    return collapse(r, tie=("at", "kind", "loc")).select("tag", "loc", "t_in", "t_out")


def order_info(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    return o.join(c, o["o_custkey"] == c["c_custkey"]).select(F.col("o_orderkey").alias("tag"), "c_mktsegment", "o_orderpriority", "o_orderstatus")


def synth_visits(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = BULKINESS["c"], shared: bool = False, reps: int = 1) -> DataFrame:
    """Movement trees driven by orders: nested groups of the given sizes, five stages each.

    shared=False: every node has its own interval; shared=True: siblings differ but many bundles
    share a stay.  reps multiplies the tags.
    """
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("tag"))
    if reps > 1:
        n = o.count()
        o = o.crossJoin(F.broadcast(spark.range(reps))).select((F.col("tag") + F.col("id") * n).alias("tag"))  # reps is a small parameter
    nation = table(spark, sf_dir, "nation").select("n_nationkey", F.col("n_name").alias("loc"))
    s = o.select("tag", F.expr(f"tag div {sizes[0]}").alias("g"), F.expr(f"tag % {sizes[0]}").alias("r"), F.lit(0).cast("long").alias("u"), F.lit(0).cast("long").alias("c"))
    stages = []
    for j in range(1, 6):
        if j > 1:
            per, kids = sizes[j - 1], -(-sizes[j - 2] // sizes[j - 1])
            done = [f"s{k}" for k in range(1, j)]
            s = s.select("tag", "g", F.expr(f"r div {per}").alias("c"), F.expr(f"r % {per}").alias("r"), "u", *done).withColumn("u", F.col("u") * (kids if j > 2 else 1) + F.col("c"))
        x = "c" if shared else "u"
        t = F.col("g") * 60 + (j - 1) * 1440 + F.col(x) if shared else F.col("g") * 1000 + (j - 1) * 2000 + F.col(x)
        stages.append(F.struct(((F.lit(j - 1)) + 5 * ((F.col("g") + F.col(x)) % 5)).alias("place"), t.alias("t_in"), (t + 600 + 30 * ((F.col("g") + F.col(x)) % 4)).alias("t_out")))
        s = s.withColumn(f"s{j}", stages[-1])
    rows = s.select("tag", F.explode(F.array(*[F.col(f"s{j}") for j in range(1, 6)])).alias("s")).select("tag", "s.*")
    return rows.join(F.broadcast(nation), rows["place"] == nation["n_nationkey"]).select("tag", "loc", "t_in", "t_out")


def synth_sql(sizes: tuple[int, ...] = BULKINESS["c"], shared: bool = False) -> str:
    """The same visits in SQL, as a query of tag, loc, t_in, t_out."""
    steps = [f"s1 AS (SELECT CAST(o_orderkey AS BIGINT) tag, CAST(o_orderkey AS BIGINT) // {sizes[0]} g, CAST(o_orderkey AS BIGINT) % {sizes[0]} r, 0::BIGINT u, 0::BIGINT c FROM orders)"]
    for j in range(2, 6):
        kids = -(-sizes[j - 2] // sizes[j - 1]) if j > 2 else 1
        steps.append(f"s{j} AS (SELECT tag, g, r % {sizes[j - 1]} r, u * {kids} + r // {sizes[j - 1]} u, r // {sizes[j - 1]} c FROM s{j - 1})")
    x = "c" if shared else "u"
    t = f"g * 60 + (j - 1) * 1440 + {x}" if shared else f"g * 1000 + (j - 1) * 2000 + {x}"
    union = " UNION ALL ".join(f"SELECT tag, g, {x}, {j} j FROM s{j}" for j in range(1, 6))
    return f"(WITH {', '.join(steps)}, v AS ({union}) SELECT tag, n_name loc, {t} t_in, {t} + 600 + 30 * ((g + {x}) % 4) t_out FROM v JOIN nation ON n_nationkey = (j - 1) + 5 * ((g + {x}) % 5))"


def synth_info(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = BULKINESS["c"]) -> DataFrame:
    """Each block of tags is one product."""
    n = min(1000, table(spark, sf_dir, "part").count())
    return table(spark, sf_dir, "orders").select(F.col("o_orderkey").cast("long").alias("tag"), F.expr(f"(o_orderkey div {sizes[0]}) % {n}").cast("long").alias("product"))
