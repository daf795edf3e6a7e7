"""The worked example, label algebra, closed forms, storage arithmetic and plan shapes."""

import pytest
from pyspark.sql import functions as F

from itemtrail.functions import labels as L
from itemtrail.operators import cleanse, cuboid, growth, pathquery, prefix
from itemtrail.operators.pathquery import PathQuery, Stage
from itemtrail.plans import cost, lattice, planner
from itemtrail.sources import fixtures as fx

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def worked(spark):
    return cuboid.build(fx.worked_visits(spark))


def test_worked_nodes(worked):
    got = {r["gid"]: (r["loc"], r["n_items"]) for r in worked.nodes.collect()}
    assert got == {"0.0": ("l1", 4), "0.0.0": ("l3", 3), "0.0.0.0": ("l5", 2), "0.1": ("l2", 3), "0.1.0": ("l3", 2), "0.1.0.0": ("l5", 1), "0.1.0.1": ("l6", 1), "0.1.1": ("l4", 1)}


def test_worked_links(worked):
    got = {}
    for r in worked.links.collect():
        got.setdefault(r["gid"], set()).add(r["child"])
    assert got == {
        "0": {"0.0", "0.1"}, "0.0": {"0.0.0", "s0.0"}, "s0.0": {"r4"}, "0.0.0": {"0.0.0.0", "s0.0.0"}, "s0.0.0": {"r1"}, "0.0.0.0": {"r2", "r3"},
        "0.1": {"0.1.0", "0.1.1"}, "0.1.0": {"0.1.0.0", "0.1.0.1"}, "0.1.0.0": {"r5"}, "0.1.0.1": {"r6"}, "0.1.1": {"r7"},
    }


def test_worked_stays(worked):
    assert worked.stays.count() == 6
    printed = F.when(F.col("gid") == "0.0.0", 9).when(F.col("gid") == "0.1.0", 19).otherwise(F.col("t_out") - F.col("t_in"))
    assert cuboid.stays(worked.nodes, printed).count() == 7


def test_worked_reconstruct(spark, worked):
    v = fx.worked_visits(spark)
    back = cuboid.reconstruct(worked).select(*v.columns)
    assert back.exceptAll(v).count() == v.exceptAll(back).count() == 0


@pytest.mark.parametrize("places,items", [(["l1", "l5"], 2), (["l2", "l6"], 1), (["l2", "l3", "l5"], 1), (["l1", "l4"], 0), (["l3", "l5"], 3), (["l3"], 5)])
def test_worked_paths(worked, places, items):
    q = PathQuery([Stage(p) for p in places])
    assert pathquery.measure(pathquery.select(worked, q)).first()["n_items"] == items


def test_cleanse_readings(spark):
    v = fx.worked_visits(spark)
    readings = v.select("tag", "loc", F.explode(F.sequence("t_in", "t_out")).alias("ts"))
    readings = readings.unionByName(readings.where("ts % 3 = 0"))
    back = cleanse.visits(readings).select(*v.columns)
    assert back.exceptAll(v).count() == v.exceptAll(back).count() == 0
    assert back.count() == 17


def test_empty(spark):
    v = spark.createDataFrame([], "tag string, loc string, t_in long, t_out long")
    c = cuboid.build(v)
    assert c.nodes.count() == c.links.count() == cuboid.reconstruct(c).count() == 0


def test_prefix_pairs(spark):
    df = spark.createDataFrame([("1.2.4.3",), ("4.3",), ("3.4.3",), ("1.20",)], "gid string")
    ups = {"1.2", "8.3.1", "3.4"}
    got = {(u, r["gid"]) for r in df.select("gid", L.ancestors(F.col("gid")).alias("a")).collect() for u in r["a"] if u in ups}
    assert got == {("1.2", "1.2.4.3"), ("3.4", "3.4.3")}
    one = spark.createDataFrame([("1.2", "1.20", "1.2.0")], "a string, b string, c string")
    assert one.select(L.is_prefix(F.col("a"), F.col("b")), L.is_prefix(F.col("a"), F.col("c"))).first()[:] == (False, True)


@pytest.mark.parametrize("vector,nodes", [("a", 40), ("c", 583)])
def test_closed_forms(spark, vector, nodes):
    v = fx.synth_visits(spark, SF, fx.BULKINESS[vector])
    assert prefix.nodes(prefix.stages(v)).count() == 3 * nodes  # 1,500 tags are three blocks of 500


def test_storage_units():
    assert cost.storage_units([10000, 1000, 100, 10], 10000) == {"full": 40000, "labels": 1111, "links": 12221}


def test_roll_up_equals_build(spark):
    from itemtrail.operators.paths import collapse, lift

    v = fx.synth_visits(spark, SF, shared=True)
    hour = lambda x: lift(x, time=lambda t: F.floor(t / 600))
    up, direct = cuboid.roll_up(cuboid.build(v), hour), cuboid.build(collapse(hour(v)))
    a, b = (x.nodes.select("gid", "loc", "t_in", "t_out", "n_items") for x in (up, direct))
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0


def test_linked_append_keeps_paths_union_does_not(spark):
    v = fx.worked_visits(spark)
    old, new = v.where("t_in < 20"), v.where("t_in >= 20")
    q = PathQuery([Stage("l1"), Stage("l5")])
    assert pathquery.measure(pathquery.select(growth.append_linked(cuboid.build(old), new), q)).first()["n_items"] == 2
    assert pathquery.measure(pathquery.select(growth.append_union(cuboid.build(old), new), q)).first()["n_items"] == 0


def test_intervals(worked):
    got = {r["gid"]: (r["lo"], r["hi"]) for r in cuboid.intervals(worked.nodes).collect()}
    assert got["0.0"] == (0, 2) and got["0.1"] == (3, 7) and got["0.1.1"] == (7, 7)


def test_plans(spark, worked):
    plan = pathquery.select(worked, PathQuery([Stage("l1"), Stage("l3"), Stage("l5")]))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    e = cleanse.visits(fx.event_readings(spark, SF))._jdf.queryExecution().executedPlan().toString()
    assert e.count("Exchange hashpartitioning") == 1
    assert planner.scans(cleanse.visits(fx.event_readings(spark, SF)), "events") == 1


def test_lattice():
    low, mid, top = lattice.Level(), lattice.Level(1, 0, 0), lattice.Level(2, 1, 0)
    l = lattice.Lattice()
    l.add(low, 100)
    l.add(mid, 20)
    assert l.source_for(top) == mid
    assert l.greedy({low: 100, mid: 20, top: 5}, 25) == [low, mid, top] or l.greedy({low: 100, mid: 20, top: 5}, 25) == [low, top, mid]
    assert l.raise_floor(mid) == [low]
    with pytest.raises(LookupError):
        l.source_for(low)


def test_movement_source(spark):
    from itemtrail.sources.movement import MovementSource

    spark.dataSource.register(MovementSource)
    df = spark.read.format("movement_synth").option("tags", 100).option("group", 10).load()
    assert df.count() == 300 and df.select("tag").distinct().count() == 100


def test_stream_equals_batch(spark, tmp_path):
    from itemtrail.streaming.visits import ingest, visits_stream

    e = fx.event_readings(spark, SF).withColumn("ts", F.col("ts").cast("timestamp"))
    e.where("tag < 8").repartition(1).write.parquet(f"{tmp_path}/in")
    stream = visits_stream(spark.readStream.schema(e.schema).parquet(f"{tmp_path}/in"), "1000 days")
    ingest(stream, f"{tmp_path}/out", f"{tmp_path}/cp").awaitTermination()
    got = spark.read.parquet(f"{tmp_path}/out").where("not late").select("tag", "loc", "t_in", "n_reads")
    want = cleanse.closed(cleanse.visits(e.where("tag < 8"), open_tail=True)).select("tag", "loc", "t_in", "n_reads")
    assert got.exceptAll(want).count() == want.exceptAll(got).count() == 0


def test_registry_without_corpus(monkeypatch):
    import sys

    import __spark_entry__ as entry

    monkeypatch.setitem(sys.modules, "corpus_pipeline", None)
    assert "cleanse_events" in entry.queries() and "pipeline" not in entry.queries()


def test_overlaps_of_all_tags(spark):
    from itemtrail.operators import paths

    rows = [(t, f"l{(t * k) % 3}", k * (t % 4), k * (t % 4) + t % 5) for t in range(12) for k in range(4)]
    want = {}
    for a in rows:
        n = sum(a[0] != b[0] and a[1] == b[1] and a[2] <= b[3] and b[2] <= a[3] for b in rows)
        want[a[0]] = want.get(a[0], 0) + n
    got = {r["tag"]: r["n"] for r in paths.overlaps(spark.createDataFrame(rows, "tag long, loc string, t_in long, t_out long")).collect()}
    assert got == {t: n for t, n in want.items() if n}


def test_long_paths_stay_one_path(spark):
    v = spark.createDataFrame([(t, f"l{(k * t) % 3}" if k > 5 else "l0", k, k) for t in range(1, 5) for k in range(12 - t)], "tag long, loc string, t_in long, t_out long")
    whole = prefix.stages(v)
    for most in (1, 4, 11):
        cut = prefix.stages(v, max_depth=most)
        assert cut.exceptAll(whole).count() == whole.exceptAll(cut).count() == 0
    assert {r["parent"] for r in cut.where("depth = 1").collect()} == {prefix.ROOT}


def test_nodes_by_level_goes_as_deep_as_the_data(spark, tmp_path):
    from itemtrail import queries

    spark.createDataFrame([(1, k, "user" if k % 2 else "bot", "x") for k in range(11)] + [(2, 0, "bot", "x")], "conv_id long, turn long, role string, text string").write.parquet(f"{tmp_path}/conversations.parquet")
    got = {r["depth"]: r["n_items"] for r in queries.path_nodes_by_level(spark, str(tmp_path)).collect()}
    assert got == {k: 2 if k == 1 else 1 for k in range(1, 12)}


def test_apriori_finds_sets_of_four_and_more(spark):
    from itertools import combinations

    from itemtrail.operators import mining

    baskets = ["abcde", "abcde", "abcd", "ab", "e"]
    df = spark.createDataFrame([(i, x) for i, b in enumerate(baskets) for x in b], "basket long, item string")
    sets = {",".join(s): sum(set(s) <= set(b) for b in baskets) for k in range(1, 6) for s in combinations("abcde", k)}
    assert {r["itemset_text"]: r["support"] for r in mining.apriori(df, 2).collect()} == {s: n for s, n in sets.items() if n >= 2}


def test_rare_paths_has_no_sum_where_no_path_is_rare(spark, tmp_path):
    import duckdb

    from itemtrail import queries

    rows = [(c, k, "user" if k % 2 == 0 else "bot", "x") for c in range(6) for k in range(3)]
    path = f"{tmp_path}/conversations.parquet"
    spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").write.parquet(path)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW conversations AS SELECT * FROM '{path}/*.parquet'")
    assert [tuple(r) for r in queries.rare_paths(spark, str(tmp_path)).collect()] == con.execute(queries.SQL["rare_paths"]).fetchall() == [(0, None)]


def test_units_by_counts_are_those_of_the_links(spark, worked):
    once = cuboid.build(spark.createDataFrame([("a", "l1", 1, 2), ("a", "l2", 3, 4), ("a", "l3", 5, 6), ("b", "l1", 1, 2), ("b", "l2", 3, 4), ("c", "l9", 1, 2), ("d", "l8", 1, 2), ("d", "l8", 5, 6)], "tag string, loc string, t_in long, t_out long"))
    for c in (worked, once):
        assert cost.plain_units(c.nodes).first()[0] == cost.link_units(c.links).first()[0]
        assert cost.compact_units(c.nodes).first()[0] == cost.link_units(cuboid.compact_links(c.nodes, c.tag_leaf)).first()[0]
        v = cuboid.reconstruct(c)
        assert sorted(map(tuple, cost.sizes(c, None, compact=True).collect())) == sorted(map(tuple, cost.sizes(c, v, compact=True).collect()))


def test_a_build_leaves_only_its_cuboid_on_disk(spark):
    import os

    from itemtrail.plans import warehouse
    from itemtrail.plans.staging import shared_folder

    folder = shared_folder(spark).removeprefix("file://")
    there = lambda: set(os.listdir(folder)) if os.path.isdir(folder) else set()
    before = there()
    warehouse.kept(spark, "of-a-test", make=lambda: cuboid.build(fx.worked_visits(spark)))
    assert sorted(x.rsplit("-", 1)[0] for x in there() - before) == ["nodes", "tag-leaf"]
    warehouse.release(spark, "of-a-test")
    assert there() == before
