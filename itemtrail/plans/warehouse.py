"""A kept store of path cuboids by level: what is written once answers all later queries."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..functions import labels as L
from ..operators.cuboid import PathCuboid
from .lattice import Lattice, Level
from .staging import bytes_of, drop, remove

PARTS = ("nodes", "tag_leaf", "info", "facts")


class Warehouse:
    """Cuboids as Parquet below ``path``, a folder a level, with a catalogue of their rows and bytes.

    Nodes are written in label order, so files hold label ranges and prefix tests prune them.
    """

    def __init__(self, spark: SparkSession, path: str, floor: Level = Level()):
        self.spark, self.path, self.lattice = spark, path, Lattice(floor)

    def folder(self, level: Level) -> str:
        return f"{self.path}/level={level.name}"

    def save(self, level: Level, c: PathCuboid) -> PathCuboid:
        at = self.folder(level)
        from pyspark.sql import functions as F

        c.nodes.repartitionByRange(L.sort_key(F.col("gid"))).sortWithinPartitions(L.sort_key(F.col("gid"))).write.mode("overwrite").parquet(f"{at}/nodes")
        for part in PARTS[1:]:
            df = getattr(c, part)
            if df is not None:
                df.write.mode("overwrite").parquet(f"{at}/{part}")
        kept = self.load(level, [p for p in PARTS if getattr(c, p) is not None])
        self.lattice.add(level, kept.nodes.count(), kept)
        return kept

    def load(self, level: Level, parts: list[str]) -> PathCuboid:
        got = {p: self.spark.read.parquet(f"{self.folder(level)}/{p}") for p in parts}
        return PathCuboid(got["nodes"], got["tag_leaf"], got.get("info"), got.get("facts"))

    def at(self, level: Level, roll: Callable[[PathCuboid, Level, Level], PathCuboid]) -> PathCuboid:
        """The cuboid of a level: kept, or rolled up from the nearest kept one below it and kept from now on."""
        if level in self.lattice.cuboids:
            return self.lattice.cuboids[level]
        source = self.lattice.source_for(level)
        return self.save(level, roll(self.lattice.cuboids[source], source, level))

    def raise_floor(self, level: Level) -> list[Level]:
        """Delete every cuboid that is not at or above the level."""
        gone = self.lattice.raise_floor(level)
        for x in gone:
            remove(self.spark, self.folder(x))
        return gone

    def catalogue(self) -> DataFrame:
        """level, n_nodes, n_bytes of what is kept."""
        rows = [(x.name, n, bytes_of(self.spark, self.folder(x))) for x, n in sorted(self.lattice.sizes.items())]
        return self.spark.createDataFrame(rows, "level string, n_nodes long, n_bytes long")


def kept(spark: SparkSession, name: str, *key, make: Callable[[], PathCuboid]) -> PathCuboid:
    """A cuboid built once a session, its tables staged in the shared folder, and read by every later query."""
    store = spark.sparkContext.__dict__.setdefault("_itemtrail_kept", {})
    if (name, *key) not in store:
        store[name, *key] = make()
    return store[name, *key]


def release(spark: SparkSession, name: str, *key) -> None:
    """Forget a kept cuboid that no other query reads, with its files."""
    c = spark.sparkContext.__dict__.get("_itemtrail_kept", {}).pop((name, *key), None)
    if c is not None:
        drop(*[df for df in (c.nodes, c.tag_leaf, c.facts) if hasattr(df, "_staged")])


def register_views(c: PathCuboid, name: str) -> None:
    """The tables of a cuboid as views ``name_stays``, ``name_links``, ``name_nodes``, ``name_items`` for SQL."""
    c.nodes.createOrReplaceTempView(f"{name}_nodes")
    c.stay_gid.createOrReplaceTempView(f"{name}_stays")
    c.links.createOrReplaceTempView(f"{name}_links")
    c.tag_leaf.createOrReplaceTempView(f"{name}_items")
