"""Exact dedup by an extendible-hash index on shared files, in DataFrame operations only.

* Pages: one small row a document (id, 64-bit key, SHA-256), written to the shared folder; texts
  are never shuffled as a whole.
* Entries: pages collapsed map-side to one row for each key and digest, so a group of copies,
  however large, is one entry.
* Directory: a bucket is named by leading bits of the keys it holds.  All start with as many bits as the
  number of entries asks for; a bucket that overflows is doubled into two by its next bit, as often as
  it takes, also past the depth of the others.  Names and depths are a table, never on the driver.
* Owner tasks: each owns a range of keys, hence whole buckets; it sorts them, chains the entries of
  equal keys, and writes its bucket file to the shared folder.
* Bytes: the rows whose key has a chain of more than one row are grouped by key and text, which compares
  the bytes themselves; partial aggregation collapses the copies before the shuffle.  Each link of
  a chain takes its size and its staying row from there, the sole row of a key from the entry itself,
  and every document looks its answer up in the bucket files.

Defined cases: a null text equals the empty one; of equal texts the row with the largest doc_id
stays (repeated rows of that same id are one document and all marked kept); a null doc_id is
smaller than any other; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import documents, stage

#: Entries that a bucket holds, and bits of a key: a chain of one key cannot be split further.
CAPACITY, KEY_BITS = 2048, 64
#: Keys of eight bytes that may be broadcast; beyond, the semi-join is a shuffle.
BROADCAST_KEYS = 1_000_000


def _leading(key: str, bits: int) -> Column:
    return F.shiftrightunsigned(key, KEY_BITS - bits) if bits else F.lit(0).cast("long")


def directory(keys: DataFrame, capacity: int = CAPACITY) -> tuple[DataFrame, int, int]:
    """bucket, depth of all buckets, and the least and greatest depth; keys: the entries' keys."""
    n = keys.count()
    depth = 0
    while n > capacity << depth:
        depth += 1
    least, left, out = depth, keys, None
    while True:
        cells = stage(left.groupBy(_leading("key", depth).alias("bucket")).agg(F.count(F.lit(1)).alias("n")), "cells")
        full = cells.where(F.col("n") > capacity) if depth < KEY_BITS else cells.where("false")
        done = (cells.join(full, "bucket", "left_anti") if depth < KEY_BITS else cells).select("bucket", F.lit(depth).alias("depth"))
        out = done if out is None else out.unionByName(done)
        if full.isEmpty():
            return out, least, depth
        left = left.join(full.select("bucket"), _leading("key", depth) == F.col("bucket"), "left_semi")
        depth += 1


def build_index(docs: DataFrame, capacity: int = CAPACITY) -> tuple[DataFrame, DataFrame]:
    """pages (doc_id, key, sha) and the bucket files: bucket, depth, key, sha, n, top, chain, key_rows."""
    text = documents(docs)
    pages = stage(text.select("doc_id", F.xxhash64("text").alias("key"), F.unhex(F.sha2("text", 256)).alias("sha")), "pages")
    entries = stage(pages.groupBy("key", "sha").agg(F.count(F.lit(1)).alias("n"), F.max("doc_id").alias("top")), "entries")
    buckets, least, greatest = directory(entries.select("key"), capacity)
    owned = None
    for depth in range(least, greatest + 1):  # one or two, as keys are hashes
        own = entries.withColumn("bucket", _leading("key", depth)).join(buckets.where(F.col("depth") == depth), "bucket")
        owned = own if owned is None else owned.unionByName(own)
    # key ranges in bucket order: an owner has whole chains, sorts once, and its file follows the buckets
    owned = owned.repartitionByRange("key").sortWithinPartitions("key", "sha")
    own = Window.partitionBy("key")
    chained = owned.select("bucket", "depth", "key", "sha", "n", "top", F.row_number().over(own.orderBy("sha")).alias("chain"), F.sum("n").over(own).alias("key_rows"))
    return pages, stage(chained, "buckets")


def exact_groups(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row a document: doc_id, keep_id, group_size, kept, text_sha256."""
    pages, files = build_index(docs, capacity)
    shared = stage(files.where("key_rows > 1 and chain = 1").select("key"), "shared-keys")
    if shared.count() <= BROADCAST_KEYS:
        shared = F.broadcast(shared)
    text = documents(docs).withColumn("key", F.xxhash64("text"))
    equal = (
        text.join(shared, "key", "left_semi")
        .groupBy("key", "text").agg(F.count(F.lit(1)).alias("same"), F.max("doc_id").alias("best"))
        .select("key", F.unhex(F.sha2("text", 256)).alias("sha"), "same", "best")
    )
    chains = files.where("key_rows > 1").join(equal, ["key", "sha"]).select("key", "sha", F.col("same").alias("n"), F.col("best").alias("top"))
    # a row alone with its key is its own answer, so only chains are looked up
    found = pages.join(chains, ["key", "sha"], "left")
    keep = F.coalesce(F.col("top"), F.col("doc_id"))
    return found.select(
        "doc_id",
        keep.alias("keep_id"),
        F.coalesce(F.col("n"), F.lit(1)).cast("long").alias("group_size"),
        F.col("doc_id").eqNullSafe(keep).alias("kept"),
        F.lower(F.hex("sha")).alias("text_sha256"),
    )


def drop_copies(docs: DataFrame) -> DataFrame:
    """The documents that stay, all columns as they were."""
    of = f"kept_{uuid.uuid4().hex}"
    kept = exact_groups(docs).where("kept").select(F.col("doc_id").alias(of)).distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept[of]), "left_semi")


ORACLE_SQL = """
SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))
"""
