"""SimHash near-dedup by a self-join of binary tries over fingerprints.

Distinct fingerprints only: copies of a text share one.  With at most ``d`` differing bits, of
``m`` blocks of bits some ``m - d`` agree, so a fingerprint goes to one trie for each choice of
``m - d`` blocks (key: these blocks), and m is picked from the number of fingerprints so that tries
stay small.  Each trie, a sorted array of fingerprints whose nodes are ranges, is joined with
itself: node pairs are walked together, the differing bits of their prefixes accumulate, a pair
over the budget is pruned with all below it, and so is a pair whose leaves are known to be linked.
A hot trie is dealt again by its remaining bits: of ``PARTS`` parts of them at least ``PARTS - d`` agree,
so each choice of that many is a smaller trie; and again, until no group is hot, which ends as the
distinct fingerprints that agree in all but a few bits are few.
A task returns links that span its components, never all pairs; components are then joined
by alternating stars.  The result equals that of comparing all pairs.

Defined cases: null or empty text has fingerprint zero and is linked like any other; fewer words
than a shingle make one shingle of all; repeated rows have one fingerprint; an empty table gives an
empty result; a row without an id is the smallest of its component; extra columns are ignored.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import _parse_datatype_string

from .common import documents, map_rows, stage
from .components import components
from .suffix_tree import mix

SHINGLE, SEED, MAX_BITS = 4, 42, 4
HOT, PARTS = 8192, 6
#: Hot groups, rows of four numbers, that may be broadcast.
BROADCAST_GROUPS = 200_000
_FRONTIER = 1 << 16


def fingerprint(raw: bytes, width: int = SHINGLE) -> int:
    """64 bits of a text in UTF-8, each set if over half of its shingles' hashes have it."""
    words = raw.lower().split()  # bytes: only A-Z is lowered, only space and 9 to 13 split
    if not words:
        return 0
    rows = [words] if len(words) < width else zip(*(words[k:] for k in range(width)), strict=False)
    digest, join = xxhash.xxh64_intdigest, b" ".join
    n, ones = max(1, len(words) - width + 1), np.zeros(64, np.int64)
    hashes = np.fromiter((digest(join(r), SEED) for r in rows), np.uint64, n)
    for at in range(0, n, 1 << 16):
        ones += np.unpackbits(hashes[at : at + (1 << 16)].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n).tobytes(), "big")


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, width: int = SHINGLE) -> DataFrame:
    """doc_id, fp (the fingerprint as a signed long)."""

    def each():
        return lambda columns: {"doc_id": columns[0], "fp": [signed(fingerprint(t, width)) for t in columns[1]]}

    return map_rows(documents(docs), each, "doc_id long, fp long")


def blocks_for(n: int, budget: int = MAX_BITS) -> list[list[int]]:
    """Bits of each trie, its key bits first: more blocks, so longer keys, the more fingerprints."""
    m = next((m for m in range(budget + 1, budget + 5) if 64 * (m - budget) / m + 6 >= np.log2(max(n, 1))), budget + 4)
    edges = [round(64 * k / m) for k in range(m + 1)]
    blocks = [list(range(a, b)) for a, b in zip(edges, edges[1:], strict=False)]
    out = []
    for own in combinations(range(m), m - budget):
        key = [b for k in own for b in blocks[k]]
        out.append((key, key + [b for k in range(m) if k not in own for b in blocks[k]]))
    return out


def permute(fps: np.ndarray, order: list[int]) -> np.ndarray:
    """Bits in another order; bit 0 is the highest.  Runs of neighbouring bits move at once."""
    out, at = np.zeros(len(fps), np.uint64), 0
    while at < 64:
        run = 1
        while at + run < 64 and order[at + run] == order[at] + run:
            run += 1
        part = (fps << np.uint64(order[at])) >> np.uint64(64 - run)
        out |= part << np.uint64(64 - at - run)
        at += run
    return out


def restore(keys: np.ndarray, order: list[int]) -> np.ndarray:
    back = [0] * 64
    for k, b in enumerate(order):
        back[b] = k
    return permute(keys, back)


def _prefix_bits(x: np.ndarray) -> np.ndarray:
    """Leading zeros of each 64-bit number."""
    x = x.copy()
    for s in (1, 2, 4, 8, 16, 32):
        x |= x >> np.uint64(s)
    return 64 - np.bitwise_count(x).astype(np.int64)


class Labels:
    """Union-find over array places; runs of equal labels tell whether a range is one component."""

    def __init__(self, n: int):
        self.of = np.arange(n)
        self.run_end = np.arange(1, n + 1)

    def unite(self, a: np.ndarray, b: np.ndarray) -> None:
        of = self.of
        while True:
            x, y = of[a], of[b]
            apart = x != y
            if not apart.any():
                break
            a, b, x, y = a[apart], b[apart], x[apart], y[apart]
            parent = np.arange(len(of))
            np.minimum.at(parent, np.maximum(x, y), np.minimum(x, y))
            while True:
                up = parent[parent]
                if (up == parent).all():
                    break
                parent = up
            of = parent[of]
        self.of = of
        n = len(of)
        change = np.flatnonzero(np.append(of[1:] != of[:-1], True)) + 1
        self.run_end = change[np.searchsorted(change, np.arange(n), side="right")]

    def one(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        return self.run_end[lo] >= hi


def join_tries(keys: np.ndarray, starts: list[tuple[int, int, int, int]], budget: int = MAX_BITS) -> np.ndarray:
    """Component label (a place) of each key, joined where two differ in at most ``budget`` bits.

    keys: sorted distinct unsigned 64-bit numbers.  starts: pairs of ranges to join.
    """
    labels = Labels(len(keys))
    stack = [np.array(starts, np.int64).reshape(-1, 4)]
    while stack:
        block = stack.pop()
        if len(block) > _FRONTIER:
            stack.append(block[_FRONTIER:])
            block = block[:_FRONTIER]
        a, ae, b, be = block.T
        same = (a == b) & (ae == be)
        # depth of a node: bits that all of its keys share
        da, db = _prefix_bits(keys[a] ^ keys[ae - 1]), _prefix_bits(keys[b] ^ keys[be - 1])
        depth = np.minimum(da, db)
        x = keys[a] ^ keys[b]
        shift = (64 - depth).astype(np.uint64)
        err = np.bitwise_count(np.where(depth > 0, x >> np.minimum(shift, np.uint64(63)) >> (shift - np.minimum(shift, np.uint64(63))), 0))
        live = (err <= budget) & ~(same & (ae - a == 1))
        live &= ~(labels.one(a, ae) & labels.one(b, be) & (labels.of[a] == labels.of[b]))
        leaf = live & (ae - a == 1) & (be - b == 1)
        if leaf.any():
            labels.unite(a[leaf], b[leaf])
        go = live & ~leaf
        if not go.any():
            continue
        a, ae, b, be, da, db, same = (v[go] for v in (a, ae, b, be, da, db, same))
        open_a = same | (da <= db) & (ae - a > 1) | (be - b == 1)  # the shallower node opens
        lo, hi, d = np.where(open_a, a, b), np.where(open_a, ae, be), np.where(open_a, da, db)
        bit = np.uint64(1) << (63 - d).astype(np.uint64)
        mid = np.searchsorted(keys, (keys[hi - 1] & ~(bit - np.uint64(1))) | bit)
        mid = np.minimum(np.maximum(mid, lo + 1), hi - 1)
        s, oa, ob = same, open_a & ~same, ~open_a
        cross = np.stack([a[s], mid[s], mid[s], ae[s]], 1)
        inner = np.concatenate([np.stack([a[s], mid[s], a[s], mid[s]], 1), np.stack([mid[s], ae[s], mid[s], ae[s]], 1)])
        other = np.concatenate([
            np.stack([a[oa], mid[oa], b[oa], be[oa]], 1), np.stack([mid[oa], ae[oa], b[oa], be[oa]], 1),
            np.stack([a[ob], ae[ob], b[ob], mid[ob]], 1), np.stack([a[ob], ae[ob], mid[ob], be[ob]], 1),
        ])
        # nodes with themselves first: what they link lets cross pairs be pruned
        stack += [x for x in (cross, other, inner) if len(x)]
    return labels.of


def parts_of(order: list[int], fixed: int, path: int, budget: int) -> tuple[list[list[int]], list[tuple[int, ...]]]:
    """The parts of the bits that a group's path leaves open, and the choices of parts that may agree."""
    own = list(combinations(range(PARTS), PARTS - budget))
    rest, steps = order[fixed:], []
    while path:
        steps.append(path % 32 - 1)
        path //= 32
    cut = lambda bits: [bits[len(bits) * k // PARTS : len(bits) * (k + 1) // PARTS] for k in range(PARTS)]
    for c in reversed(steps):
        parts = cut(rest)
        rest = [b for k in range(PARTS) if k not in own[c] for b in parts[k]]
    return cut(rest), own


def bits_at(fps: np.ndarray, bits: list[int]) -> np.ndarray:
    out = np.zeros(len(fps), np.uint64)
    for b in bits:
        out = out << np.uint64(1) | fps >> np.uint64(63 - b) & np.uint64(1)
    return out


def links(distinct: DataFrame, n: int, budget: int = MAX_BITS, hot: int = HOT) -> DataFrame:
    """Edges u, v between fingerprints that span the components of each trie."""
    tries = blocks_for(n, budget)
    spread = F.explode(F.array(*[F.struct(F.lit(t).alias("t"), _key(F.col("fp"), key).alias("key")) for t, (key, _) in enumerate(tries)]))
    # p: the parts chosen on the way, as digits; q: hash of the bits there
    groups = distinct.select("fp", spread.alias("r")).select("fp", "r.t", "r.key", F.lit(0).cast("long").alias("p"), F.lit(0).cast("long").alias("q"))
    orders, place = [o for _, o in tries], ["t", "key", "p", "q"]
    dealt = to_arrow_schema(_parse_datatype_string("fp long, t int, key long, p long, q long"))

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fp, t, key, p, q = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            for i, path in np.unique(np.stack([t.astype(np.int64), p]), axis=1).T.tolist():
                own = np.flatnonzero((t == i) & (p == path))
                parts, choices = parts_of(orders[i], len(tries[i][0]), path, budget)
                fps = fp[own].astype(np.int64).view(np.uint64)
                for c, choice in enumerate(choices):
                    at = bits_at(fps, [b for k in choice for b in parts[k]])
                    sub = mix(at.view(np.int64), q[own].astype(np.int64).view(np.uint64)).view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(x, y.type) for x, y in zip((fp[own], t[own], key[own], np.full(len(own), path * 32 + c + 1), sub), dealt, strict=True)], schema=dealt)

    cold = None
    while n > hot:
        sizes = stage(groups.groupBy(*place).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot).select(*place), "hot-tries")
        some = sizes.count()
        if not some:
            break
        sizes = F.broadcast(sizes) if some <= BROADCAST_GROUPS else sizes
        rest = groups.join(sizes, place, "left_anti").select("fp", *place)
        cold = rest if cold is None else cold.unionByName(rest)
        again = groups.join(sizes, place, "left_semi").select("fp", *place).mapInArrow(deal, "fp long, t int, key long, p long, q long")
        groups = stage(again, "dealt-tries")
    groups = groups if cold is None else cold.unionByName(groups)
    found = to_arrow_schema(_parse_datatype_string("u long, v long"))

    def solve(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for batch in batches:
            if not batch.num_rows:
                continue
            last = lambda b: [b.column(k)[b.num_rows - 1].as_py() for k in range(1, 5)]
            # groups come sorted, so all but the last group of what is held are whole
            if held >= 200_000 and last(batch) != last(parts[-1]):
                before = last(parts[-1])
                cut = int(np.logical_and.reduce([batch.column(k + 1).to_numpy() == x for k, x in enumerate(before)]).sum())
                yield from solve_table(pa.Table.from_batches([*parts, batch.slice(0, cut)]).combine_chunks())
                parts, held = [batch.slice(cut)], batch.num_rows - cut
            else:
                parts.append(batch)
                held += batch.num_rows
        if held:
            yield from solve_table(pa.Table.from_batches(parts).combine_chunks())

    def solve_table(table: pa.Table) -> Iterator[pa.RecordBatch]:
        fp = table.column("fp").to_numpy().astype(np.int64).view(np.uint64)
        ids = np.stack([table.column(c).to_numpy().astype(np.int64) for c in place], 1)
        for t in np.unique(ids[:, 0]):
            own = np.flatnonzero(ids[:, 0] == t)
            group = ids[own]
            ends = np.append(np.flatnonzero((group[1:] != group[:-1]).any(1)) + 1, len(own))
            begin = np.append(0, ends[:-1])
            plain = group[begin, 2] == 0
            keys = permute(fp[own], orders[t])
            if plain.any():
                # all whole groups at once: a group is a range of the sorted keys
                use = np.repeat(plain & (ends - begin > 1), ends - begin)
                mine = np.sort(keys[use])
                high = np.uint64(64 - len(tries[t][0]))
                top = mine >> high
                e = np.append(np.flatnonzero(top[1:] != top[:-1]) + 1, len(mine)) if len(mine) else np.array([], np.int64)
                s = np.append(0, e[:-1]) if len(e) else e
                yield from emit(mine, [(a, b, a, b) for a, b in zip(s.tolist(), e.tolist(), strict=True)], orders[t])
            for g in np.flatnonzero(~plain & (ends - begin > 1)):
                mine = np.sort(keys[begin[g] : ends[g]])
                yield from emit(mine, [(0, len(mine), 0, len(mine))], orders[t])

    def emit(keys: np.ndarray, starts: list, order: list[int]) -> Iterator[pa.RecordBatch]:
        if not starts:
            return
        label = join_tries(keys, starts, budget)
        other = np.flatnonzero(label != np.arange(len(keys)))
        if len(other):
            u, v = restore(keys[other], order).view(np.int64), restore(keys[label[other]], order).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], schema=found)

    # by a hash of the place: after a join on the place itself the exchange would be left out, and a skewed join parts groups
    return groups.repartition(F.xxhash64(*place)).sortWithinPartitions(*place).mapInArrow(solve, "u long, v long")


def _key(fp, bits: list[int]):
    """The chosen bits of a fingerprint as one number, in the engine's own expressions."""
    out, at = F.lit(0).cast("long"), 0
    while at < len(bits):
        run = 1
        while at + run < len(bits) and bits[at + run] == bits[at] + run:
            run += 1
        part = F.shiftrightunsigned(F.shiftleft(fp, bits[at]), 64 - run)
        out = F.shiftleft(out, run).bitwiseOR(part)
        at += run
    return out


def near_components(docs: DataFrame, width: int = SHINGLE, budget: int = MAX_BITS, hot: int = HOT) -> DataFrame:
    """doc_id, fp, component_id (smallest doc_id reachable over links)."""
    own = stage(fingerprints(docs, width), "fingerprints")
    table = stage(own.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct-fps")
    roots = components(links(table.select("fp"), table.count(), budget, hot))
    rooted = table.join(roots.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    least = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    named = rooted.join(least, "root").select("fp", "component_id")
    return own.join(named, "fp").select("doc_id", "fp", "component_id")


def near_documents(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id."""
    return near_components(docs).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame) -> DataFrame:
    """Of each component the document with the smallest doc_id, all columns as they were.

    A row without an id cannot be named as a copy, so it stays.
    """
    known = docs.where(F.col("doc_id").isNotNull())
    of = f"stays_{uuid.uuid4().hex}"
    stay = near_components(known).where(F.col("doc_id") == F.col("component_id")).select(F.col("doc_id").alias(of)).distinct()
    return known.join(stay, F.col("doc_id").cast("long") == F.col(of), "left_semi").unionByName(docs.where(F.col("doc_id").isNull()))
