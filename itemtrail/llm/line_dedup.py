"""Line dedup over all documents by a deletion-neighbourhood join.

A line of any words goes if an earlier line (by doc_id, then place) has the same words; one of at
least ``MIN_WORDS`` words goes also if an earlier line is within ``edits`` of it: a word changed,
added or left out, once up to 19 words of the longer line and once more for each ten words from
there.  Case and spacing are ignored.

1. Each line is reduced to a 128-bit digest; equal digests are aggregated to their first place.
2. A line is the bag of its neighbouring word pairs.  An edit deletes one pair or two that stand side by
   side, so two lines within e edits keep a variant in common when what e edits can delete is left out
   of each.  Each variant is keyed by the hash of its rarest pair; over all variants of a bag these are
   its rarest pairs up to the first that e edits cannot delete together with all rarer ones, e + 1 to
   2e + 1 pairs, so the whole neighbourhood costs that many keys.  Rarity is the words' counts in
   all documents, in hashed cells: any order would do, this one keeps common phrases from being keys.
3. Only keys that different lines share go on, by marks that let a few others pass, which then meet
   nothing.  Within a key, a line's earliest partner is sought whose length and word-class histogram
   do not rule out so few edits.
4. Partners are verified by edit distance on the words; a line whose partner fails looks on after it,
   round by round and more at a time, until it has one or none is left.  So no pair is lost, and no group of lines is ever
   expanded into its pairs.

Defined cases: lines without words always stay; a null text stays null; ties cannot occur,
as a place is unique; repeated rows of an id count as one document; a row without an id is passed
unchanged; an empty table gives an empty result; extra columns of any name are ignored
(``dedup_lines`` keeps them).
"""

from __future__ import annotations

import hashlib
import uuid
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, stage
from .suffix_tree import Marks, mix, packed, unpacked

MIN_WORDS = 5
#: Keys of eight bytes, and bytes of other tables, that may be broadcast; beyond, the join is a shuffle.
BROADCAST_KEYS, BROADCAST_BYTES = 1_000_000, 32 << 20
#: Cells of word counts, and of a line's histogram of word classes.
CELLS, CLASSES = 1 << 16, 32
#: Copies from which a line is cut down before keys are shared, lines of a group met place by place,
#: partners a key of a line in the first round, growth of a round.
OFTEN, FEW, WIDTH, WIDER = 8, 32, 4, 32
#: Lines from which their prefixes are found together.
MANY = 32
#: Keys a task sends at once, keys of a bucket in which shared ones are sought.
FLUSH_KEYS, BUCKET_KEYS = 2_000_000, 500_000
#: Bytes of text handled at once, if they are more than one document's.
SLICE_BYTES = 2 << 20


def line_words(line: bytes) -> list[bytes]:
    return line.lower().split()


def edits(n: int) -> int:
    """Edits allowed to a pair of which the longer line has n words."""
    return max(1, n // 10)


@lru_cache(None)
def most_edits(n: int) -> int:
    """Edits allowed to a line of n words and any partner, also a longer one."""
    longer = n
    while longer + 1 - n <= edits(longer + 1):
        longer += 1
    return edits(longer)


def within_edits(a: list, b: list, most: int) -> bool:
    """Whether at most so many edits make b of a: the furthest place on each diagonal, edit by edit."""
    la, lb = len(a), len(b)
    if abs(la - lb) > most:
        return False
    # a word that one has more often than the other takes an edit
    left = Counter(a)
    left.subtract(b)
    if max(sum(x for x in left.values() if x > 0), -sum(x for x in left.values() if x < 0)) > most:
        return False
    far: dict[int, int] = {}
    for e in range(most + 1):
        new = {}
        # only diagonals from which the edits left reach the last one
        for d in range(max(-e, lb - la - most + e), min(e, lb - la + most - e) + 1):
            i = max(far.get(d, -2) + 1, far.get(d - 1, -1), far.get(d + 1, -2) + 1) if e else 0
            i = min(i, la, lb - d)
            if i < 0 or i + d < 0:
                continue
            while i < la and i + d < lb and a[i] == b[i + d]:
                i += 1
            if i == la and i + d == lb:
                return True
            new[d] = i
        far = new
    return False


def near(a: list, b: list) -> bool:
    return within_edits(a, b, edits(max(len(a), len(b))))


def _texts(docs: DataFrame) -> DataFrame:
    return docs.where(F.col("doc_id").isNotNull() & F.col("text").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), "text")


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, pa.Array]]:
    """Ids and texts of a few documents at once."""
    for batch in batches:
        ids, texts = batch.column(0).to_numpy(), batch.column(1)
        ends = np.cumsum(pc.binary_length(texts).to_numpy(zero_copy_only=False), dtype=np.int64)
        at = 0
        while at < len(ids):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + SLICE_BYTES, "right")))
            yield ids[at:to], texts.slice(at, to - at)
            at = to


def _bytes(strings: pa.Array) -> np.ndarray:
    """As bytes objects, made at once, which ``to_pylist`` does one by one."""
    return strings.cast(pa.large_binary() if pa.types.is_large_string(strings.type) else pa.binary()).to_numpy(zero_copy_only=False)


def _split(ids: np.ndarray, texts: pa.Array) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """The lines with words (doc_id, line, hi, lo, n, first of its digest in the document), and the hashes of all their words."""
    of_doc = pc.split_pattern(texts, "\n")
    counts = pc.list_value_length(of_doc).to_numpy(zero_copy_only=False).astype(np.int64)
    line = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    doc = np.repeat(np.arange(len(ids)), counts)
    trimmed = pc.ascii_trim_whitespace(pc.ascii_lower(of_doc.flatten()))
    some = pc.binary_length(trimmed).to_numpy(zero_copy_only=False) > 0
    words = pc.ascii_split_whitespace(trimmed.filter(pa.array(some)))
    plain = pc.binary_join(words, " ")
    hi, lo = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, _bytes(plain))), "<i8").reshape(-1, 2).T
    doc, line = doc[some], line[some]
    order = np.lexsort((line, lo, hi, doc))
    new = np.ones(len(order), bool)
    a, b = order[1:], order[:-1]
    new[1:] = (doc[a] != doc[b]) | (hi[a] != hi[b]) | (lo[a] != lo[b])
    first = np.empty(len(order), bool)
    first[order] = new
    coded = words.flatten().dictionary_encode()
    known = np.frombuffer(b"".join(map(xxhash.xxh64_digest, _bytes(coded.dictionary), repeat(7))), ">u8").astype(np.uint64)
    n = pc.list_value_length(words).to_numpy(zero_copy_only=False).astype(np.int64)
    return {"doc_id": ids[doc], "line": line, "hi": hi, "lo": lo, "n": n, "first": first}, known[coded.indices.to_numpy(zero_copy_only=False)]


def _lines(docs: DataFrame) -> DataFrame:
    """doc_id, line, hi, lo, first (of its digest in the document), n (words); and cell, c: words of a task by hash cell."""
    schema = pa.schema([("doc_id", pa.int64()), ("line", pa.int32()), ("hi", pa.int64()), ("lo", pa.int64()), ("first", pa.bool_()), ("n", pa.int32()), ("cell", pa.int32()), ("c", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(CELLS, np.int64)
        for ids, texts in _slices(batches):
            lines, hashes = _split(ids, texts)
            cells += np.bincount((hashes & np.uint64(CELLS - 1)).astype(np.int64), minlength=CELLS)
            rows = len(lines["n"])
            yield pa.RecordBatch.from_arrays([pa.array(lines[t.name]).cast(t.type) if t.name in lines else pa.nulls(rows, t.type) for t in schema], schema=schema)
        at = np.flatnonzero(cells)
        yield pa.RecordBatch.from_arrays([*(pa.nulls(len(at), t.type) for t in list(schema)[:6]), pa.array(at, pa.int32()), pa.array(cells[at])], schema=schema)

    return _texts(docs).mapInArrow(run, "doc_id long, line int, hi long, lo long, first boolean, n int, cell int, c long")


def prefix(places: list[int], most: int) -> int:
    """How many of the places, taken in turn, until ``most`` edits cannot delete all taken.

    Places side by side form runs, of which an edit deletes two places; a run's length stands at its ends.
    """
    runs, deleted = {}, 0
    for j, p in enumerate(places):
        if deleted > most:
            return j
        left, right = runs.get(p - 1, 0), runs.get(p + 1, 0)
        whole = left + right + 1
        runs[p] = runs[p - left] = runs[p + right] = whole
        deleted += (whole + 1) // 2 - (left + 1) // 2 - (right + 1) // 2
    return len(places)


def prefixes(places: np.ndarray, most: int, end: int) -> np.ndarray:
    """``prefix`` of each row of places below ``end``: one by one if they are few, or all rows place by place."""
    if len(places) < MANY:
        return np.array([prefix(x, most) for x in places.tolist()], np.int64)
    taken, deleted = np.full(len(places), places.shape[1]), np.zeros(len(places), np.int64)
    runs, base = np.zeros(len(places) * (end + 2), np.int32), np.arange(len(places)) * (end + 2) + 1
    for j in range(places.shape[1]):
        over = deleted > most
        taken[over & (taken > j)] = j
        if over.all():
            break
        p = base + places[:, j]
        left, right = runs[p - 1], runs[p + 1]
        whole = left + right + 1
        runs[p] = runs[p - left] = runs[p + right] = whole
        deleted += (whole + 1) // 2 - (left + 1) // 2 - (right + 1) // 2
    return taken


def variant_keys(hashes: np.ndarray, sizes: np.ndarray, rarity: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the deletion neighbourhoods of lines, given the hashes of all their words: line (rising), key."""
    if not len(hashes):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    cell = rarity[(hashes & np.uint64(CELLS - 1)).astype(np.int64)]
    pair = mix(hashes[1:].view(np.int64), hashes[:-1])
    rank = (cell[:-1] + cell[1:]) << np.uint64(52) | pair >> np.uint64(12)
    starts, owners, keys = np.cumsum(sizes) - sizes, [], []
    # lines of about the same length are one matrix, in which what a line does not have comes last
    allowed = np.where(sizes > 1, [most_edits(n) for n in sizes.tolist()], 0)
    for most in np.unique(allowed[allowed > 0]).tolist():
        own = np.flatnonzero(allowed == most)
        end = int(sizes[own].max()) - 1
        for part in np.array_split(own, len(own) * end // 1_000_000 + 1):
            column = np.arange(end)
            at = np.minimum(starts[part][:, None] + column, len(rank) - 1)
            ranks = np.where(column < sizes[part][:, None] - 1, rank[at], np.iinfo(np.uint64).max)
            order = np.argsort(ranks, 1)[:, : 2 * most + 1]
            # 48 bits keep keys short, and equal ones only cost a look
            key = np.take_along_axis(pair[at], order, 1) >> np.uint64(16)
            needed = np.arange(order.shape[1]) < np.minimum(prefixes(order, most, end), sizes[part] - 1)[:, None]
            needed[:, 1:] &= key[:, 1:] != key[:, :-1]
            owners.append(np.broadcast_to(part[:, None], key.shape)[needed])
            keys.append(key[needed])
    owner, key = np.concatenate(owners or [np.zeros(0, np.int64)]), np.concatenate(keys or [np.zeros(0, np.uint64)])
    order = np.argsort(owner, kind="stable")
    return owner[order], key[order].view(np.int64)


def histograms(hashes: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """For each line how many of its words fall in each class, at most 255."""
    of = np.repeat(np.arange(len(sizes)), sizes)
    at = of * CLASSES + (hashes >> np.uint64(59)).astype(np.int64)
    return np.minimum(np.bincount(at, minlength=len(sizes) * CLASSES), 255).astype(np.uint8).reshape(-1, CLASSES)


def _keyed(docs: DataFrame, rarity: np.ndarray, min_words: int) -> DataFrame:
    """doc_id, line, hi, n, shape (histogram), keys of the lines that are first of their digest in a document."""
    schema = pa.schema([("doc_id", pa.int64()), ("line", pa.int32()), ("hi", pa.int64()), ("n", pa.int32()), ("shape", pa.binary()), ("keys", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, texts in _slices(batches):
            lines, hashes = _split(ids, texts)
            good = (lines["n"] >= min_words) & lines["first"]
            hashes, sizes = hashes[np.repeat(good, lines["n"])], lines["n"][good]
            owner, key = variant_keys(hashes, sizes, rarity)
            ends = np.append(0, np.cumsum(np.bincount(owner, minlength=len(sizes)))).astype(np.int32)
            shapes = pa.array(histograms(hashes, sizes).reshape(-1), pa.uint8())
            shape = pa.FixedSizeBinaryArray.from_buffers(pa.binary(CLASSES), len(sizes), [None, shapes.buffers()[1]]).cast(pa.binary())
            plain = [pa.array(lines[t.name][good]).cast(t.type) for t in list(schema)[:4]]
            yield pa.RecordBatch.from_arrays([*plain, shape, pa.ListArray.from_arrays(pa.array(ends), pa.array(key))], schema=schema)

    return _texts(docs).mapInArrow(run, "doc_id long, line int, hi long, n int, shape binary, keys array<long>")


def _ends(key: np.ndarray, digest: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Keys and digests sorted, where each key's least and greatest digest stand."""
    order = np.lexsort((digest, key))
    key, digest = key[order], digest[order]
    first = np.flatnonzero(np.append(np.ones(min(1, len(key)), bool), key[1:] != key[:-1]))
    return key, digest, first, np.append(first[1:], len(key))[: len(first)] - 1


def _shared_keys(keyed: DataFrame) -> DataFrame:
    """The keys that lines of different digests have.

    Of a key a task sends the least and the greatest digest (48 bits of it), in one packed block a bucket of
    keys, so neither a frequent key nor many lines make a large group.
    """
    buckets = (keyed.agg(F.sum(F.size("keys"))).first()[0] or 0) // BUCKET_KEYS + 1
    blocks = pa.schema([("bucket", pa.int64()), ("rows", pa.int32()), ("block", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0

        def flush():
            key, digest, first, last = _ends(*(np.concatenate(x) for x in zip(*held, strict=True)))
            held.clear()
            at = np.sort(np.concatenate((first, last[digest[first] != digest[last]])))
            key, digest = key[at], digest[at]
            bucket = (key.view(np.uint64) >> np.uint64(16)) * np.uint64(buckets) >> np.uint64(32)
            begins = np.flatnonzero(np.append(np.ones(min(1, len(key)), bool), bucket[1:] != bucket[:-1]))
            cuts = list(zip(begins.tolist(), np.append(begins[1:], len(key))[: len(begins)].tolist(), strict=True))
            made = [bucket[begins].astype(np.int64), [b - a for a, b in cuts], [packed([key[a:b], digest[a:b]]) for a, b in cuts]]
            return pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(made, blocks, strict=True)], schema=blocks)

        for batch in batches:
            lists = batch.column(1)
            counts = pc.list_value_length(lists).to_numpy(zero_copy_only=False)
            held.append((lists.flatten().to_numpy(), np.repeat(batch.column(0).to_numpy() >> 16 & (1 << 48) - 1, counts)))
            rows += len(held[-1][0])
            if rows > FLUSH_KEYS:
                yield flush()
                rows = 0
        if held:
            yield flush()

    def merge(table: pa.Table) -> pa.Table:
        parts = [unpacked(b, r, 2) for b, r in zip(table["block"].to_pylist(), table["rows"].to_pylist(), strict=True)]
        key, digest, first, last = _ends(*(np.concatenate(x) for x in zip(*parts, strict=True)))
        return pa.table({"key": key[first[digest[first] != digest[last]]]})

    return keyed.select("hi", "keys").mapInArrow(run, "bucket long, rows int, block binary").groupBy("bucket").applyInArrow(merge, "key long")


def _marked_keys(keyed: DataFrame, marks: Marks) -> DataFrame:
    """The lines with those of their keys that are marked, lines without any left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(5)
            flat, counts = lists.flatten().to_numpy(), pc.list_value_length(lists).to_numpy(zero_copy_only=False)
            owner = np.repeat(np.arange(len(counts)), counts)
            ok = marks(mix(flat))
            left = np.bincount(owner[ok], minlength=len(counts))
            some = np.flatnonzero(left)
            ends = np.append(0, np.cumsum(left[some])).astype(np.int32)
            keys = pa.ListArray.from_arrays(pa.array(ends), pa.array(flat[ok]))
            yield pa.RecordBatch.from_arrays([*batch.select([0, 1, 2, 3, 4]).take(pa.array(some)).columns, keys], names=batch.schema.names)

    return keyed.mapInArrow(run, keyed.schema)


def _partners(members: DataFrame, width: int) -> DataFrame:
    """Up to ``width`` earliest partners a key of each open line, those that the shapes do not rule out.

    members: key, doc_id, line, hi, n, shape, open, after_doc, after_line.  Groups come sorted by place; of a
    group only places, lengths and shapes are held.  ``cut`` marks the last partner of a line that may have more.
    """
    found = pa.schema([("doc_id", pa.int64()), ("line", pa.int32()), ("p_doc", pa.int64()), ("p_line", pa.int32()), ("cut", pa.bool_())])

    def pairs_of(table: pa.Table) -> Iterator[pa.RecordBatch]:
        key, hi = table.column("key").to_numpy(), table.column("hi").to_numpy()
        # of copies of a line the first stands for all
        order = np.lexsort((hi, key))
        k, h = key[order], hi[order]
        kept = np.sort(order[np.append(True, (k[1:] != k[:-1]) | (h[1:] != h[:-1]))])
        table = table.take(pa.array(kept))
        key, doc, line, n, open_, after_doc, after_line = (table.column(c).to_numpy() for c in ("key", "doc_id", "line", "n", "open", "after_doc", "after_line"))
        shape = np.frombuffer(b"".join(table.column("shape").to_pylist()), np.uint8).reshape(-1, CLASSES).astype(np.int16)
        begins = np.append(0, np.flatnonzero(key[1:] != key[:-1]) + 1)
        sizes = np.diff(np.append(begins, len(key)))
        rank = np.arange(len(key)) - np.repeat(begins, sizes)
        count, got = np.zeros(len(key), np.int64), []

        def meet(at: np.ndarray, to: np.ndarray) -> None:
            """Record the pairs of lines ``at`` and earlier ones ``to`` that may be near."""
            may = np.maximum(1, np.maximum(n[at], n[to]) // 10)
            ok = np.abs(n[at] - n[to]) <= may
            ok &= (after_doc[at] < doc[to]) | ((after_doc[at] == doc[to]) & (after_line[at] < line[to]))
            at, to, may = at[ok], to[ok], may[ok]
            ok = np.abs(shape[at] - shape[to]).sum(1) <= 2 * may
            at, to = at[ok], to[ok]
            count[at] += 1
            got.append(np.stack([at, to, count[at] == width]))

        few = np.repeat(sizes <= FEW, sizes) & open_
        for d in range(min(FEW, int(sizes.max(initial=0))) - 1, 0, -1):  # the earliest first
            at = np.flatnonzero(few & (rank >= d) & (count < width))
            if len(at):
                meet(at, at - d)
        for g in np.flatnonzero(sizes > FEW).tolist():
            todo = begins[g] + np.flatnonzero(open_[begins[g] : begins[g] + sizes[g]])
            for j in range(begins[g], begins[g] + sizes[g]):
                todo = todo[(todo > j) & (count[todo] < width)]
                if not len(todo):
                    break
                meet(todo, np.full(len(todo), j))
        if got:
            at, to, cut = np.concatenate(got, 1)
            yield pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip((doc[at], line[at], doc[to], line[to], cut.astype(bool)), found, strict=True)], schema=found)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for batch in batches:
            if not batch.num_rows:
                continue
            if held and batch.column(0)[batch.num_rows - 1] != held[-1].column(0)[held[-1].num_rows - 1]:
                cut = int((batch.column(0).to_numpy() == held[-1].column(0)[held[-1].num_rows - 1].as_py()).sum())
                yield from pairs_of(pa.Table.from_batches([*held, batch.slice(0, cut)]).combine_chunks())
                held = [batch.slice(cut)]
            else:
                held.append(batch)
        if held:
            yield from pairs_of(pa.Table.from_batches(held).combine_chunks())

    # by a hash of the key: after a join on the key itself the exchange is left out, and a skewed join's split parts would part a group
    dealt = members.repartition(F.xxhash64("key")).sortWithinPartitions("key", "doc_id", "line")
    return dealt.mapInArrow(run, "doc_id long, line int, p_doc long, p_line int, cut boolean")


def _wanted_texts(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """doc_id, line, words (text) of the wanted (doc_id, line) lines."""
    per_doc = stage(wanted.groupBy("doc_id").agg(F.collect_set("line").alias("lines")), "wanted-lines")
    rows, values = per_doc.agg(F.count(F.lit(1)), F.sum(F.size("lines"))).first()
    per_doc = F.broadcast(per_doc) if 64 * rows + 8 * (values or 0) <= BROADCAST_BYTES else per_doc

    def each():
        def f(columns):
            out = {"doc_id": [], "line": [], "text": []}
            for doc_id, text, wanted_lines in zip(*columns, strict=True):
                lines = text.split(b"\n")
                for k in wanted_lines:
                    if k < len(lines):
                        for name, x in zip(out, (doc_id, k, b" ".join(line_words(lines[k]))), strict=True):
                            out[name].append(x)
            return out

        return f

    joined = _texts(docs).join(per_doc, "doc_id").select("doc_id", "text", "lines")
    return map_rows(joined, each, "doc_id long, line int, text string").dropDuplicates(["doc_id", "line"])


def near_lines(docs: DataFrame, firsts: DataFrame, rarity: np.ndarray, min_words: int = MIN_WORDS) -> DataFrame:
    """hi, lo of first lines with an earlier line within their edits, and that line's place."""
    keyed = _keyed(docs, rarity, min_words)
    # many copies of a line are one row from here on; few are sorted out where their keys meet
    often = stage(firsts.where(F.col("copies") > OFTEN).select("hi", F.col("doc_id").alias("first_doc")), "often")
    often = F.broadcast(often) if often.count() <= BROADCAST_KEYS else often
    keyed = keyed.join(often, "hi", "left").where("first_doc is null or first_doc = doc_id").drop("first_doc")
    keyed = stage(keyed, "keyed-lines")
    marks = Marks(stage(_shared_keys(keyed), "shared-keys").select(F.xxhash64("key").alias("key")))
    place = ["doc_id", "line"]
    met = stage(_marked_keys(keyed, marks), "meeting-lines")
    members = met.select(F.explode("keys").alias("key"), *place, "hi", "n", "shape")
    texts, done, opened, width = None, None, None, WIDTH
    while True:
        if opened is None:
            rows = members.withColumns({"open": F.lit(True), "after_doc": F.lit(-(1 << 63)).cast("long"), "after_line": F.lit(-1)})
        else:
            opened = F.broadcast(opened) if opened.count() <= BROADCAST_KEYS else opened
            live = stage(members.join(opened, place, "left_semi").select("key").distinct(), "live-keys")
            live = F.broadcast(live) if live.count() <= BROADCAST_KEYS else live
            # the lines open later are some of those open now, so what meets none of them is done with
            members = stage(members.join(live, "key", "left_semi"), "live-members")
            marked = members.join(opened, place, "left").withColumn("open", F.col("after_doc").isNotNull())
            rows = marked.withColumns({"after_doc": F.coalesce("after_doc", F.lit(0)), "after_line": F.coalesce("after_line", F.lit(0))})
            rows = rows.select("key", *place, "hi", "n", "shape", "open", "after_doc", "after_line")
        got = stage(_partners(rows, width).groupBy(*place, "p_doc", "p_line").agg(F.max("cut").alias("cut")), "partners")
        if got.isEmpty():
            break
        ends = got.select(*place).unionByName(got.select(F.col("p_doc").alias("doc_id"), F.col("p_line").alias("line"))).distinct()
        if texts is not None:
            ends = ends.join(texts, place, "left_anti")
        ends = stage(ends, "ends")
        if not ends.isEmpty():
            more = stage(_wanted_texts(docs, ends), "line-texts")
            texts = more if texts is None else texts.unionByName(more)
        own, other = texts.select(*place, F.col("text").alias("own")), texts.select(F.col("doc_id").alias("p_doc"), F.col("line").alias("p_line"), F.col("text").alias("other"))
        pairs = got.join(own, place).join(other, ["p_doc", "p_line"]).select(*place, "p_doc", "p_line", "cut", "own", "other")

        def each():
            def f(columns):
                out = dict(zip((*place, "p_doc", "p_line", "cut"), columns, strict=False))
                return out | {"good": [near(a.split(b" "), b.split(b" ")) for a, b in zip(*columns[5:], strict=True)]}

            return f

        judged = stage(map_rows(pairs, each, "doc_id long, line int, p_doc long, p_line int, cut boolean, good boolean"), "judged")
        to = F.struct("p_doc", "p_line")
        by_line = judged.groupBy(*place).agg(F.min(F.when(F.col("good"), to)).alias("p"), F.min(F.when(F.col("cut"), to)).alias("after"))
        by_line = stage(by_line, "lines-judged")
        good = by_line.where("p is not null").select(*place, "p.p_doc", "p.p_line")
        done = good if done is None else done.unionByName(good)
        # what all keys of a line have shown up to ``after`` is judged; it looks on from there
        opened = by_line.where("p is null and after is not null").select(*place, F.col("after.p_doc").alias("after_doc"), F.col("after.p_line").alias("after_line"))
        if opened.isEmpty():
            break
        width *= WIDER
    if done is None:
        return firsts.where("false").select("hi", "lo", F.col("doc_id").alias("p_doc"), F.col("line").alias("p_line"))
    return done.join(firsts, place).select("hi", "lo", "p_doc", "p_line")


def dropped_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, line, keep_doc, keep_line, near for each line that goes."""
    staged = stage(_lines(docs), "lines")
    lines = staged.where("cell is null")
    rarity = np.zeros(CELLS, np.uint64)
    for r in staged.where("cell is not null").groupBy("cell").agg(F.sum("c").alias("c")).collect():  # at most CELLS rows
        rarity[r["cell"]] = r["c"].bit_length() * 16 + (r["c"] << 4 >> r["c"].bit_length())
    # columns of fixed width, so that the counts stay in hash tables
    copies = lines.where("first").groupBy("hi", "lo").agg(F.min("doc_id").alias("doc_id"), F.min_by("line", "doc_id").alias("line"), F.min_by("n", "doc_id").alias("n"), F.count(F.lit(1)).alias("copies"))
    firsts = stage(copies, "first-lines")
    found = stage(near_lines(docs, firsts, rarity, min_words), "near-lines")
    again = firsts.where("copies > 1").select("hi", "lo", F.col("doc_id").alias("first_doc"))
    inside = lines.where("not first").select("hi", "lo").distinct()
    # a line is looked at only if its digest has copies elsewhere, copies inside, or a near partner
    marks = again.unionByName(inside.join(firsts.select("hi", "lo", F.col("doc_id").alias("first_doc")), ["hi", "lo"])).distinct()
    known = marks.join(found, ["hi", "lo"], "full")
    met = lines.select("doc_id", "line", "hi", "lo", "first").join(known, ["hi", "lo"])
    gone = F.col("p_doc").isNotNull() | (F.col("doc_id") != F.col("first_doc")) | ~F.col("first")
    return met.where(gone).select("doc_id", "line", F.coalesce("p_doc", "first_doc").alias("keep_doc"), "p_line", F.col("p_doc").isNotNull().alias("near"))


def _marked(docs: DataFrame, min_words: int) -> tuple[DataFrame, list[str]]:
    """The documents and, under names that no column has, the places that go, who keeps them, how many are near."""
    of, *names = (f"{x}_{uuid.uuid4().hex}" for x in ("of", "gone", "keep", "near"))
    gone = dropped_lines(docs, min_words).groupBy(F.col("doc_id").alias(of)).agg(
        F.collect_set("line").alias(names[0]), F.collect_set("keep_doc").alias(names[1]), F.count_if("near").alias(names[2])
    )
    gone = stage(gone, "marked-lines")
    rows, values = gone.agg(F.count(F.lit(1)), F.sum(F.size(names[0]) + F.size(names[1]))).first()
    # texts are not shuffled as long as what is joined to them has few bytes
    gone = F.broadcast(gone) if 64 * rows + 8 * (values or 0) <= BROADCAST_BYTES else gone
    return docs.join(gone, F.col("doc_id").cast("long") == F.col(of), "left").drop(of), names


def without(text: bytes | None, gone) -> bytes | None:
    if text is None or not gone:
        return text
    gone = set(gone)
    return b"\n".join(x for k, x in enumerate(text.split(b"\n")) if k not in gone)


def report(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """One row a document: n_lines, n_dropped, n_near, keep_ids, text_sha256 of what is left."""
    marked, names = _marked(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), min_words)

    def each():
        def f(columns):
            ids, texts, gone, keep, near_of = columns
            return {
                "doc_id": ids,
                "n_lines": [0 if not t else t.count(b"\n") + 1 for t in texts],
                "n_dropped": [len(g or ()) for g in gone],
                "n_near": [n or 0 for n in near_of],
                "keep_ids": [sorted(k or ()) for k in keep],
                "text_sha256": [hashlib.sha256(without(t, g) or b"").hexdigest() for t, g in zip(texts, gone, strict=True)],
            }

        return f

    return map_rows(marked.select("doc_id", "text", *names), each, "doc_id long, n_lines long, n_dropped long, n_near long, keep_ids array<long>, text_sha256 string")


def dedup_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """The documents without those lines, columns as they were and n_chars following the text.

    Every row stays, also one of which no line is left.
    """
    columns, schema = docs.columns, docs.schema
    marked, names = _marked(docs, min_words)
    marked = marked.select(*[F.col(f"`{c}`") for c in columns], names[0])
    k = columns.index("text")

    def each():
        def f(values):
            *values, gone = values
            values[k] = [without(t, g) for t, g in zip(values[k], gone, strict=True)]
            return dict(zip(columns, values, strict=True))

        return f

    out = map_rows(marked, each, schema)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in columns else out
