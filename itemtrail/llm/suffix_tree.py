"""Language-model scoring by a probabilistic suffix tree over tokens.

Tokens are lower-case words and one end a text; all that training rows never show are one unknown
token, as in the base score.  The tree's root is the distribution of training tokens, absolutely
discounted, the discounted mass being the unknown token's.  A context of up to ``DEPTH`` tokens is a
candidate if it is seen with one next token at least ``MIN_COUNT`` times, an absolute number.  It
becomes a state if its next-token distribution diverges from that of its longest suffix state by at
least ``MIN_GAIN`` nats over its occurrences, and one more for each next token it stores.  A state's
distribution is smoothed with its suffix state's.  A token is scored by the longest suffix of what
precedes it that is a state.

All counts are over all training rows, so what is gathered grows with the input.  Words, n-grams and
states are tables, one level of the tree after the other; an n-gram is counted only if both n-grams
one shorter inside it reach the count, which loses none.  A score is a sum over n-grams: each context
that is a state adds its back-off, each n-gram stored at a state what it gains over that.  So the
tree is one table of n-gram keys and weights (``grown_weights``).  A copy of the most seen ``CACHE``
weights goes to the tasks; all other n-grams of a document are looked up in packed blocks (``looked_up``),
its words beyond the ``FREQUENT`` ones by a join.  Marks in bit arrays of bounded size spare n-grams that
cannot count; they let too many pass, never too few, and a token asks for ``DEPTH + 1`` n-grams at most.

Defined cases: null or empty text is its end token alone; repeated rows are counted and scored each;
a row without an id hashes as the empty text; without training rows every token is unknown with
probability 1; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common
from .common import as_list, crc_mod_col, documents, map_rows, slices, unstage

DEPTH, MIN_GAIN, MIN_COUNT, DISCOUNT = 3, 12.0, 6, 0.5
FREQUENT, FLUSH, FOLDS = 250_000, 400_000, 10
#: n-grams a task counts at once, tokens for each bucket of n-grams, buckets of words.
FLUSH_GRAMS, BUCKET, WORD_BUCKETS = 2_000_000, 1_000_000, 2048
#: n-grams, and documents, of which a task asks the weights at once.
ASK_GRAMS, ASK_ROWS = 1_000_000, 1 << 17
END = b"\n"
#: Weights held in tasks, slots for them, bits of a mark array at most, rows of 16 bytes that may be broadcast.
CACHE, SLOT_BITS, MARK_BITS, BROADCAST_ROWS = 1_500_000, 22, 28, 500_000
HASHED = 1 << 62


def stage(df: DataFrame, what: str) -> DataFrame:
    return common.stage(df, what, tidy=True)


def tokens(raw: bytes) -> list[bytes]:
    out = raw.lower().split()
    out.append(END)
    return out


def training(docs: DataFrame) -> DataFrame:
    return documents(docs).where(crc_mod_col("doc_id", FOLDS) != 0).select("text")


def count_words(docs: DataFrame) -> DataFrame:
    """word, c over training documents; the end token is the word line feed.

    A task sends its counts as one packed block a bucket of words.
    """
    blocks = pa.schema([("bucket", pa.int32()), ("size", pa.int64()), ("words", pa.binary()), ("counts", pa.binary())])
    counted = pa.schema([("word", pa.string()), ("c", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: Counter = Counter()

        def flush():
            dealt: dict[int, list[bytes]] = {}
            for w in held:
                dealt.setdefault(zlib.crc32(w) % WORD_BUCKETS, []).append(w)
            made: list[list] = [list(dealt), [], [], []]
            for own in dealt.values():
                own.sort()
                text = b" ".join(own)
                made[1].append(len(text))
                made[2].append(pa.compress(text, codec="zstd", asbytes=True))
                made[3].append(packed([np.array([held[w] for w in own], np.int64)]))
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(made, blocks, strict=True)], schema=blocks)

        for (texts,) in slices(batches):
            for raw in texts:
                held.update(tokens(raw))
            if len(held) > FLUSH:
                yield flush()
        if held:
            yield flush()

    def merge(table: pa.Table) -> pa.Table:
        all_of: Counter = Counter()
        for size, words, counts in zip(*(table[k].to_pylist() for k in ("size", "words", "counts")), strict=True):
            own = pa.decompress(words, size, codec="zstd", asbytes=True).split(b" ")
            for w, c in zip(own, unpacked(counts, len(own), 1)[0].tolist(), strict=True):
                all_of[w] += c
        return pa.Table.from_arrays([pa.array(list(all_of), pa.binary()).cast(pa.string()), pa.array(list(all_of.values()), pa.int64())], schema=counted)

    sent = training(docs).mapInArrow(run, "bucket int, size long, words binary, counts binary")
    return sent.groupBy("bucket").applyInArrow(merge, "word string, c long")


def _step(c):
    return F.floor(F.log2(c) * 8).cast("int")


def _least_step(counts: DataFrame, column: str, most: int) -> tuple[int, bool]:
    """The lowest step of the logarithm of counts that at most ``most`` rows reach, and if any does."""
    histogram = sorted(((r[0], r[1]) for r in counts.groupBy(_step(column).alias("s")).count().collect()), reverse=True)
    held, least = 0, None
    for s, n in histogram:
        if held + n > most:
            break
        held, least = held + n, s
    return (1 << 20, False) if least is None else (least, True)


def frequent_words(words: DataFrame, most: int) -> tuple[int, list[tuple[bytes, int]]]:
    """A step of the logarithm of counts that at most ``most`` words reach, and those, by count."""
    least, some = _least_step(words, "c", most)
    if not some:
        return least, []
    table = words.where(_step("c") >= least).select("word", "c").toArrow().combine_chunks()
    word = as_list(table.column(0).chunk(0)) if table.num_rows else []
    return least, sorted(zip(word, table.column(1).to_pylist(), strict=True), key=lambda x: (-x[1], x[0]))


class Codes(dict):
    """Numbers of words: from 1 for the frequent ones, a 62-bit hash above ``HASHED`` for others."""

    def __missing__(self, word: bytes) -> int:
        return xxhash.xxh64_intdigest(word, 42) & HASHED - 1 | HASHED


def _codes(texts: list[bytes], codes: Codes) -> tuple[list[list[bytes]], np.ndarray]:
    """Tokens of each text and their codes, one run, each text followed by a 0."""
    split, flat = [tokens(t) for t in texts], []
    for ws in split:
        flat += map(codes.__getitem__, ws)
        flat.append(0)
    return split, np.array(flat, np.int64)


def mix(x: np.ndarray, seed: np.ndarray | int = 42) -> np.ndarray:
    """xxhash64 of longs as Spark has it; with the hash before as seed, that of several columns."""
    p1, p2, p3, p4, p5 = (np.uint64(v) for v in (11400714785074694791, 14029467366897019727, 1609587929392839161, 9650029242287828579, 2870177450012600261))
    turn = lambda v, k: v << np.uint64(k) | v >> np.uint64(64 - k)
    with np.errstate(over="ignore"):
        h = np.asarray(seed).astype(np.uint64) + np.uint64(8) + p5
        h = h ^ turn(np.ascontiguousarray(x).view(np.uint64) * p2, 31) * p1
        h = turn(h, 27) * p1 + p4
        h = (h ^ h >> np.uint64(33)) * p2
        h = (h ^ h >> np.uint64(29)) * p3
    return h ^ h >> np.uint64(32)


def grams(run: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each length up to ``most``: keys of the n-grams from each place, and which stay in a text."""
    keys, inside = mix(run), run > 0
    yield keys, inside
    for size in range(2, most + 1):
        keys = mix(run[size - 1 :], keys[:-1])
        inside = inside[:-1] & (run[size - 1 :] > 0)
        yield keys, inside


class Marks:
    """Two bits for each of a table's hashed keys: a key without its bits is not in the table."""

    def __init__(self, keys: DataFrame):
        bits = min(MARK_BITS, max(12, math.ceil(math.log2(16 * keys.count() + 1))))
        self.shift = np.uint64(64 - bits + 6)
        turned = F.shiftleft("key", 32).bitwiseOR(F.shiftrightunsigned("key", 32))
        at = keys.select(F.explode(F.array(F.col("key"), turned)).alias("k")).select(F.shiftrightunsigned("k", int(self.shift)).alias("at"), F.expr("shiftleft(1L, cast(k & 63 as int))").alias("bit"))
        got = at.groupBy("at").agg(F.bit_or("bit").alias("bits")).toArrow()
        self.bits = np.zeros(1 << bits - 6, np.uint64)
        self.bits[got.column(0).to_numpy()] = got.column(1).to_numpy().view(np.uint64)

    def _has(self, keys: np.ndarray) -> np.ndarray:
        return (self.bits[keys >> self.shift] >> (keys & np.uint64(63)) & np.uint64(1)).astype(bool)

    def __call__(self, keys: np.ndarray) -> np.ndarray:
        out = self._has(keys)
        at = np.flatnonzero(out)
        out[at] = self._has(keys[at] << np.uint64(32) | keys[at] >> np.uint64(32))
        return out


class Cache:
    """Weights of the most seen n-grams, one a slot; what finds its slot taken is not held.

    It travels as its used slots, packed, since each executor keeps a copy on disk.
    """

    def __init__(self, weights: DataFrame, most: int):
        step, _ = _least_step(weights, "n", most)
        size = 1 << min(SLOT_BITS, max(10, math.ceil(math.log2(4 * weights.count() + 1))))
        self.keys, self.weights = np.zeros(size, np.uint64), np.zeros(size)
        got = weights.where(_step("n") >= step).select("key", "w", "n").toArrow()
        keys, first, at = np.unique(got.column(0).to_numpy(), return_index=True, return_inverse=True)
        sums, seen = np.bincount(at, got.column(1).to_numpy(), len(keys)), got.column(2).to_numpy()[first]
        order = np.argsort(seen, kind="stable")  # the most seen is written last
        keys = keys[order].view(np.uint64)
        at = self.slot(keys)
        self.keys[at], self.weights[at] = keys, sums[order]

    def __getstate__(self) -> tuple[int, int, bytes]:
        used = np.flatnonzero((self.keys != 0) | (self.weights != 0))
        used = used[np.argsort(self.keys[used], kind="stable")]
        return len(self.keys), len(used), packed([self.keys[used].view(np.int64), self.weights[used].view(np.int64)])

    def __setstate__(self, state: tuple[int, int, bytes]) -> None:
        size, rows, block = state
        keys, weights = unpacked(block, rows, 2)
        self.keys, self.weights = np.zeros(size, np.uint64), np.zeros(size)
        keys = keys.view(np.uint64)
        self.keys[self.slot(keys)], self.weights[self.slot(keys)] = keys, weights.view(np.float64)

    def slot(self, keys: np.ndarray) -> np.ndarray:
        return keys & np.uint64(len(self.keys) - 1)

    def __call__(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = self.slot(keys)
        return self.keys[at] == keys, self.weights[at]


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def _names(size: int) -> list[str]:
    return [f"c{k}" for k in range(size)]


def packed(columns: list[np.ndarray]) -> bytes:
    """Columns sorted by the first: its steps, then the others, by byte of each number, compressed."""
    first = np.diff(columns[0], prepend=0)
    planes = [np.ascontiguousarray(x, np.int64).view(np.uint8).reshape(-1, 8).T for x in (first, *columns[1:])]
    return pa.compress(np.concatenate(planes).tobytes(), codec="zstd", asbytes=True)


def unpacked(blob: bytes, rows: int, width: int) -> list[np.ndarray]:
    raw = np.frombuffer(pa.decompress(blob, rows * width * 8, codec="zstd", asbytes=True), np.uint8).reshape(width, 8, rows)
    first, *rest = (np.ascontiguousarray(x.T).view(np.int64).reshape(-1) for x in raw)
    return [np.cumsum(first), *rest]


def count_grams(docs: DataFrame, codes: Codes, size: int, passes: Callable[[np.ndarray, np.ndarray], np.ndarray], least: int, buckets: int) -> DataFrame:
    """c0, c1 ..., n: n-grams whose two parts one shorter ``passes`` lets through, seen ``least`` times.

    A task counts its own n-grams and sends them as one packed block a bucket of keys, so a frequent
    n-gram is sent once a block and a bucket, of about ``BUCKET`` n-grams, fits a task at any size.
    """
    names, width = _names(size), size + 1
    blocks = pa.schema([("bucket", pa.int64()), ("rows", pa.int32()), ("block", pa.binary())])
    counted = pa.schema([*((x, pa.int64()) for x in names), ("n", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0

        def flush():
            keys, *columns = [np.concatenate(x) for x in zip(*held, strict=True)]
            held.clear()
            keys, first, n = np.unique(keys, return_index=True, return_counts=True)
            columns = [x[first] for x in columns] + [n]
            bucket = (keys % np.uint64(buckets)).astype(np.int64)
            order = np.lexsort((columns[1], columns[0], bucket))
            bucket, columns = bucket[order], [x[order] for x in columns]
            ends = np.append(np.flatnonzero(np.diff(bucket)) + 1, len(bucket))
            cuts = list(zip(np.append(0, ends[:-1]).tolist(), ends.tolist(), strict=True)) if len(bucket) else []
            made = [bucket[[a for a, _ in cuts]], np.array([b - a for a, b in cuts], np.int32), [packed([x[a:b] for x in columns]) for a, b in cuts]]
            return pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(made, blocks, strict=True)], schema=blocks)

        for (texts,) in slices(batches):
            _, codes_of = _codes(texts, codes)
            *_, (part, _), (keys, inside) = grams(codes_of, size)
            good = passes(codes_of, part)
            at = np.flatnonzero(good[:-1] & good[1:] & inside)
            held.append([keys[at], *(codes_of[at + k] for k in range(size))])
            rows += len(at)
            if rows > FLUSH_GRAMS:
                yield flush()
                rows = 0
        if held:
            yield flush()

    def merge(table: pa.Table) -> pa.Table:
        parts = [unpacked(b, r, width) for b, r in zip(table["block"].to_pylist(), table["rows"].to_pylist(), strict=True)]
        *columns, n = [np.concatenate(x) for x in zip(*parts, strict=True)]
        keys = mix(columns[0])
        for x in columns[1:]:
            keys = mix(x, keys)
        _, first, at = np.unique(keys, return_index=True, return_inverse=True)
        n = np.bincount(at, n).astype(np.int64)
        kept = n >= least
        return pa.Table.from_arrays([pa.array(x[first[kept]]) for x in columns] + [pa.array(n[kept])], schema=counted)

    sent = training(docs).mapInArrow(run, "bucket long, rows int, block binary")
    return sent.groupBy("bucket").applyInArrow(merge, ", ".join(f"{x} long" for x in (*names, "n")))


def with_states(level: DataFrame, context: list[str], min_gain: float) -> DataFrame:
    """level (n, total, parent as log10) with ``back``, null if the context is no state, and one row a state marked ``lead``."""
    own = Window.partitionBy(*context)
    rest = F.greatest(F.col("total") - F.sum("n").over(own), F.lit(0))
    other = F.greatest(1 - F.sum(F.pow(F.lit(10.0), "parent")).over(own), F.lit(1e-9))
    gain = F.sum(F.col("n") * (F.log(F.col("n") / F.col("total")) - F.col("parent") * math.log(10))).over(own)
    gain = gain + F.when(rest > 0, rest * (F.log(rest / F.col("total")) - F.log(other))).otherwise(0.0)
    stored = F.count(F.lit(1)).over(own)
    found = level.select("*", (1 - F.sum((F.col("n") - DISCOUNT) / F.col("total")).over(own)).alias("left"), (gain - stored).alias("worth"), F.min(level.columns[len(context)]).over(own).alias("least_next"))
    state = (F.col("worth") >= min_gain) & (F.col("left") > 0)
    out = found.withColumn("back", F.when(state, F.log10(F.when(state, F.col("left")))))
    return out.withColumn("lead", F.col("back").isNotNull() & (F.col(level.columns[len(context)]) == F.col("least_next"))).drop("left", "worth", "least_next")


def grown_weights(docs: DataFrame, words: DataFrame, codes: Codes, known: int, total: int, discount: float, depth: int = DEPTH, min_gain: float = MIN_GAIN, least: int = MIN_COUNT) -> DataFrame:
    """key, n, w: what each n-gram adds to a score beyond the root, in one row or two of the same n.

    Frequent words up to ``known`` reach the count."""

    def coded():
        def f(columns):
            return {"c0": [codes[w] for w in columns[0]], "n": columns[1]}

        return f

    vocabulary = stage(map_rows(words.where(F.col("c") >= least).select("word", "c"), coded, "c0 long, n long"), "codes")
    rare = Marks(vocabulary.where(F.col("c0") >= HASHED).select(F.xxhash64("c0").alias("key")))

    def passes(codes_of, part):
        return ((codes_of > 0) & (codes_of <= known)) | ((codes_of >= HASHED) & rare(part))

    below = vocabulary.withColumn("p", F.log10((F.col("n") - F.lit(discount)) / F.lit(float(max(total, 1)))))
    out, read = None, [vocabulary]
    for size in range(2, depth + 2):
        names = _names(size)
        context, suffix = names[:-1], names[1:]
        counted = stage(count_grams(docs, codes, size, passes, least, max(1, total // BUCKET)), f"grams{size}")
        if counted.isEmpty():
            break
        small = _small(below) if size == 2 else below
        up = small.select(*[F.col(a).alias(b) for a, b in zip(context, suffix, strict=True)], F.col("p").alias("parent"))
        level = counted.join(up, suffix).join(small.select(*context, F.col("n").alias("total")), context).select(*names, "n", "total", "parent")
        value = F.log10((F.col("n") - DISCOUNT) / F.col("total") + F.pow(F.lit(10.0), F.col("back") + F.col("parent")))
        below = stage(with_states(level, context, min_gain).withColumn("p", F.coalesce(value, "parent")), f"scored{size}")
        unstage(counted)
        read.append(below)
        # a context and the n-gram it is have the same count, so a copy of weights holds both rows of a key or none
        both = below.where("back is not null").select(F.xxhash64(*names).alias("key"), "n", (F.col("p") - F.col("parent") - F.col("back")).alias("w"))
        both = both.unionByName(below.where("lead").select(F.xxhash64(*context).alias("key"), F.col("total").alias("n"), F.col("back").alias("w")))
        out = both if out is None else out.unionByName(both)
        if size <= depth:
            both_parts = Marks(below.select(F.xxhash64(*names).alias("key")))
            passes = lambda _, part, marks=both_parts: marks(part)
    if out is None:
        return docs.sparkSession.createDataFrame([], "key long, n long, w double")
    weights = stage(out, "weights")
    unstage(*read)
    return weights


def _dealt(key: np.ndarray, buckets: int) -> Iterator[tuple[int, int, int]]:
    """bucket, begin, end for runs of keys (rising, as unsigned), a bucket being a range of keys."""
    bucket = (key >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)
    begins = np.flatnonzero(np.append(np.ones(min(1, len(key)), bool), bucket[1:] != bucket[:-1]))
    return zip(bucket[begins].tolist(), begins.tolist(), np.append(begins[1:], len(key))[: len(begins)].tolist(), strict=True)


ASKED = pa.schema([("bucket", pa.int64()), ("chunk", pa.int64()), ("rows", pa.int32()), ("block", pa.binary())])


def asking(held: list[tuple[np.ndarray, np.ndarray]], chunk: int, buckets: int) -> list[list]:
    """The columns of ``ASKED`` for keys and which document of the chunk asks for each."""
    key, owner = (np.concatenate(x) for x in zip(*held, strict=True))
    order = np.argsort(key, kind="stable")
    key, owner = key[order], owner[order]
    cuts = list(_dealt(key, buckets))
    return [[b for b, _, _ in cuts], [chunk] * len(cuts), [to - at for _, at, to in cuts], [packed([key[at:to].view(np.int64), owner[at:to]]) for _, at, to in cuts]]


def looked_up(asked: DataFrame, weights: DataFrame, buckets: int) -> DataFrame:
    """row, more_grams: sums of the weights (key, w) of the keys that rows ask for; a row is its chunk and its place there.

    asked: the columns of ``ASKED``.  Keys, owners and sums go in packed blocks, one a chunk and bucket of keys, so
    a lookup takes a few bytes, and what a row gets from a bucket is one sum.  A task holds the weights of one
    bucket, about ``BUCKET`` at most, and meets one block after the other, so many lookups of a key are no large group.
    """

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0

        def flush():
            key, w = (np.concatenate(x) for x in zip(*held, strict=True))
            held.clear()
            order = np.argsort(key, kind="stable")
            key, w = key[order], w[order]
            cuts = list(_dealt(key, buckets))
            made = [[b for b, _, _ in cuts], [None] * len(cuts), [to - at for _, at, to in cuts], [packed([key[at:to].view(np.int64), w[at:to].view(np.int64)]) for _, at, to in cuts]]
            return pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(made, ASKED, strict=True)], schema=ASKED)

        for batch in batches:
            held.append((batch.column(0).to_numpy().view(np.uint64), batch.column(1).to_numpy()))
            rows += batch.num_rows
            if rows > FLUSH_GRAMS:
                yield flush()
                rows = 0
        if rows:
            yield flush()

    answers = pa.schema([("chunk", pa.int64()), ("rows", pa.int32()), ("block", pa.binary())])

    def answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, parts, keys, values = None, [], None, None
        for batch in batches:
            made: list[list] = [[], [], []]
            for bucket, chunk, rows, block in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                key, value = unpacked(block, rows, 2)
                key = key.view(np.uint64)
                if chunk is None:  # weights come before what asks for them
                    if bucket != own:
                        own, parts = bucket, []
                    parts.append((key, value.view(np.float64)))
                    keys = None
                    continue
                if bucket != own:
                    continue
                if keys is None:
                    key_of, w = (np.concatenate(x) for x in zip(*parts, strict=True))
                    keys, at = np.unique(key_of, return_inverse=True)
                    values = np.bincount(at, w, len(keys))
                    parts = []
                at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
                hit = keys[at] == key
                owner, w = value[hit], values[at[hit]]
                who = np.flatnonzero(np.bincount(owner))
                if len(who):
                    sums = np.bincount(owner, w)[who]
                    for column, x in zip(made, (chunk, len(who), packed([who, sums.view(np.int64)])), strict=True):
                        column.append(x)
            yield pa.RecordBatch.from_arrays([pa.array(x, t.type) for x, t in zip(made, answers, strict=True)], schema=answers)

    summed = pa.schema([("row", pa.int64()), ("more_grams", pa.float64())])

    def merge(table: pa.Table) -> pa.Table:
        who, sums = (np.concatenate(x) for x in zip(*(unpacked(b, r, 2) for b, r in zip(table["block"].to_pylist(), table["rows"].to_pylist(), strict=True)), strict=True))
        rows = np.flatnonzero(np.bincount(who))
        return pa.Table.from_arrays([pa.array(rows + (table["chunk"][0].as_py() << 24)), pa.array(np.bincount(who, sums.view(np.float64))[rows])], schema=summed)

    blocks = "bucket long, chunk long, rows int, block binary"
    both = asked.unionByName(weights.select("key", "w").mapInArrow(pack, blocks))
    dealt = both.repartition("bucket").sortWithinPartitions("bucket", F.col("chunk").asc_nulls_first())
    return dealt.mapInArrow(answer, "chunk long, rows int, block binary").groupBy("chunk").applyInArrow(merge, "row long, more_grams double")


def score_documents(docs: DataFrame, depth: int = DEPTH, min_gain: float = MIN_GAIN, least_count: int = MIN_COUNT, most: int = FREQUENT, cache: int = CACHE) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score for each row."""
    words = stage(count_words(docs), "words")
    n, v, once, twice = words.agg(F.sum("c"), F.count(F.lit(1)), F.count_if(F.col("c") == 1), F.count_if(F.col("c") == 2)).first()
    n = n or 0
    least, often = frequent_words(words, most)
    discount = once / (once + 2 * twice) if once and twice else DISCOUNT
    unknown = math.log10(discount * v / n) if n else 0.0
    codes = Codes((w, i) for i, (w, _) in enumerate(often, 1))
    weights = grown_weights(docs, words, codes, sum(c >= least_count for _, c in often), n, discount, depth, min_gain, least_count)
    held, marks = Cache(weights, cache), Marks(weights.select("key"))
    norm = math.log10(n + 0.1 * (v + 1))
    count = np.array([c for _, c in often], float)
    root, base = np.log10((count - discount) / max(n, 1)), np.log10(count + 0.1) - norm

    buckets = max(weights.count() // BUCKET, n // (8 * BUCKET)) + 1
    own = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("known", pa.int64()), ("base", pa.float64()), ("score", pa.float64()), ("rare", pa.list_(pa.string())), ("times", pa.list_(pa.int32())), ("row", pa.int64())])
    both = pa.schema([*own, *ASKED])

    def rows_of(columns: list[list], schema: pa.Schema) -> pa.RecordBatch:
        """A batch of documents or of what they ask for, null in the other's columns."""
        given = dict(zip(schema.names, columns, strict=True))
        size = len(columns[0])
        return pa.RecordBatch.from_arrays([pa.array(given[t.name], t.type) if t.name in given else pa.nulls(size, t.type) for t in both], schema=both)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk, waiting, asked, rows = TaskContext.get().partitionId() << 20, [], 0, 0
        for ids, texts in slices(batches):
            split, codes_of = _codes(texts, codes)
            own_of = np.repeat(np.arange(len(split)), [len(ws) + 1 for ws in split])
            more = np.zeros(len(split))
            for key, inside in grams(codes_of, depth + 1):
                at = np.flatnonzero(inside)
                at = at[marks(key[at])]
                key, owner = key[at], own_of[at]
                hit, w = held(key)
                more += np.bincount(owner[hit], w[hit], len(split))
                waiting.append((key[~hit], owner[~hit] + rows))
                asked += len(waiting[-1][0])
            out: list[list] = [[] for _ in own]
            at = 0
            for i, (doc_id, ws) in enumerate(zip(ids, split, strict=True)):
                mine = codes_of[at : at + len(ws)]
                known = mine[mine < HASHED] - 1
                rare = Counter(ws[k] for k in np.flatnonzero(mine >= HASHED).tolist())
                row = (doc_id, len(ws), len(known), float(base[known].sum()), float(root[known].sum() + more[i]), [w.decode() for w in rare], list(rare.values()), (chunk << 24) + rows + i)
                at += len(ws) + 1
                for column, x in zip(out, row, strict=True):
                    column.append(x)
            yield rows_of(out, own)
            rows += len(split)
            if asked > ASK_GRAMS or rows > ASK_ROWS:
                if asked:
                    yield rows_of(asking(waiting, chunk, buckets), ASKED)
                chunk, waiting, asked, rows = chunk + 1, [], 0, 0
        if asked:
            yield rows_of(asking(waiting, chunk, buckets), ASKED)

    columns = "doc_id long, n_tokens long, known long, base double, score double, rare array<string>, times array<int>, row long"
    scored = stage(documents(docs).mapInArrow(run, f"{columns}, bucket long, chunk long, rows int, block binary"), "scored")
    part = scored.where("bucket is null").drop(*ASKED.names)
    found_grams = stage(looked_up(scored.where("bucket is not null").select(*ASKED.names), weights, buckets), "looked-up")
    asked = part.where(F.size("rare") > 0).select("row", F.explode(F.arrays_zip("rare", "times")).alias("r")).select("row", F.col("r.rare").alias("word"), F.col("r.times").alias("times"))
    found = asked.join(words.where(_step("c") < least), "word", "left")
    new = F.col("c").isNull()
    worth = F.log10(F.coalesce("c", F.lit(0)) + 0.1) - F.lit(norm)
    tree_worth = F.when(new, F.lit(unknown)).otherwise(F.log10((F.col("c") - F.lit(discount)) / F.lit(float(max(n, 1)))))
    times = F.col("times")
    sums = found.groupBy("row").agg(F.sum(times * worth).alias("more"), F.sum(times * tree_worth).alias("more_score"), F.sum(F.when(~new, times).otherwise(0)).alias("more_known"))
    return part.drop("rare", "times").join(sums, "row", "left").join(found_grams, "row", "left").select(
        "doc_id",
        (crc_mod_col("doc_id", FOLDS) == 0).alias("held_out"),
        "n_tokens",
        (F.col("known") + F.coalesce("more_known", F.lit(0))).cast("long").alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("more", F.lit(0.0))).alias("base_score"),
        (F.col("score") + F.coalesce("more_score", F.lit(0.0)) + F.coalesce("more_grams", F.lit(0.0))).alias("score"),
    )
