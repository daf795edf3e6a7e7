"""Best-fit packing of token pieces into sequences, by their lengths alone.

1. Each task tokenizes its documents, cuts only those longer than a sequence, and numbers its pieces
   of each length.
2. Best fit, longest first, needs only how many pieces of each length there are: at most ``CAPACITY``
   numbers, whatever the number of documents.  Pieces of one length are alike, so the driver packs all of them
   as runs; no piece is packed apart from the others, and none is left out.
3. A piece's rank among all of its length, by the counts of the tasks before, gives its place in a run.

Tokenized pieces are staged once, since ranks must not change when a lost task is run again; texts
are never shuffled.  Defined cases: null or empty text is the one piece of the closing id; repeated
rows are packed each; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import os
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import _parse_datatype_string

from .common import documents, slices, stage

CAPACITY, BATCH = 4096, 10_000
MEMO_CHUNKS = 500_000
#: The byte-level alphabet: printable bytes stand for themselves, the others follow from 256.
_PLAIN = [*range(33, 127), *range(161, 173), *range(174, 256)]
_BYTE_LETTERS = {b: 256 + k for k, b in enumerate(b for b in range(256) if b not in _PLAIN)}


class ChunkTokenizer(dict):
    """Ids of a public tokenizer by white-space chunks, which none of its tokens crosses: those met so far, others on demand.

    As the library's own encode: a special token's string in a text is that token.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # tasks are the parallelism here
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.words: dict[str, bytes] = {}  # in lower case
        self.stops: dict[str, bytes] = {}

    def encode_all(self, texts: list[str]) -> list[np.ndarray]:
        if len(self) > MEMO_CHUNKS:
            self.clear()
            self.words.clear()
            self.stops.clear()
        known, out = self.__getitem__, []
        for t in texts:
            # these four are spaces for split(), not for the tokenizer
            parts = [t] if "\x1c" in t or "\x1d" in t or "\x1e" in t or "\x1f" in t else t.split()
            out.append(np.frombuffer(b"".join(map(known, parts)), "<u4"))
        return out

    def __missing__(self, chunk: str) -> bytes:
        """A word of Latin letters in lower case, and the stops after it, which are tokens apart.

        Case and stops thus share a word's ids.  Anything else is one piece as it is.
        """
        word = chunk.rstrip(".,;:!?")
        if word.isalpha() and (word.isascii() or max(word) < "\u0100"):
            low = word.lower()
            ids = self.words.get(low)
            if ids is None:
                # one pre-token, already in lower case: the model alone is needed
                spelled = low if low.isascii() else low.encode().decode("latin-1").translate(_BYTE_LETTERS)
                ids = self.words[low] = _packed([t.id for t in self.model.tokenize(spelled)])
            if len(word) < len(chunk):
                after = chunk[len(word) :]
                more = self.stops.get(after)
                if more is None:
                    more = self.stops[after] = self.whole(after)
                ids += more
        else:
            ids = self.whole(chunk)
        self[chunk] = ids
        return ids

    def whole(self, piece: str) -> bytes:
        return _packed(self.tokenizer.encode(piece, add_special_tokens=False).ids)


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


def fill(counts: list[int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Best fit, longest first, of ``counts[size]`` pieces of every size: runs (size, rank, bin, each, offset).

    A run places the pieces of a size from ``rank`` on: ``each`` of them a bin, from ``bin`` and
    ``offset`` there on.  Bins of the same room are kept as ranges, so the work depends on the number of
    sizes alone: a size cuts at most one range, and a range that it fills loses half its room or more.
    The room left is a bit set of ``capacity + 1`` bits, so the smallest room that suffices is one shift away.
    """
    rooms: dict[int, list[tuple[int, int]]] = {}
    mask, bins, runs = 0, 0, []
    for size in range(capacity, 0, -1):
        left, rank = counts[size], 0
        while left:
            above = mask >> size
            if above:
                room = size + (above & -above).bit_length() - 1
                first, many = rooms[room].pop()
                if not rooms[room]:
                    mask ^= 1 << room
            else:
                room, first = capacity, bins
                many = -(-left // (capacity // size))
                bins += many
            each = room // size
            placed = min(left, many * each)
            runs.append((size, rank, first, each, capacity - room))
            full, over = divmod(placed, each)
            used = full + (over > 0)
            for at, n, now in ((first, full, room - each * size), (first + full, used - full, room - over * size), (first + used, many - used, room)):
                if n and now:
                    rooms.setdefault(now, []).append((at, n))
                    mask |= 1 << now
            rank, left = rank + placed, left - placed
    return runs


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, task int, rank long"


def tokenize(docs: DataFrame, path: str, end_id: int = 1) -> DataFrame:
    """Pieces of documents; ``rank`` numbers those of one length in one ``task`` from 0."""
    schema = to_arrow_schema(_parse_datatype_string(PIECES))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task = TaskContext.get().partitionId()
        tokens, end = ChunkTokenizer(path), np.array([end_id], "<u4")
        seen = [0] * (CAPACITY + 1)
        rows: list[tuple] = []

        def batch():
            return pa.RecordBatch.from_arrays([pa.array(c, x.type) for c, x in zip(zip(*rows, strict=True), schema, strict=True)], schema=schema)

        for ids_of, texts in slices(batches):
            for doc_id, ids in zip(ids_of, tokens.encode_all([t.decode() for t in texts]), strict=True):
                ids = np.concatenate([ids, end])
                for k, at in enumerate(range(0, len(ids), CAPACITY)):
                    part = ids[at : at + CAPACITY]
                    n = len(part)
                    rows.append((doc_id, k, at, n, zlib.crc32(part.tobytes()), task, seen[n]))
                    seen[n] += 1
            if len(rows) >= BATCH:
                yield batch()
                rows = []
        if rows:
            yield batch()

    return documents(docs).mapInArrow(run, PIECES)


PLACED = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"


def place(ranked: DataFrame, runs: list[tuple[int, int, int, int, int]]) -> DataFrame:
    """Sequence and offset of each piece by its rank among all pieces of its length."""
    schema = to_arrow_schema(_parse_datatype_string(PLACED))
    table = np.array(sorted(runs), np.int64).reshape(-1, 5)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        starts = (table[:, 0] << 48) + table[:, 1]
        for b in batches:
            length, rank = (b.column(x).to_numpy(zero_copy_only=False) for x in ("length", "rank"))
            of = table[np.searchsorted(starts, (length << 48) + rank, "right") - 1]
            after, each = rank - of[:, 1], of[:, 3]
            own = [b.column(x) for x in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*own, pa.array(of[:, 2] + after // each), pa.array(of[:, 4] + after % each * length)], schema=schema)

    return ranked.mapInArrow(run, PLACED)


def pack(docs: DataFrame, path: str, end_id: int = 1) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for each piece."""
    pieces = stage(tokenize(docs, path, end_id), "pieces")
    counts = stage(pieces.groupBy("length", "task").agg(F.count(F.lit(1)).alias("n")), "lengths")
    own = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)  # a row a task
    before = counts.select("length", "task", F.coalesce(F.sum("n").over(own), F.lit(0)).alias("before"))
    of = [0] * (CAPACITY + 1)
    for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect():  # at most CAPACITY rows
        of[r["length"]] = r["n"]
    ranked = pieces.join(before, ["length", "task"])
    return place(ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("rank") + F.col("before")).alias("rank")), fill(of, CAPACITY))
