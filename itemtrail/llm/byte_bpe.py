"""Byte-level BPE encoding and decoding with a two-tier lookup.

Tier one: a minimal perfect hash over the vocabulary resolves a pre-token that is itself a
vocabulary entry.  Tier two: any other pre-token is merged by a heap of candidate pairs over a
doubly linked list of its bytes.  Both tiers give the ids that the rank file defines; a bounded
memo in each Python worker keeps the ids of text units met before, from one task to the next.

The work is a map over documents: no shuffle, memory per task bounded by the memo and one slice of
rows.  The hash tables are a few hundred KB whatever the data, so they travel with the task.

Defined cases: a null or empty text has no ids (n_tokens 0); repeated rows are encoded each; an
empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
import re
from itertools import chain

import numpy as np
import regex
import xxhash
from pyspark.sql import DataFrame

from .common import AgedMemo, Memo, documents, map_rows

MEMO_UNITS = 700_000
_LOW = 0xFFFFFFFF
#: the encoder that this Python process has open; at most one, so its memos stay bounded
_OPEN: dict[bytes, ByteBPE] = {}


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}


class PerfectHash:
    """Hash and displace: n keys onto n slots without collisions.

    Keys fall into buckets by the high half of a 64-bit hash; each bucket, largest first, looks for
    the smallest displacement that puts all its keys on free slots.
    """

    def __init__(self, keys: list[bytes], per_bucket: int = 4):
        n = self.n = len(keys)
        self.buckets = max(1, n // per_bucket)
        self.shift = np.zeros(self.buckets, np.int64)
        self.at = np.full(n, -1, np.int64)
        full = np.array([xxhash.xxh64_intdigest(k, 7) for k in keys], np.uint64)
        high, low = (full >> np.uint64(32)).astype(np.int64), (full & np.uint64(_LOW)).astype(np.int64)
        bucket = high % self.buckets
        order = np.argsort(bucket, kind="stable")
        ends = np.searchsorted(bucket[order], np.arange(self.buckets + 1))
        sizes = np.diff(ends)
        taken = np.zeros(n, bool)
        for b in np.argsort(-sizes, kind="stable"):
            if sizes[b] < 2:
                break
            own, d = order[ends[b] : ends[b + 1]], 0
            while True:
                # a block of displacements at once; one row for each
                slots = self._slots(low[own][None, :], np.arange(d, d + 256)[:, None])
                s = np.sort(slots, 1)
                fits = ~taken[slots].any(1) & (s[:, 1:] != s[:, :-1]).all(1)
                if fits.any():
                    row = int(fits.argmax())
                    break
                d += 256
            self.shift[b] = d + row
            taken[slots[row]] = True
            self.at[slots[row]] = own
        # a bucket of one key names its slot itself
        single = np.flatnonzero(sizes == 1)
        free = np.flatnonzero(~taken)[: len(single)]
        self.shift[single] = -1 - free
        self.at[free] = order[ends[single]]
        self._shift, self._at = self.shift.tolist(), self.at.tolist()

    def _slots(self, low, shift):
        return ((low ^ (shift * 0x9E3779B1 & _LOW)) * 0x5BD1E995 >> 11) % self.n

    def __call__(self, key: bytes) -> int:
        """The only index that the key can have; the caller compares the bytes."""
        h = xxhash.xxh64_intdigest(key, 7)
        shift = self._shift[(h >> 32) % self.buckets]
        return self._at[-1 - shift if shift < 0 else self._slots(h & _LOW, shift)]


class ByteBPE:
    """Encoder and decoder for a rank file; pattern splits a text before the merges."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.tokens = list(ranks)
        self.ids = [ranks[t] for t in self.tokens]
        self.ranks, self.pattern = ranks, pattern
        self.bytes_of = {i: t for t, i in ranks.items()}
        self.hash = PerfectHash(self.tokens)
        self.key = hashlib.sha256(repr((pattern, sorted(ranks.items()))).encode()).digest()

    def __getstate__(self):
        # what open() adds stays in its process
        return {k: v for k, v in self.__dict__.items() if k in ("tokens", "ids", "ranks", "pattern", "bytes_of", "hash", "key")}

    def open(self) -> ByteBPE:
        """The encoder of this vocabulary and pattern in this process, with compiled patterns and memos."""
        if self.key not in _OPEN:
            _OPEN.clear()
            _OPEN[self.key] = self
            self.fine = regex.compile(self.pattern).findall
            # units that no pre-token crosses: a run of non-spaces with one space before, or spaces
            self.coarse = re.compile(r" ?\S+|\s+(?!\S)|\s+").findall
            # for these four separators alone re and the rank file's pattern differ on white space
            self.odd = re.compile("[\x1c-\x1f]").search
            self.coarse_odd = regex.compile(r" ?\S+|\s+(?!\S)|\s+").findall
            self.single = [self.ranks[bytes([b])] for b in range(256)]
            self.pair = Memo(lambda ab: self.ranks.get(self.bytes_of[ab >> 20] + self.bytes_of[ab & 0xFFFFF], -1), 1_000_000)
            self.pieces = AgedMemo(self._piece, MEMO_UNITS // 2)
            self.units = AgedMemo(self._unit, MEMO_UNITS)
        return _OPEN[self.key]

    def whole(self, piece: bytes) -> int:
        """Tier one: the id of a piece that is in the vocabulary, or -1."""
        at = self.hash(piece)
        return self.ids[at] if self.tokens[at] == piece else -1

    def merge(self, piece: bytes) -> list[int]:
        """Tier two: repeatedly join the leftmost adjacent pair of lowest rank."""
        ids, pair = list(map(self.single.__getitem__, piece)), self.pair
        n = len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        # a candidate is one integer, its rank above its place; a narrow one where the piece is short
        width = n.bit_length()
        mask = (1 << width) - 1
        heap = [r << width | i for i, r in enumerate([pair[a << 20 | b] for a, b in zip(ids, ids[1:], strict=False)]) if r >= 0]
        heapq.heapify(heap)
        pop, push = heapq.heappop, heapq.heappush
        while heap:
            x = pop(heap)
            i, r = x & mask, x >> width
            j = after[i]
            if j >= n or ids[i] < 0 or pair[ids[i] << 20 | ids[j]] != r:
                continue  # one of the two has changed since
            ids[i], ids[j] = r, -1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                if (s := pair[r << 20 | ids[k]]) >= 0:
                    push(heap, s << width | i)
            h = before[i]
            if h >= 0 and (s := pair[ids[h] << 20 | r]) >= 0:
                push(heap, s << width | h)
        return [x for x in ids if x >= 0]

    def _piece(self, piece: str) -> list[int]:
        raw = piece.encode()
        i = self.whole(raw)
        return [i] if i >= 0 else self.merge(raw)

    def _unit(self, unit: str) -> tuple[int, ...]:
        return tuple(chain.from_iterable(map(self.pieces.__getitem__, self.fine(unit))))

    def encode(self, text: str) -> list[int]:
        own = self.open()
        return list(chain.from_iterable(map(own.units.__getitem__, (own.coarse_odd if own.odd(text) else own.coarse)(text))))

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, ids))


def encode_documents(docs: DataFrame, ranks: dict[bytes, int], pattern: str) -> DataFrame:
    """doc_id, ids array<int>, decoded binary for each row."""
    bpe = ByteBPE(ranks, pattern)

    def each():
        own = bpe.open()

        def f(columns):
            ids = [own.encode(t.decode()) for t in columns[1]]
            return {"doc_id": columns[0], "ids": ids, "decoded": [own.decode(x) for x in ids]}

        return f

    return map_rows(documents(docs), each, "doc_id long, ids array<int>, decoded binary")


def encode_digests(docs: DataFrame, ranks: dict[bytes, int], pattern: str) -> DataFrame:
    """As encode_documents, with digests in place of the ids and bytes."""
    bpe = ByteBPE(ranks, pattern)

    def each():
        own = bpe.open()
        text_of = {i: str(i) for i in own.ids}

        def f(columns):
            n, shas, back = [], [], []
            for t in columns[1]:
                ids = own.encode(t.decode())
                n.append(len(ids))
                shas.append(hashlib.sha256(" ".join(map(text_of.__getitem__, ids)).encode()).hexdigest())
                back.append(hashlib.sha256(own.decode(ids)).hexdigest())
            return {"doc_id": columns[0], "n_tokens": n, "ids_sha256": shas, "decoded_sha256": back}

        return f

    return map_rows(documents(docs), each, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
