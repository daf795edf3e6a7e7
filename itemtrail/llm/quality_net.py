"""Quality classifier: a byte-level convolutional network in numpy.

Learned filters of ``WIDTH`` bytes run over overlapping chunks that cover the whole document; each
filter is max-pooled in its chunk, a dense layer turns the pooled values into a hidden vector, the
mean over chunks feeds the output unit.  Filters act on one-hot bytes, so a filter bank is a table
of bytes by place and convolution is a sum of table rows; two neighbouring places share one table
of byte pairs when scoring.

Trained on a bounded sample of labelled rows (``SAMPLE_ROWS``, by hash of the id, never the held-out
rows), so the network and its training cost do not grow with the data; scoring maps whole texts.
Defined cases: null or empty text is one chunk of zero bytes and gets a score like any other;
without training rows every score is 0.5; repeated rows are scored each; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, crc_mod_col, documents, map_rows

WIDTH, FILTERS, HIDDEN, CHUNK, OVERLAP = 6, 16, 16, 1024, 64
SAMPLE_ROWS, EPOCHS, RATE, THRESHOLD = 1500, 6, 0.01, 0.3
_SLICE = 1 << 18  # bytes convolved at once


def chunks_of(raw: bytes) -> np.ndarray:
    """Chunks of a text as rows of bytes, the last padded with zeros; neighbours overlap."""
    step = CHUNK - OVERLAP
    n = max(1, -(-(len(raw) - OVERLAP) // step))
    padded = np.zeros((n - 1) * step + CHUNK, np.uint8)
    padded[: len(raw)] = np.frombuffer(raw, np.uint8)[: len(padded)]
    return np.lib.stride_tricks.sliding_window_view(padded, CHUNK)[::step]


class ByteNet:
    def __init__(self, seed: int = 5):
        rng = np.random.default_rng(seed)
        self.conv = rng.normal(0, 0.3, (WIDTH, 256, FILTERS)).astype(np.float32)
        self.bias = np.zeros(FILTERS, np.float32)
        self.dense = rng.normal(0, 0.4, (FILTERS, HIDDEN)).astype(np.float32)
        self.dense_bias = np.zeros(HIDDEN, np.float32)
        self.out = rng.normal(0, 0.4, HIDDEN).astype(np.float32)
        self.out_bias = np.zeros(1, np.float32)
        self.trained = False

    def pairs(self) -> list[np.ndarray]:
        """Tables of byte pairs for scoring: rows b0 * 256 + b1."""
        return [(self.conv[k][:, None] + self.conv[k + 1][None, :]).reshape(65536, FILTERS) for k in range(0, WIDTH, 2)]

    def pooled(self, chunks: np.ndarray, tables: list[np.ndarray]) -> np.ndarray:
        out = np.empty((len(chunks), FILTERS), np.float32)
        rows = max(1, _SLICE // CHUNK)
        for at in range(0, len(chunks), rows):
            c = chunks[at : at + rows].astype(np.int32)
            pair = c[:, :-1] * 256 + c[:, 1:]
            n = CHUNK - WIDTH + 1
            z = tables[0][pair[:, :n]]
            for k in range(1, len(tables)):
                z += tables[k][pair[:, 2 * k : 2 * k + n]]
            out[at : at + rows] = z.max(1)
        return np.maximum(out + self.bias, 0)

    def head(self, pooled: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
        hidden = np.tanh(pooled @ self.dense + self.dense_bias)
        mean = hidden.mean(0)
        return hidden, mean, float(1 / (1 + np.exp(-(mean @ self.out + self.out_bias[0]))))

    def scores(self, texts: list[bytes], tables: list[np.ndarray]) -> list[float]:
        if not self.trained:
            return [0.5] * len(texts)
        out, at = [0.0] * len(texts), 0
        while at < len(texts):
            to, size, group = at, 0, []
            while to < len(texts) and (not group or size + len(texts[to]) <= 4 * _SLICE):
                group.append(chunks_of(texts[to]))
                size += len(texts[to])
                to += 1
            p = self.pooled(np.concatenate(group), tables)
            ends = np.cumsum([len(g) for g in group])
            for k, (e, g) in enumerate(zip(ends, group, strict=True)):
                out[at + k] = self.head(p[e - len(g) : e])[2]
            at = to
        return out

    def fit(self, rows: list[tuple[bytes, int]], epochs: int = EPOCHS, rate: float = RATE) -> ByteNet:
        """Adam on the log loss, classes weighted alike; the gradient of a maximum goes to its place."""
        if not rows or len({y for _, y in rows}) < 2:
            return self
        rng = np.random.default_rng(11)
        share = sum(y for _, y in rows) / len(rows)
        weight = {1: 0.5 / share, 0: 0.5 / (1 - share)}
        names = ("conv", "bias", "dense", "dense_bias", "out", "out_bias")
        first = {k: np.zeros_like(getattr(self, k)) for k in names}
        second = {k: np.zeros_like(getattr(self, k)) for k in names}
        step, n = 0, CHUNK - WIDTH + 1
        data = [(chunks_of(raw), y) for raw, y in rows]
        for _ in range(epochs):
            order = rng.permutation(len(data))
            for at in range(0, len(order), 32):
                grad = {k: np.zeros_like(getattr(self, k)) for k in names}
                batch = [data[i] for i in order[at : at + 32]]
                # of a long text some chunks, drawn anew each time, carry one training step
                drawn = [(c if len(c) <= 6 else c[rng.choice(len(c), 6, replace=False)], y) for c, y in batch]
                stacked = np.concatenate([c for c, _ in drawn]).astype(np.int64)
                z = self.conv[0][stacked[:, :n]]
                for k in range(1, WIDTH):
                    z = z + self.conv[k][stacked[:, k : k + n]]
                place = z.argmax(1)
                top = np.take_along_axis(z, place[:, None], 1)[:, 0] + self.bias
                a = 0
                for c, y in drawn:
                    p, pl, raw = np.maximum(top[a : a + len(c)], 0), place[a : a + len(c)], stacked[a : a + len(c)]
                    a += len(c)
                    hidden, mean, score = self.head(p)
                    e = (score - y) * weight[y] / len(batch)
                    grad["out"] += e * mean
                    grad["out_bias"] += e
                    back = (e * self.out / len(c)) * (1 - hidden**2)
                    grad["dense"] += p.T @ back
                    grad["dense_bias"] += back.sum(0)
                    dp = (back @ self.dense.T) * (p > 0)
                    grad["bias"] += dp.sum(0)
                    r, f = np.nonzero(dp)
                    for k in range(WIDTH):
                        np.add.at(grad["conv"][k], (raw[r, pl[r, f] + k], f), dp[r, f])
                step += 1
                for k in names:
                    first[k] = 0.9 * first[k] + 0.1 * grad[k]
                    second[k] = 0.999 * second[k] + 0.001 * grad[k] ** 2
                    getattr(self, k)[...] -= rate * (first[k] / (1 - 0.9**step)) / (np.sqrt(second[k] / (1 - 0.999**step)) + 1e-8)
        self.trained = True
        return self


def sample(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> list[tuple[bytes, int]]:
    """At most ``rows`` labelled rows that are not held out, chosen by a hash of the id."""
    own = labels.where(F.col("quality").isin(0, 1) & (crc_mod_col("doc_id", 5) != 0)).select(F.col("doc_id").cast("long").alias("doc_id"), "quality")
    share = min(1.0, 1.2 * rows / max(own.count(), 1))
    drawn = F.pmod(F.xxhash64("doc_id", F.lit("quality")), F.lit(1 << 20))
    # ordered, so that both uses below take the same rows
    few = own.withColumn("_drawn", drawn).where(F.col("_drawn") < int(share * (1 << 20)) + 1).orderBy("_drawn", "doc_id", "quality").limit(rows).drop("_drawn")
    chosen = {r[0]: r[1] for r in few.collect()}
    # the ids are bounded, so they go to the scan as a filter
    got = documents(docs).join(F.broadcast(few), "doc_id").select("doc_id", "text").collect() if chosen else []
    return [(r[1].encode(), chosen[r[0]]) for r in sorted(got) if r[0] in chosen]


def classify(docs: DataFrame, net: ByteNet) -> DataFrame:
    """doc_id, held_out, score, predicted for each row."""

    def each():
        tables = net.pairs()

        def f(columns):
            s = net.scores(columns[1], tables)
            return {"doc_id": columns[0], "held_out": [crc_mod(x, 5) == 0 for x in columns[0]], "score": s, "predicted": [int(x >= THRESHOLD) for x in s]}

        return f

    return map_rows(documents(docs), each, "doc_id long, held_out boolean, score double, predicted int")


def score_documents(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return classify(docs, ByteNet().fit(sample(docs, labels)))
