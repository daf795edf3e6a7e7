"""Language identification by interpolated Kneser-Ney character models in sorted hash arrays.

Each learned language gets a character n-gram model over words (letters only, lower case, with
boundary marks), order ``ORDER``, absolute discounting with one discount an order, lower orders by
continuation counts.  All n-grams of a model lie in sorted arrays of 64-bit hashes with their log
probabilities; a score is found by binary search.  A text's cross-entropy under a model is the sum
over its words divided by its letters and boundaries; the lowest wins.  The score is the calibrated
posterior over languages, times a rejection factor that falls when even the best model's
cross-entropy is above what texts of its language that the fit did not see show.

The models are fitted on a bounded sample of labelled rows (``SAMPLE_ROWS``, the least by a hash of
the row, so the same ones however the table is laid out); every ``KEPT``-th of them is kept from the
counts and calibrates the rejection and how many symbols count as evidence.  Prediction is a map over
whole documents.
Defined cases: null text, or text without a letter, is ``und`` with score 0; without any training
row every text is ``und``; repeated rows are predicted each; extra columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter, defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_mod, crc_mod_col, documents, map_rows

ORDER, SAMPLE_ROWS, KEPT = 4, 2000, 5
#: Symbols that may count as evidence at most; the calibration picks one.
EVIDENCE = (5, 10, 20, 30, 60)
MEMO_WORDS = 300_000
_NOT_LETTERS = re.compile(r"[\W\d_]+")
_MUL = np.uint64(0x9E3779B97F4A7C15)


def words_of(text: str) -> list[str]:
    return _NOT_LETTERS.sub(" ", text.lower()).split()


def _hash_step(h: np.ndarray, c: np.ndarray) -> np.ndarray:
    h = (h ^ c) * _MUL
    return h ^ (h >> np.uint64(29))


def ngram_hashes(words: list[str]) -> tuple[np.ndarray, list[np.ndarray], np.ndarray]:
    """For each symbol of each padded word: its word, hashes of its 1- to ORDER-grams, reach.

    A word is ^word$ ; ^ is context only.  reach is the longest n-gram inside the word.
    """
    text = "".join(f"^{w}$" for w in words)
    codes = np.frombuffer(text.encode("utf-32-le"), "<u4").astype(np.uint64)
    lengths = np.array([len(w) + 2 for w in words])
    starts = np.repeat(np.cumsum(lengths) - lengths, lengths)
    place = np.arange(len(codes)) - starts
    word = np.repeat(np.arange(len(words)), lengths)
    real = np.flatnonzero(place > 0)
    out = []
    for n in range(1, ORDER + 1):
        h = np.full(len(real), n, np.uint64)
        for back in range(n - 1, -1, -1):
            h = _hash_step(h, codes[np.maximum(real - back, 0)])
        out.append(h)
    return word[real], out, np.minimum(place[real] + 1, ORDER)


def _sums(keys: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    unique, at = np.unique(keys, return_inverse=True)
    return unique, np.bincount(at, weights, len(unique))


class KneserNey:
    """One language's model: for each order sorted hashes and log10 probabilities and back-offs."""

    def __init__(self, counts: Counter):
        words = [w for w, _ in counts.most_common()]
        weight = np.array([counts[w] for w in words], float)
        word, grams, reach = ngram_hashes(words)
        w = weight[word]
        context = self._contexts(words)
        raw = {}
        for n in range(ORDER, 0, -1):
            use = reach >= n
            full = use & (reach == n) if n < ORDER else use  # an n-gram at the word's start has no longer history
            # own counts at the top order and at the start, continuation counts elsewhere
            keys, c = _sums(grams[n - 1][full], w[full])
            if n < ORDER:
                longer = reach > n
                pairs = np.unique(np.stack([grams[n][longer], grams[n - 1][longer]]), axis=1)
                k2, c2 = _sums(pairs[1], np.ones(pairs.shape[1]))
                keys, c = _sums(np.concatenate([keys, k2]), np.concatenate([c, c2]))
            raw[n] = keys, c
        self.tables = []
        vocabulary = max(2, len(raw[1][0]))
        below: tuple | None = None
        for n in range(1, ORDER + 1):
            keys, c = raw[n]
            n1, n2 = (c == 1).sum(), (c == 2).sum()
            d = n1 / (n1 + 2 * n2) if n1 and n2 else 0.5
            # context and shorter n-gram of each key, from any place where it stands
            use = np.flatnonzero(reach >= n)
            first = use[np.unique(grams[n - 1][use], return_index=True)[1]]
            ctx = context[n - 1][first]
            ck, at = np.unique(ctx, return_inverse=True)
            total, kinds = np.bincount(at, c, len(ck)), np.bincount(at, minlength=len(ck))
            p = (c - d).clip(0) / total[at]
            lam = d * kinds / total
            if below is None:
                self.floor = float(lam[0] / (vocabulary + 1))
                p = p + self.floor
            else:
                short = grams[n - 2][first]
                p = p + lam[at] * below[1][np.searchsorted(below[0], short)]
            below = keys, p
            self.tables.append((keys, np.log10(p), ck, np.log10(lam)))

    @staticmethod
    def _contexts(words: list[str]) -> list[np.ndarray]:
        """Hash of the n-1 symbols before each symbol, n = 1 to ORDER."""
        text = "".join(f"^{w}$" for w in words)
        codes = np.frombuffer(text.encode("utf-32-le"), "<u4").astype(np.uint64)
        lengths = np.array([len(w) + 2 for w in words])
        place = np.arange(len(codes)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
        real = np.flatnonzero(place > 0)
        out = []
        for n in range(1, ORDER + 1):
            h = np.full(len(real), n + 100, np.uint64)
            for back in range(n - 1, 0, -1):
                h = _hash_step(h, codes[np.maximum(real - back, 0)])
            out.append(h)
        return out

    def cost(self, n_words: int, word: np.ndarray, grams: list, reach: np.ndarray, contexts: list) -> np.ndarray:
        """Minus log10 probability of each word."""
        logp = np.full(len(word), np.log10(self.floor))
        for n, (keys, lp, ck, lam) in enumerate(self.tables, 1):
            at = np.searchsorted(keys, grams[n - 1]).clip(0, len(keys) - 1)
            found = (keys[at] == grams[n - 1]) & (reach >= n)
            ct = np.searchsorted(ck, contexts[n - 1]).clip(0, len(ck) - 1)
            seen = (ck[ct] == contexts[n - 1]) & (reach >= n)
            if n > 1:
                logp = np.where(seen, logp + lam[ct], logp)
            logp = np.where(found, lp[at], logp)
        return -np.bincount(word, logp, n_words)


class LanguageModels:
    def __init__(self, rows: list[tuple[str, str]]):
        """rows: (lang, text).  A language with fewer than ``KEPT`` texts is calibrated on its own."""
        by, kept, seen = defaultdict(Counter), [], Counter()
        for lang, text in rows:
            seen[lang] += 1
            if seen[lang] % KEPT:
                by[lang].update(words_of(text))
            else:
                kept.append((lang, text))
        self.names = sorted(k for k, c in by.items() if c)
        self.models = [KneserNey(by[k]) for k in self.names]
        self.limit, self.evidence = [float("inf")] * len(self.names), EVIDENCE[0]
        self._calibrate(kept)

    def _calibrate(self, kept: list[tuple[str, str]]) -> None:
        measured = []
        for lang, text in kept:
            ws = words_of(text)
            if lang in self.names and ws:
                sizes = np.array([len(w) + 1 for w in ws])
                measured.append((self.names.index(lang), self._costs(ws).sum(0) / sizes.sum(), sizes.sum()))
        for i in range(len(self.names)):
            own = [entropy[i] for k, entropy, _ in measured if k == i]
            if own:
                self.limit[i] = float(np.quantile(own, 0.95) + np.std(own))

        def loss(most: int) -> float:
            out = 0.0
            for k, entropy, symbols in measured:
                odds = -np.log(10) * (entropy - entropy.min()) * min(symbols, most)
                out += np.log(np.exp(odds).sum()) - odds[k]
            return out

        self.evidence = min(EVIDENCE, key=loss) if measured else EVIDENCE[-2]

    def _costs(self, words: list[str]) -> np.ndarray:
        word, grams, reach = ngram_hashes(words)
        contexts = KneserNey._contexts(words)
        return np.stack([m.cost(len(words), word, grams, reach, contexts) for m in self.models], 1)

    def open(self) -> LanguageModels:
        if not hasattr(self, "at"):
            self.at: dict[str, int] = {}
            self.table = np.zeros((MEMO_WORDS, len(self.names) + 1), np.float32)
        return self

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        self.open()
        split = [words_of(t or "") for t in texts]
        if not self.names:
            return [("und", 0.0)] * len(texts)
        new = list({w for ws in split for w in ws if w not in self.at})
        if len(self.at) + len(new) > MEMO_WORDS:
            self.at.clear()
            new = list({w for ws in split for w in ws})
            if len(new) > len(self.table):
                self.table = np.zeros((len(new), self.table.shape[1]), np.float32)
        for k in range(0, len(new), 20_000):
            some = new[k : k + 20_000]
            first = len(self.at)
            self.table[first : first + len(some), :-1] = self._costs(some)
            self.table[first : first + len(some), -1] = [len(w) + 1 for w in some]
            self.at.update(zip(some, range(first, first + len(some)), strict=True))
        out = []
        for ws in split:
            if not any(c.isalpha() for w in ws for c in w):
                out.append(("und", 0.0))
                continue
            sums = self.table[np.fromiter(map(self.at.__getitem__, ws), np.int64, len(ws))].sum(0, dtype=np.float64)
            entropy = sums[:-1] / sums[-1]
            best = int(entropy.argmin())
            odds = np.exp(-np.log(10) * (entropy - entropy[best]) * min(sums[-1], self.evidence))
            excess = max(0.0, entropy[best] - self.limit[best])
            out.append((self.names[best], float(np.exp(-2 * excess) / odds.sum())))
        return out


def sample(docs: DataFrame, rows: int = SAMPLE_ROWS) -> list[tuple[str, str]]:
    """The ``rows`` labelled training rows that come first by a hash of the row, in that order."""
    fit = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (crc_mod_col("doc_id", 4) != 2))
    by = F.xxhash64(F.col("doc_id").cast("long"), F.lit("language"))
    n = fit.count()
    share = min(1.0, 1.2 * rows / max(n, 1) + 100 / max(n, 1))
    chosen = fit.select("lang", "text", by.alias("by")).where(F.pmod("by", F.lit(1 << 20)) < int(share * (1 << 20)) + 1)
    return [(r[0], r[1]) for r in chosen.orderBy("by", "lang", "text").limit(rows).select("lang", "text").collect()]


def identify(docs: DataFrame, models: LanguageModels) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row."""

    def each():
        models.open()

        def f(columns):
            got = models.predict([t.decode() for t in columns[1]])
            return {"doc_id": columns[0], "held_out": [crc_mod(x, 4) == 2 for x in columns[0]], "lang_pred": [g[0] for g in got], "score": [g[1] for g in got]}

        return f

    return map_rows(documents(docs), each, "doc_id long, held_out boolean, lang_pred string, score double")


def predict_documents(docs: DataFrame) -> DataFrame:
    return identify(docs, LanguageModels(sample(docs)))
