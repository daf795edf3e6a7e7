"""Quality rules by distribution divergence.

A document's character-class histogram and its histogram over common words are compared with a
reference for each language by the Jensen-Shannon distance (base 2, so 0 to 1).  The language
whose words are nearest counts, with its own classes.  A text shorter than the guards is not judged by that histogram: a few words
say nothing about a distribution.  Beside that stand plain counts and the base rule on length and
repetition.

A map over documents without a shuffle: references are small fixed tables, given as a parameter.
Defined cases: null or empty text has no words, fails the base rule and is not kept; repeated rows
are judged each; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import documents, map_rows

SYMBOLS = b"#*$%&|<>"
CLASSES = ("lower", "upper", "digit", "space", "stop", "symbol", "other")

# Shares of the character classes, rounded from good texts of each language, and of the most common
# words (in percent of all words) in running text.
REFERENCES = {
    "en": {
        "classes": (0.795, 0.014, 0.001, 0.166, 0.023, 0.001, 0.000),
        "words": {"the": 6.0, "of": 3.2, "and": 2.7, "to": 2.6, "a": 2.2, "in": 2.0, "is": 1.2, "that": 1.1, "for": 1.0, "it": 0.9, "was": 0.8, "on": 0.8, "are": 0.7, "as": 0.7, "with": 0.7, "be": 0.6, "at": 0.6, "by": 0.6, "this": 0.5, "from": 0.5, "or": 0.4, "not": 0.4},
    },
    "fr": {
        "classes": (0.798, 0.010, 0.001, 0.167, 0.023, 0.001, 0.000),
        "words": {"de": 5.0, "la": 3.0, "le": 2.5, "et": 2.3, "les": 2.0, "des": 1.8, "en": 1.5, "un": 1.2, "du": 1.2, "une": 1.1, "que": 1.0, "est": 0.9, "pour": 0.8, "qui": 0.8, "dans": 0.8, "par": 0.7, "sur": 0.6, "au": 0.6, "il": 0.6, "elle": 0.4, "avec": 0.4, "ou": 0.3},
    },
    "de": {
        "classes": (0.811, 0.012, 0.001, 0.153, 0.022, 0.001, 0.000),
        "words": {"der": 3.5, "die": 3.3, "und": 2.8, "in": 1.8, "den": 1.3, "von": 1.2, "zu": 1.2, "das": 1.1, "mit": 1.0, "ein": 0.8, "eine": 0.8, "im": 0.8, "des": 0.8, "auf": 0.8, "ist": 0.7, "dem": 0.7, "als": 0.6, "auch": 0.6, "nicht": 0.6, "es": 0.5, "an": 0.5, "sich": 0.5},
    },
    "es": {
        "classes": (0.803, 0.012, 0.001, 0.160, 0.023, 0.001, 0.000),
        "words": {"de": 5.5, "la": 3.5, "que": 2.7, "el": 2.6, "en": 2.4, "y": 2.2, "los": 1.5, "las": 1.1, "del": 1.1, "un": 1.0, "por": 0.9, "con": 0.9, "una": 0.8, "para": 0.8, "no": 0.8, "su": 0.7, "al": 0.6, "es": 0.6, "se": 0.6, "lo": 0.5, "como": 0.4, "o": 0.4},
    },
}

MAX_CLASS_DISTANCE, MAX_WORD_DISTANCE = 0.24, 0.29
MIN_CHARS, MIN_WORDS = 200, 100

_CLASS_OF = bytearray([6] * 256)
for _b in range(256):
    _c = chr(_b)
    _CLASS_OF[_b] = 0 if "a" <= _c <= "z" or _b >= 128 else 1 if "A" <= _c <= "Z" else 2 if "0" <= _c <= "9" else 3 if _b in b" \t\n\v\f\r" else 4 if _c in ".,;:!?'\"()-" else 5
_CLASS_OF = bytes(_CLASS_OF)


def js_distance(p: list[float], q: list[float]) -> float:
    """Square root of the Jensen-Shannon divergence, base 2; both sum to 1."""
    d = 0.0
    for a, b in zip(p, q, strict=True):
        m = (a + b) / 2
        if a > 0:
            d += a * math.log2(a / m)
        if b > 0:
            d += b * math.log2(b / m)
    return math.sqrt(max(0.0, d / 2))


class Judge:
    """Distances of one text to the nearest language reference."""

    def __init__(self, references: dict):
        self.classes = [(list(r["classes"])) for r in references.values()]
        self.words = []
        for r in references.values():
            names = [w.encode() for w in r["words"]]
            shares = [x / 100 for x in r["words"].values()]
            self.words.append((names, [*shares, 1 - sum(shares)]))

    def distances(self, raw: bytes, words: list[bytes], chars: int) -> tuple[float | None, float | None]:
        """To the classes and words of one language, the one whose words are nearest; null below a guard.

        A text too short for its words is compared with the classes of the nearest language.
        """
        by_word = self.word_distances(words) if len(words) >= MIN_WORDS else None
        if chars < MIN_CHARS:
            return None, min(by_word) if by_word else None
        by_class = self.class_distances(raw)
        if by_word is None:
            return min(by_class), None
        at = by_word.index(min(by_word))
        return by_class[at], by_word[at]

    def class_distances(self, raw: bytes) -> list[float]:
        mapped = raw.translate(_CLASS_OF)
        counts = [mapped.count(bytes([k])) for k in range(len(CLASSES))]
        # bytes of one code point after the first say nothing new
        counts[0] -= len(raw) - len(raw.decode())
        total = sum(counts) or 1
        p = [c / total for c in counts]
        return [js_distance(p, q) for q in self.classes]

    def word_distances(self, words: list[bytes]) -> list[float]:
        counts = Counter(w.lower().strip(b".,;:!?") for w in words)
        n = len(words) or 1
        out = []
        for names, q in self.words:
            p = [counts[w] / n for w in names]
            out.append(js_distance([*p, max(0.0, 1 - sum(p))], q))
        return out


def counts(raw: bytes) -> tuple[list[bytes], int, int, int, int]:
    """words, word_chars, n_symbols, n_dup_lines, n_repeat_words of a text in UTF-8."""
    words = raw.split()  # bytes split at space and 9 to 13 alone
    chars = len(b"".join(words).decode())
    symbols = sum(map(raw.count, (bytes([s]) for s in SYMBOLS)))
    lines = [x for x in raw.split(b"\n") if x.strip()]
    triples = list(zip(words, words[1:], words[2:], strict=False))
    seen = Counter(triples)
    repeated = 0
    if len(seen) < len(triples):
        reach = 0  # words before this place are counted
        for i, t in enumerate(triples):
            if seen[t] > 1:
                repeated += i + 3 - max(i, reach)
                reach = i + 3
    return words, chars, symbols, len(lines) - len(set(lines)), repeated


SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, class_distance double, word_distance double"


def judge_documents(docs: DataFrame, references: dict = REFERENCES) -> DataFrame:
    """One row a document: the counts, base_failed, kept, and both distances (null: too short)."""

    def each():
        judge = Judge(references)
        names = [x.split()[0] for x in SCHEMA.split(", ")]

        def row(doc_id, raw):
            words, chars, symbols, dup, repeat = counts(raw)
            n = len(words)
            failed = n < 50 or 100 * repeat > 50 * n
            by_class, by_word = judge.distances(raw, words, chars)
            kept = not failed and (by_class or 0) <= MAX_CLASS_DISTANCE and (by_word or 0) <= MAX_WORD_DISTANCE
            return doc_id, n, chars, symbols, dup, repeat, failed, kept, by_class, by_word

        def f(columns):
            rows = [row(*x) for x in zip(*columns, strict=True)]
            return {k: [r[i] for r in rows] for i, k in enumerate(names)}

        return f

    return map_rows(documents(docs), each, SCHEMA)


def keep_good(docs: DataFrame, references: dict = REFERENCES) -> DataFrame:
    """The documents that are kept, all columns as they were; no shuffle, the verdict is per row."""
    columns = docs.columns

    def each():
        judge, k = Judge(references), columns.index("text")

        def good(raw):
            words, chars, _, _, repeat = counts(raw)
            n = len(words)
            if n < 50 or 100 * repeat > 50 * n:
                return False
            by_class, by_word = judge.distances(raw, words, chars)
            return (by_class or 0) <= MAX_CLASS_DISTANCE and (by_word or 0) <= MAX_WORD_DISTANCE

        def f(values):
            keep = [good(x or b"") for x in values[k]]
            return {c: [x for x, y in zip(v, keep, strict=True) if y] for c, v in zip(columns, values, strict=True)}

        return f

    return map_rows(docs, each, docs.schema).select(*[F.col(f"`{c}`") for c in columns])
