"""Secret scans: three base patterns and a token-efficiency test.

A run of characters that a byte-level vocabulary can only spell in short tokens is close to random.
Runs of 20 or more characters of ``[A-Za-z0-9+/_=-]``, whatever characters they hold, are encoded; at
most ``MAX_RATIO`` characters a token marks a secret, after known digests (pure hex or decimal), UUIDs
and identifiers made of words and short numbers are left out.
Spans of the base patterns always stay; a found run is added only where it meets none of them.

A map over documents without a shuffle.  Defined cases: null or empty text has no spans; repeated
rows are scanned each; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .byte_bpe import ByteBPE
from .common import documents, map_rows

MAX_RATIO = 2.0
KINDS = ("assign", "access", "hex", "random")
_ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A)
_KEYWORDS = ("passw", "secret", "token", "api")
_ACCESS, _HEX = re.compile("AKIA[A-Z0-9]{14,}"), re.compile("[0-9a-f]{16,}")
_RUN = re.compile("[A-Za-z0-9+/_=-]{20,}")
_DIGEST = re.compile("[0-9a-fA-F]+|[0-9_=+/-]+|[0-9a-fA-F]{8}(-[0-9a-fA-F]{4}){3}-[0-9a-fA-F]{12}")
_WORDLIKE = re.compile(r"([A-Za-z][a-z]+|[A-Z]+|[0-9]{1,4})([-_/+=]+([A-Za-z][a-z]+|[A-Z]+|[0-9]{1,4}))+[-_/+=]*")


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind's number, end) of the base patterns, by start and kind; failing matches drop."""
    found = []
    low = text.lower()
    if any(k in low for k in _KEYWORDS):
        found += [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end() - m.start(2) >= 12]
    at = 0
    for w in text.split():  # neither pattern below can cross white space
        if len(w) >= 16:
            i = text.index(w, at)
            at = i + len(w)
            if "AKIA" in w:
                found += [(i + m.start(), 1, i + m.end()) for m in _ACCESS.finditer(w)]
            found += [(i + m.start(), 2, i + m.end()) for m in _HEX.finditer(w)]
    return sorted(found)


def random_runs(text: str, bpe: ByteBPE, base: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    found, at = [], 0
    for w in text.split():
        if len(w) < 20:
            continue
        i = text.index(w, at)
        at = i + len(w)
        for m in _RUN.finditer(w):
            run = m[0]
            if _DIGEST.fullmatch(run) or _WORDLIKE.fullmatch(run):
                continue
            s, e = i + m.start(), i + m.end()
            if len(run) <= MAX_RATIO * len(bpe.encode(run)) and not any(a < e and s < b for a, _, b in base):
                found.append((s, 3, e))
    return found


def spelled(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{s}:{e}" for s, k, e in spans)


def scan(docs: DataFrame, ranks: dict[bytes, int], pattern: str) -> DataFrame:
    """doc_id, counts of the base kinds, base_sha256, spans, n_random."""
    bpe = ByteBPE(ranks, pattern)

    def each():
        bpe.open()

        def f(columns):
            out = {k: [] for k in ("n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_random")}
            for raw in columns[1]:
                text = raw.decode()
                base = base_spans(text)
                more = random_runs(text, bpe, base)
                for k, name in enumerate(("n_assign", "n_access", "n_hex")):
                    out[name].append(sum(x[1] == k for x in base))
                out["base_sha256"].append(hashlib.sha256(spelled(base).encode()).hexdigest())
                out["spans"].append(spelled(sorted(base + more)))
                out["n_random"].append(len(more))
            return {"doc_id": columns[0]} | out

        return f

    return map_rows(documents(docs), each, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, n_random long")


def redact(docs: DataFrame, ranks: dict[bytes, int], pattern: str, mark: str = "[secret]") -> DataFrame:
    """The documents with every span replaced by mark; columns stay, n_chars follows the text."""
    bpe = ByteBPE(ranks, pattern)

    def clean(text: str) -> str:
        base = base_spans(text)
        parts, at = [], 0
        for s, _, e in sorted(base + random_runs(text, bpe, base)):
            if s >= at:
                parts += [text[at:s], mark]
            at = max(at, e)
        return "".join([*parts, text[at:]])

    columns = docs.columns

    def each():
        bpe.open()
        k = columns.index("text")

        def f(values):
            values[k] = [None if x is None else clean(x.decode()) for x in values[k]]
            return dict(zip(columns, values, strict=True))

        return f

    out = map_rows(docs, each, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in columns else out
