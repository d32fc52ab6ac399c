"""Operator 9: find secrets in whole texts, by patterns and by sliding-window entropy.

Three patterns give the base spans. Beside them, candidate strings (runs of 20 or more key
characters that no base span covers) are read through a window of ``WIDTH`` characters, whose
Shannon entropy is kept up to date from the counts of the characters that leave and enter; stretches
of windows above the limit of their character class are spans too, unless the allow list explains
the string. So entropy spans never overlap base spans, and what is left of a run beside a base span
is scanned on its own.

Spans are counted in code points, the end exclusive. Base spans always stay.

Defined cases: a null text is an empty one and has no span; texts are scanned whole whatever their
length, in time linear in it (no pattern of the allow list can match a string in two ways); repeated
rows are scanned one by one.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# The base patterns.
ASSIGN = re.compile(r"""(?ai)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "entropy")
HINTS = ("passw", "secret", "token", "api")

CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
WIDTH = 20
#: Bits a character that a window must exceed, by the class of its characters.
LIMITS = {"hex": 2.9, "alnum": 3.6, "base64": 3.6}
HEX_CHARS = frozenset("0123456789abcdefABCDEF")
#: What is no secret however it looks: uuids, dates, words joined by marks, paths, camel case.
_PART = r"(?:[A-Z]?[a-z]*|[A-Z]{2,}|[0-9]{1,4})"
ALLOWED = [
    re.compile(r"[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}"),
    re.compile(r"[0-9_/=+-]+"),
    re.compile(rf"{_PART}(?:[-_/=+]{_PART})*"),
    re.compile(r"[A-Z]?[a-z]+(?:[A-Z][a-z]+)*[0-9]{0,4}"),
]
_PARTS = [0.0] + [c * math.log2(c) for c in range(1, WIDTH + 1)]


def char_class(window: set[str]) -> str | None:
    """The class whose limit holds; None for windows that are too plain to be keys."""
    if window <= HEX_CHARS:
        return "hex"
    kinds = sum((any(c.isdigit() for c in window), any(c.islower() for c in window), any(c.isupper() for c in window)))
    if kinds < 2 or not any(c.isdigit() for c in window):
        return None
    return "base64" if window & set("+/=") else "alnum"


def entropy_spans(text: str, covered: list[tuple[int, int]] = (), width: int = WIDTH, allowed: list[re.Pattern] = ALLOWED) -> list[tuple[int, int]]:
    """Stretches of windows above their limit, in the parts of candidate strings that ``covered``
    (sorted by start) leaves."""
    found: list[tuple[int, int]] = []
    k, last = 0, len(covered)
    for m in CANDIDATE.finditer(text):
        at, end = m.span()
        while k < last and covered[k][1] <= at:
            k += 1
        j = k
        while at < end:  # from one covered stretch to the next
            stop = max(at, min(end, covered[j][0])) if j < last else end
            if stop - at >= width and not any(p.fullmatch(text, at, stop) for p in allowed):
                _scan_run(text[at:stop], at, width, found)
            if stop == end or j == last:
                break
            at = max(at, covered[j][1])
            j += 1
    return found


def _scan_run(run: str, base: int, width: int, found: list[tuple[int, int]]) -> None:
    counts: dict[str, int] = {}
    total = 0.0  # the sum of c * log2(c) over the counts, none of which exceeds ``width``
    for i, c in enumerate(run):
        if i >= width:
            n = counts[old := run[i - width]]
            total += _PARTS[n - 1] - _PARTS[n]
            if n == 1:
                del counts[old]
            else:
                counts[old] = n - 1
        n = counts.get(c, 0)
        counts[c] = n + 1
        total += _PARTS[n + 1] - _PARTS[n]
        if i >= width - 1 and math.log2(width) - total / width > LIMITS["hex"]:
            kind = char_class(set(counts))
            if kind and math.log2(width) - total / width > LIMITS[kind]:
                a, b = base + i - width + 1, base + i + 1
                if found and found[-1][1] >= a:
                    found[-1] = (found[-1][0], b)
                else:
                    found.append((a, b))


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, end, kind) of the three patterns, by start, then kind."""
    found = []
    low = text.lower()
    if any(h in low for h in HINTS):
        found += [(m.start(), m.end(), 0) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    if "AKIA" in text:
        found += [(m.start(), m.end(), 1) for m in ACCESS.finditer(text)]
    found += [(m.start(), m.end(), 2) for m in HEX.finditer(text)]
    return sorted(found, key=lambda s: (s[0], s[2]))


def written(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, b, k in spans)


def scan(text: str) -> tuple[list[tuple[int, int, int]], list[tuple[int, int, int]]]:
    """The base spans, and all spans."""
    base = base_spans(text)
    more = [(a, b, 3) for a, b in entropy_spans(text, [(a, b) for a, b, _ in base])]
    return base, sorted(base + more, key=lambda s: (s[0], s[2])) if more else base


def scan_secrets(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, n_entropy, base_sha256, spans."""
    kind = docs.schema[doc_id].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for text in batch.column(1).to_pylist():
                base, spans = scan(text or "")
                counts = [sum(s[2] == k for s in spans) for k in range(4)]
                rows.append((*counts, hashlib.sha256(written(base).encode()).hexdigest(), written(spans)))
            columns = list(zip(*rows, strict=True)) or [[]] * 6
            yield pa.RecordBatch.from_pydict({"doc_id": batch.column(0)} | {
                name: pa.array(c, pa.int64() if i < 4 else pa.string())
                for i, (name, c) in enumerate(zip(("n_assign", "n_access", "n_hex", "n_entropy", "base_sha256", "spans"), columns, strict=True))
            })

    shape = f"doc_id {kind}, n_assign bigint, n_access bigint, n_hex bigint, n_entropy bigint, base_sha256 string, spans string"
    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, shape)


def redact(text: str, mask: str = "[SECRET]") -> str:
    """The text with each span replaced."""
    out, at = [], 0
    for a, b, _ in scan(text)[1]:
        if a >= at:
            out += [text[at:a], mask]
        at = max(at, b)
    return "".join([*out, text[at:]])
