"""Operator 5: benchmark decontamination by a broadcast hash set of normalised test n-grams.

The benchmark's windows of ``size`` words (an item of fewer words is one window) are kept by the
rolling hash of their words' numbers. A document is cut into words, the words into numbers (0: not
in the benchmark), and only where a whole window of known words stands is its hash looked up; a
hit is verified on the words themselves.

The hash set is broadcast in blocks of about ``block_chars`` characters of benchmark text. A
larger benchmark is scanned for block by block: the rows go through one map for each block and
carry what was found, so nothing is shuffled or joined. After ``CHAINED`` maps they are written,
so that a task never holds the sets of more blocks than that, however large the benchmark is.

Defined cases: null text or item text has no words; an item without words has no window; an item
with a null id is named ``null``; repeated items count once by id; an empty benchmark hits nothing;
repeated documents are judged one by one.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage_table

#: Characters of benchmark text in one broadcast set: under 100 MB in a worker.
BLOCK_CHARS = 8_000_000
#: Sets that a task holds at once.
CHAINED = 3

#: Lower-cases A-Z, leaves 0-9, a-z and all bytes of letters beyond ASCII, and blanks the rest.
_TABLE = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
_PRIME = np.uint64(0x9E3779B97F4A7C15)


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").translate(_TABLE).split()


class WindowSet:
    """The windows of some items, ready to be scanned for: arrays of about 30 bytes for each window.

    For each window length ``n``, the distinct windows stand in the order of their hashes; ``first``
    is where one of each begins in ``text``, and ``owners[ends[i]:ends[i + 1]]`` are its items.
    """

    def __init__(self, items: list[tuple[str, str | None]], size: int):
        self.numbers: dict[bytes, int] = {}
        self.names = [name for name, _ in items]
        ids = [np.array([self.numbers.setdefault(w, len(self.numbers) + 1) for w in words(text)], np.int32) for _, text in items]
        lengths = np.array([len(i) for i in ids], np.int64)
        offsets = np.cumsum(lengths) - lengths
        self.text = np.concatenate([np.empty(0, np.int32), *ids])
        widths = np.minimum(lengths, size)
        self.windows = {}
        for n in np.unique(widths[widths > 0]).tolist():
            own = np.flatnonzero(widths == n)
            counts = lengths[own] - n + 1
            owners = np.repeat(own, counts).astype(np.int32)
            starts = np.arange(counts.sum()) + np.repeat(offsets[own] - np.cumsum(counts) + counts, counts)
            hashes = self._rolled(self.text, starts, n)
            # words settle the order of windows whose hashes agree
            order = np.lexsort([*(self.text[starts + i] for i in range(n)), hashes])
            owners, starts, hashes = owners[order], starts[order], hashes[order]
            new = np.ones(len(starts), bool)
            new[1:] = hashes[1:] != hashes[:-1]
            for i in range(n):
                new[1:] |= self.text[starts[1:] + i] != self.text[starts[:-1] + i]
            heads = np.flatnonzero(new)
            deepest = int(np.unique(hashes[heads], return_counts=True)[1].max())
            self.windows[n] = hashes[heads], starts[heads], np.append(heads, len(starts)), owners, deepest

    @staticmethod
    def _rolled(ids: np.ndarray, starts: np.ndarray, n: int) -> np.ndarray:
        out = np.zeros(len(starts), np.uint64)
        for i in range(n):
            out = out * _PRIME + ids[starts + i].astype(np.uint64)
        return out

    def scan(self, tokens: list[bytes]) -> tuple[np.ndarray | None, set[str]]:
        """Which words are hit (None: none), and the items with windows that occur."""
        ids = np.fromiter(map(self.numbers.get, tokens, repeat(0)), np.int32, len(tokens))
        known = np.concatenate(([0], np.cumsum(ids > 0)))
        hit, names = None, set()
        for n, (hashes, first, ends, owners, deepest) in self.windows.items():
            starts = np.flatnonzero(known[n:] - known[:-n] == n) if len(ids) >= n else ()
            if not len(starts):
                continue
            rolled = self._rolled(ids, starts, n)
            place = np.searchsorted(hashes, rolled)
            for _ in range(deepest):
                inside = place < len(hashes)
                inside[inside] = hashes[place[inside]] == rolled[inside]
                starts, rolled, place = starts[inside], rolled[inside], place[inside]
                if not len(starts):
                    break
                same = np.ones(len(starts), bool)
                for i in range(n):
                    same &= self.text[first[place] + i] == ids[starts + i]
                if same.any():
                    hit = np.zeros(len(ids), bool) if hit is None else hit
                    hit[(starts[same][:, None] + np.arange(n)).ravel()] = True
                    for k in np.unique(place[same]).tolist():
                        names.update(self.names[o] for o in owners[ends[k] : ends[k + 1]].tolist())
                place = place + 1
        return hit, names


def item_blocks(bench: DataFrame, item_id: str, text: str, block_chars: int) -> Iterator[list[tuple[str, str | None]]]:
    """The items in blocks of a bounded size, one at a time."""
    size = bench.agg(F.sum(F.length(text)), F.count(F.lit(1))).first()
    n = max(1, -(-(size[0] or 0) // block_chars))
    named = bench.select(F.coalesce(F.col(item_id).cast("string"), F.lit("null")).alias("name"), F.col(text).cast("string").alias("text"))
    for k in range(n):
        yield [(r[0], r[1]) for r in named.where(F.pmod(F.xxhash64("name", "text"), F.lit(n)) == k).toLocalIterator()]


def scan_documents(docs: DataFrame, bench: DataFrame, size: int = 10, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", block_chars: int = BLOCK_CHARS) -> DataFrame:
    """doc_id, text, n_words, hits (runs of hit words as [start, end)), items (their ids, sorted)."""
    spark = docs.sparkSession
    kind = docs.schema[doc_id].dataType.simpleString()
    out = docs.select(
        F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text"), F.lit(0).cast("long").alias("n_words"),
        F.array().cast("array<array<bigint>>").alias("hits"), F.array().cast("array<string>").alias("items"),
    )
    shape = f"doc_id {kind}, text string, n_words bigint, hits array<array<bigint>>, items array<string>"
    for k, block in enumerate(item_blocks(bench, item_id, item_text, block_chars)):
        if k and k % CHAINED == 0:
            out = stage_table(out, "scanned")
        out = out.mapInArrow(_scanner(spark.sparkContext.broadcast(WindowSet(block, size))), shape)
    return out


def _scanner(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        windows = shared.value
        for batch in batches:
            counts, hits, items = [], [], []
            for text, old_hits, old_items in zip(*(batch.column(i).to_pylist() for i in (1, 3, 4)), strict=True):
                tokens = words(text)
                hit, names = windows.scan(tokens)
                if hit is not None and old_hits:
                    for a, b in old_hits:
                        hit[a:b] = True
                counts.append(len(tokens))
                hits.append(old_hits if hit is None else np.flatnonzero(np.diff(hit.astype(np.int8), prepend=0, append=0)).reshape(-1, 2).tolist())
                items.append(sorted(names | set(old_items)))
            yield pa.RecordBatch.from_pydict({
                "doc_id": batch.column(0), "text": batch.column(1), "n_words": pa.array(counts, pa.int64()),
                "hits": pa.array(hits, pa.list_(pa.list_(pa.int64()))), "items": pa.array(items, pa.list_(pa.string())),
            })

    return run


def contamination(docs: DataFrame, bench: DataFrame, **options) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated."""
    found = scan_documents(docs, bench, **options)
    n_hit = F.aggregate("hits", F.lit(0).cast("long"), lambda n, x: n + x[1] - x[0])
    return found.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"),
    )


_RUNS = re.compile(rb"[0-9a-z\x80-\xff]+")


def without_spans(text: str, hits: list[list[int]]) -> str:
    """The text without the stretches from the first to the last word of each run of hit words."""
    raw = text.encode("utf-8", "surrogatepass")
    places = [m.span() for m in _RUNS.finditer(raw.translate(_TABLE))]
    kept, at = [], 0
    for a, b in hits:
        kept.append(raw[at : places[a][0]])
        at = places[b - 1][1]
    return b"".join([*kept, raw[at:]]).decode("utf-8", "surrogatepass")


def decontaminate(docs: DataFrame, bench: DataFrame, remove: str = "documents", text: str = "text", **options) -> DataFrame:
    """``docs`` without contaminated documents, or (``remove='spans'``) without the hit stretches.

    The whole row goes through the scan, so rows are not joined back by id.
    """
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), docs[text].alias("text"))
    found = scan_documents(rows, bench, doc_id="row", text="text", **options).withColumnRenamed("doc_id", "row")
    if remove == "documents":
        return found.where(F.size("hits") == 0).select("row.*")
    if remove != "spans":
        raise ValueError(f"remove is 'documents' or 'spans', not {remove!r}")

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [without_spans(t, h) if h else t for t, h in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["row", "text"])

    kind = found.schema["row"].dataType.simpleString()
    cleaned = found.select("row", "text", "hits").mapInArrow(cut, f"row {kind}, text string")
    return cleaned.select(*[F.col("text").alias(c) if c == text else F.col("row")[c].alias(c) for c in docs.columns])
