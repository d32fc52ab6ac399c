"""Encode whole texts with a public tokenizer; shared by the token writer and the length histogram.

Byte-level BPE never merges across its pre-tokens, and a pre-token always starts at a space that
a non-blank follows. So texts are cut there into units, by Arrow, and only the distinct units of
some megabytes of text are looked at one by one: they are split into pre-tokens, whose ids are worked
out once by the library's BPE model and kept. Ids of units, then of texts, are gathered from those
tables. For any other kind of tokenizer, and for texts that hold one of its added tokens, the
library encodes the whole text. Both ways give the same ids (tests/llm).
"""

from __future__ import annotations

import json
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Pre-tokens that a worker keeps before it starts anew, none longer than LONG: a bound of its memory.
KEPT = 500_000
LONG = 64
#: Bytes of text that are worked on at once (more only where one text is longer).
AT_ONCE = 8_000_000
#: A space that no plain character follows: texts with one are split into pre-tokens as a whole.
LOOSE = r" ([\s\v\x1c-\x1f\x85\xa0\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]|\z)"

# The published pre-token pattern of byte-level BPE, with \s written as a property.
PRE_TOKEN = (
    r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+"
    r"|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
)


def byte_letters() -> dict[int, str]:
    """The letter that stands for each byte: printable ones for themselves, others from 256 up."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = (b for b in range(256) if b not in set(plain))
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(others)}


class _Pieces(dict):
    """Pre-token to the bytes of its ids."""

    def __init__(self, model, code: str):
        self.tokenize, self.code, self.letters = model.tokenize, code, byte_letters()

    def __missing__(self, piece: str) -> bytes:
        found = array(self.code, [t.id for t in self.tokenize(piece.encode().decode("latin-1").translate(self.letters))]).tobytes()
        if len(piece) <= LONG:
            if len(self) >= KEPT:
                self.clear()
            self[piece] = found
        return found


def strings(column: pa.Array) -> list[str]:
    """The column as a list, without a scalar object for each entry."""
    return column.to_numpy(zero_copy_only=False).tolist()


class Table:
    """Ids of numbered entries, end to end."""

    def __init__(self, entries: list[bytes], width: int):
        self.sizes = np.fromiter(map(len, entries), np.int64, len(entries)) // width
        self.ids = np.frombuffer(b"".join(entries), f"<u{width}")

    def gather(self, codes: np.ndarray) -> np.ndarray:
        """The ids of the entries ``codes``, one after the other."""
        sizes = self.sizes[codes]
        back = np.cumsum(sizes) - sizes - (np.cumsum(self.sizes) - self.sizes)[codes]
        return self.ids[np.arange(int(sizes.sum())) - np.repeat(back, sizes)]


class Encoder:
    """``encode_all(texts)`` gives each text's ids as little-endian bytes, ``width`` bytes each."""

    def __init__(self, path: str):
        import regex
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.code = "H" if self.width == 2 else "I"
        spec = json.loads(self.tokenizer.to_str())
        before, model = spec["pre_tokenizer"] or {}, spec["model"]
        self.cuts = (
            spec["normalizer"] is None and before.get("type") == "ByteLevel" and before.get("use_regex") and not before.get("add_prefix_space")
            and model.get("type") == "BPE" and not model.get("dropout") and not model.get("continuing_subword_prefix") and not model.get("end_of_word_suffix")
        )
        self.added = [t["content"] for t in spec["added_tokens"]]
        self.pieces = _Pieces(self.tokenizer.model, self.code)
        self.split = regex.compile(PRE_TOKEN).findall

    def whole(self, text: str) -> bytes:
        return array(self.code, self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def by_pieces(self, text: str) -> bytes:
        return b"".join([self.pieces[p] for p in self.split(text)])

    def _units(self, names: list[str]) -> Table:
        """The ids of units that hold no space, each with the space before it."""
        found = pa.array(self.split(" " + " ".join(names)) if names else [], pa.string()).dictionary_encode()
        kinds, codes = strings(found.dictionary), found.indices.to_numpy()
        pieces = Table([self.pieces[p] for p in kinds], self.width)
        # a unit starts with its space, and holds no other
        starts = np.flatnonzero(pc.starts_with(found.dictionary, " ").to_numpy(zero_copy_only=False)[codes])
        if len(starts) != len(names):
            raise ValueError("pre-tokens do not start at the spaces")
        out = Table([], self.width)
        out.ids = pieces.gather(codes)
        out.sizes = np.add.reduceat(pieces.sizes[codes], starts) if len(starts) else np.empty(0, np.int64)
        return out

    def _some(self, texts: pa.Array, ids: bool) -> list:
        odd = pc.match_substring_regex(texts, LOOSE)
        for token in self.added:
            odd = pc.or_(odd, pc.match_substring(texts, token))
        plain = np.flatnonzero(~odd.to_numpy(zero_copy_only=False)) if self.cuts else np.empty(0, np.int64)
        out: list = [None] * len(texts)
        if len(plain) < len(texts):
            for i in np.setdiff1d(np.arange(len(texts)), plain).tolist():
                text = texts[i].as_py()
                found = self.by_pieces(text) if self.cuts and not any(t in text for t in self.added) else self.whole(text)
                out[i] = found if ids else len(found) // self.width
        if not len(plain):
            return out
        lists = pc.split_pattern(texts.take(pa.array(plain)), " ")
        first = lists.offsets.to_numpy()[:-1].astype(np.int64)
        flat = lists.values.dictionary_encode()
        names, codes = strings(flat.dictionary), flat.indices.to_numpy().astype(np.int64)
        # what stands before a text's first space is an entry of its own, without a space
        heads = Table([self.by_pieces(names[k]) for k in codes[first].tolist()], self.width)
        unit = np.ones(len(codes), bool)
        unit[first] = False
        used = np.zeros(len(names), bool)
        used[codes[unit]] = True
        for k in np.flatnonzero(~used).tolist():
            names[k] = "-"  # a text's start only
        table = self._units(names)
        codes[first] = len(names) + np.arange(len(plain))
        table.sizes, table.ids = np.append(table.sizes, heads.sizes), np.append(table.ids, heads.ids)
        counts = np.add.reduceat(table.sizes[codes], first)
        if ids:
            raw = table.gather(codes).tobytes()
            ends = (np.append(0, np.cumsum(counts)) * self.width).tolist()
            found = [raw[a:b] for a, b in zip(ends, ends[1:], strict=False)]
        else:
            found = counts.tolist()
        for i, x in zip(plain.tolist(), found, strict=True):
            out[i] = x
        return out

    def _all(self, texts: pa.Array, ids: bool) -> list:
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        part = np.cumsum(pc.binary_length(texts).to_numpy()) // AT_ONCE
        cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), len(texts)]
        return [x for a, b in zip(cuts, cuts[1:], strict=False) if a < b for x in self._some(texts.slice(a, b - a), ids)]

    def encode_all(self, texts: pa.Array) -> list[bytes]:
        return self._all(texts, True)

    def count_all(self, texts: pa.Array) -> list[int]:
        return self._all(texts, False)

    def encode(self, text: str) -> bytes:
        return self.encode_all(pa.array([text]))[0]


_ENCODERS: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One for each worker process; what it has kept serves later tasks."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(path)
    return _ENCODERS[path]


def encoded(docs: DataFrame, path: str, end: int | None = None, doc_id: str = "doc_id", text: str = "text", ids: bool = True) -> DataFrame:
    """(doc_id, n_tokens[, ids]): each text whole, null as empty, ``end`` appended if given."""
    kind = docs.schema[doc_id].dataType.simpleString()
    what = f"doc_id {kind}, n_tokens bigint" + ", ids binary" * ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = encoder(path)
        tail = array(own.code, [end]).tobytes() if end is not None else b""
        for batch in batches:
            if ids:
                found = [x + tail for x in own.encode_all(batch.column(1))]
                columns = [pa.array([len(x) // own.width for x in found], pa.int64()), pa.array(found, pa.binary())]
            else:
                columns = [pa.array([n + (end is not None) for n in own.count_all(batch.column(1))], pa.int64())]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], names=["doc_id", "n_tokens", "ids"][: 1 + len(columns)])

    return docs.select(F.col(doc_id).alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, what)
