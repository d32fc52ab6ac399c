"""Operator 3: token ids in binary shards, bit-plane shuffled.

A shard file holds, in this order: 8 bytes of magic; the chunks, each of up to ``block`` ids whose
bits (or bytes) are transposed into planes, each plane a zstandard frame; the documents' ids and
token counts, each a zstandard frame; the index, as JSON; its length (8 bytes, little-endian); the
magic again. The index gives for each chunk its place, its number of ids and its planes' sizes, so
any range of ids is read without the rest (``read_ids``).

Documents are encoded once into a stage table, dealt to shards by ranges of doc_id, sorted there,
and written under a name of the attempt, then renamed: a repeated task replaces its own file, and
what failed attempts left is removed once all files are there.

Defined cases: a null text is an empty one; a null doc_id sorts first and reads back as null;
rows that share a doc_id stay next to each other in any order; an empty table gives no file.
"""

from __future__ import annotations

import json
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import fresh_dir, stage_table
from .tokenise import encoded, encoder

MAGIC = b"SUPLANE1"
SHARD_TOKENS = 4_000_000
BLOCK = 65_536
_TYPES = {2: np.dtype("<u2"), 4: np.dtype("<u4")}


def to_planes(ids: np.ndarray, kind: str) -> list[bytes]:
    """The block transposed: one plane for each byte, or each bit, of an id."""
    rows = ids.view(np.uint8).reshape(len(ids), ids.itemsize)
    if kind == "byte":
        return [rows[:, i].tobytes() for i in range(ids.itemsize)]
    bits = np.unpackbits(rows, axis=1, bitorder="little")
    return [np.packbits(bits[:, i], bitorder="little").tobytes() for i in range(8 * ids.itemsize)]


def from_planes(planes: list[bytes], n: int, width: int, kind: str) -> np.ndarray:
    if kind == "byte":
        rows = np.stack([np.frombuffer(p, np.uint8) for p in planes], axis=1)
    else:
        bits = np.stack([np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little") for p in planes], axis=1)
        rows = np.packbits(bits, axis=1, bitorder="little")
    return np.ascontiguousarray(rows).view(_TYPES[width]).reshape(n)


#: Hadoop's names of stores to those of Arrow.
SCHEMES = {"s3a": "s3", "s3n": "s3", "abfss": "abfs", "wasbs": "abfs", "wasb": "abfs"}


def open_fs(uri: str):
    from pyarrow import fs

    scheme, mark, rest = uri.partition("://")
    return fs.FileSystem.from_uri(SCHEMES.get(scheme, scheme) + mark + rest)


def drop_attempts(spark: SparkSession, out_dir: str) -> None:
    """Remove what failed attempts left behind."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(out_dir)
    store = where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if store.exists(where):
        for status in store.listStatus(where):
            if status.getPath().getName().startswith(".attempt-"):
                store.delete(status.getPath(), False)


class ShardWriter:
    """Appends documents to one shard; holds one block of ids and the documents' lengths."""

    def __init__(self, out, width: int, kind: str = "byte", block: int = BLOCK, level: int = 3):
        import zstandard

        self.out, self.width, self.kind, self.block = out, width, kind, block
        self.squeeze = zstandard.ZstdCompressor(level=level).compress
        self.buffer, self.chunks, self.at = bytearray(), [], len(MAGIC)
        self.doc_ids: list[int | None] = []
        self.lengths: list[int] = []
        out.write(MAGIC)

    def add(self, doc_id: int | None, ids: bytes) -> None:
        self.doc_ids.append(doc_id)
        self.lengths.append(len(ids) // self.width)
        self.buffer += ids
        size = self.block * self.width
        whole = len(self.buffer) // size * size
        for i in range(0, whole, size):
            self._chunk(bytes(self.buffer[i : i + size]))
        del self.buffer[:whole]

    def _put(self, data: bytes) -> int:
        self.out.write(data)
        self.at += len(data)
        return len(data)

    def _chunk(self, raw: bytes) -> None:
        place = self.at
        sizes = [self._put(self.squeeze(p)) for p in to_planes(np.frombuffer(raw, _TYPES[self.width]), self.kind)]
        self.chunks.append([place, len(raw) // self.width, sizes])

    def close(self) -> int:
        if self.buffer:
            self._chunk(bytes(self.buffer))
        tables, place = [], self.at
        nulls = [i for i, d in enumerate(self.doc_ids) if d is None]
        for values in ([d or 0 for d in self.doc_ids], self.lengths):
            tables.append(self._put(self.squeeze(np.array(values, "<i8").tobytes())))
        index = {"width": self.width, "kind": self.kind, "block": self.block, "chunks": self.chunks, "docs": [place, *tables], "n_docs": len(self.lengths), "n_tokens": sum(self.lengths), "null_ids": nulls}
        n = self._put(json.dumps(index).encode())
        self._put(n.to_bytes(8, "little") + MAGIC)
        return self.at


class ShardReader:
    """Reads one shard from an open random-access file."""

    def __init__(self, source):
        import zstandard

        self.source = source
        self.expand = zstandard.ZstdDecompressor().decompress
        end = source.size()
        tail = self._get(end - 16, 16)
        if tail[8:] != MAGIC:
            raise ValueError("not a shard of token ids")
        n = int.from_bytes(tail[:8], "little")
        self.index = json.loads(self._get(end - 16 - n, n))

    def _get(self, at: int, n: int) -> bytes:
        self.source.seek(at)
        return self.source.read(n)

    def documents(self) -> tuple[list[int | None], np.ndarray]:
        place, a, b = self.index["docs"]
        doc_ids = np.frombuffer(self.expand(self._get(place, a)), "<i8").tolist()
        for i in self.index["null_ids"]:
            doc_ids[i] = None
        return doc_ids, np.frombuffer(self.expand(self._get(place + a, b)), "<i8")

    def chunk(self, k: int) -> np.ndarray:
        place, n, sizes = self.index["chunks"][k]
        raw, planes = self._get(place, sum(sizes)), []
        for size in sizes:
            planes.append(self.expand(raw[:size]))
            raw = raw[size:]
        return from_planes(planes, n, self.index["width"], self.index["kind"])

    def read_ids(self, start: int, stop: int) -> np.ndarray:
        """The ids from ``start`` to ``stop``, from the chunks that hold them alone."""
        block, total = self.index["block"], self.index["n_tokens"]
        start, stop = max(0, start), min(stop, total)
        if start >= stop:
            return np.empty(0, _TYPES[self.index["width"]])
        first = start // block
        parts = [self.chunk(k) for k in range(first, (stop - 1) // block + 1)]
        return np.concatenate(parts)[start - first * block : stop - first * block]

    def each(self) -> Iterator[tuple[int | None, int, np.ndarray]]:
        """(doc_id, start in this shard, ids) of each document; one chunk is held at a time,
        or the chunks of one document."""
        doc_ids, lengths = self.documents()
        held, base, k, start = np.empty(0, _TYPES[self.index["width"]]), 0, 0, 0
        for doc_id, n in zip(doc_ids, lengths.tolist(), strict=True):
            if base + len(held) < start + n:
                parts = [held[start - base :]]
                have = len(parts[0])
                while have < n:
                    parts.append(self.chunk(k))
                    have += len(parts[-1])
                    k += 1
                held, base = np.concatenate(parts), start
            yield doc_id, start, held[start - base : start - base + n]
            start += n


def write_shards(tokens: DataFrame, out_dir: str, width: int, kind: str = "byte", block: int = BLOCK, shard_tokens: int = SHARD_TOKENS) -> DataFrame:
    """(doc_id, n_tokens, ids) to shard files below ``out_dir`` in ascending doc_id order.

    Returns the manifest, written: shard, path, n_docs, n_tokens, n_bytes, start (the ids before).
    """
    total = tokens.agg(F.sum("n_tokens")).first()[0] or 0
    n = max(1, -(-total // shard_tokens))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        where, base = open_fs(out_dir)
        task = TaskContext.get()
        shard, name = task.partitionId(), f"{base}/.attempt-{uuid.uuid4().hex}"
        writer = out = None
        for batch in batches:
            for doc_id, ids in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if writer is None:
                    where.create_dir(base, recursive=True)
                    out = where.open_output_stream(name)
                    writer = ShardWriter(out, width, kind, block)
                writer.add(doc_id, ids)
        if writer is not None:
            size = writer.close()
            out.close()
            final = f"{base}/shard-{shard:06d}.ids"
            if where.get_file_info(final).is_file:  # of an earlier attempt; some stores do not rename over it
                where.delete_file(final)
            where.move(name, final)
            yield pa.RecordBatch.from_pydict({
                "shard": pa.array([shard], pa.int64()), "path": [f"{out_dir}/shard-{shard:06d}.ids"], "n_docs": pa.array([len(writer.lengths)], pa.int64()),
                "n_tokens": pa.array([sum(writer.lengths)], pa.int64()), "n_bytes": pa.array([size], pa.int64()),
            })

    dealt = tokens.select("doc_id", "ids", F.crc32("ids").alias("tie")).repartitionByRange(n, "doc_id", "tie").sortWithinPartitions("doc_id", "tie").select("doc_id", "ids")
    manifest = stage_table(dealt.mapInArrow(run, "shard bigint, path string, n_docs bigint, n_tokens bigint, n_bytes bigint"), "manifest")
    drop_attempts(tokens.sparkSession, out_dir)
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, Window.currentRow)  # one row for each file
    return manifest.withColumn("start", F.sum("n_tokens").over(before) - F.col("n_tokens"))


def read_shards(manifest: DataFrame, doc_id_type: str = "bigint") -> DataFrame:
    """Read the files of a manifest: doc_id, start, n_tokens, ids_crc32 of the ids as uint32."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                where, name = open_fs(path)
                with where.open_input_file(name) as source:
                    found = [(d, start + at, len(ids), zlib.crc32(ids.astype("<u4").tobytes())) for d, at, ids in ShardReader(source).each()]
                columns = list(zip(*found, strict=True)) or [[], [], [], []]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    shards = manifest.select("path", "start", "shard")
    dealt = shards.repartition(max(1, min(shards.count(), 4096)), "shard").select("path", "start")
    return dealt.mapInArrow(run, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint").withColumn("doc_id", F.col("doc_id").cast(doc_id_type))


def token_files(docs: DataFrame, tokenizer: str, end: int = 0, out_dir: str | None = None, kind: str = "byte", **columns) -> DataFrame:
    """Encode ``docs`` whole, append ``end`` to each, write the shards; returns the manifest."""
    out_dir = out_dir or fresh_dir(docs.sparkSession, "token-ids")
    tokens = stage_table(encoded(docs, tokenizer, end, **columns), "tokens")
    return write_shards(tokens, out_dir, encoder(tokenizer).width, kind)


def ids_of(path: str, start: int, stop: int) -> np.ndarray:
    """Random access for a trainer: ids ``start`` to ``stop`` of one shard file."""
    where, name = open_fs(path)
    with where.open_input_file(name) as source:
        return ShardReader(source).read_ids(start, stop)
