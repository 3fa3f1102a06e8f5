"""Token files: chunks of documents' ids, bit- or byte-plane shuffled and compressed plane by plane.

A chunk holds whole documents. Its ids, as little-endian unsigned 32-bit integers, are cut into fixed-size blocks; a
block is transposed into 4 byte planes or 32 bit planes, and each plane that isn't all zero is compressed by
zstandard. The chunk index (shard, chunk, number and lengths of documents, first id's place in the shard, sizes of all
compressed planes) stands beside the payload in one row of a Parquet file, so any store that Spark can write
will do, tasks commit or retry as a whole, and chunks are read independently of each other.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import limits, pieces_of, scratch, slots
from .pretokens import worker

VOCABULARY, END_ID = "byte_bpe_50k.json", 2
#: Ids in a block, and in a chunk at least (but for a shard's last).
BLOCK, CHUNK = 1 << 14, 1 << 18
SCHEMA = "shard int, chunk int, first bigint, n_ids bigint, doc_ids array<bigint>, lengths array<bigint>, kind string, plane_sizes array<int>, payload binary"
ARROW = pa.schema([("shard", pa.int32()), ("chunk", pa.int32()), ("first", pa.int64()), ("n_ids", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("kind", pa.string()), ("plane_sizes", pa.list_(pa.int32())), ("payload", pa.binary())])


def planes(block: np.ndarray, kind: str) -> np.ndarray:
    """A block of ids as rows of planes: 4 of bytes, or 32 of bits (packed)."""
    raw = block.astype("<u4").view(np.uint8).reshape(-1, 4)
    if kind == "byte":
        return np.ascontiguousarray(raw.T)
    return np.packbits(np.unpackbits(raw, axis=1, bitorder="little").T, axis=1)


def unplanes(rows: np.ndarray, kind: str, n: int) -> np.ndarray:
    if kind == "byte":
        return np.ascontiguousarray(rows.T).view("<u4").reshape(-1)
    bits = np.unpackbits(rows, axis=1, count=n)
    return np.ascontiguousarray(np.packbits(bits.T, axis=1, bitorder="little")).view("<u4").reshape(-1)


def pack(ids: np.ndarray, kind: str = "byte", block: int = BLOCK, level: int = 1) -> tuple[list[int], bytes]:
    """Sizes of the compressed planes (0: all zero) and the planes end to end."""
    press, sizes, out = zstandard.ZstdCompressor(level=level), [], []
    for at in range(0, len(ids), block):
        for plane in planes(ids[at : at + block], kind):
            data = press.compress(plane.tobytes()) if plane.any() else b""
            sizes.append(len(data))
            out.append(data)
    return sizes, b"".join(out)


def unpack(sizes: np.ndarray, payload: bytes, n: int, kind: str, block: int = BLOCK) -> np.ndarray:
    per, press, out, at = 4 if kind == "byte" else 32, zstandard.ZstdDecompressor(), [], 0
    view = memoryview(payload)
    for k, begin in enumerate(range(0, n, block)):
        m = min(block, n - begin)
        width = m if kind == "byte" else -(-m // 8)
        rows = np.zeros((per, width), np.uint8)
        for p in range(per):
            if size := int(sizes[k * per + p]):
                rows[p] = np.frombuffer(press.decompress(view[at : at + size], max_output_size=width), np.uint8)
                at += size
        out.append(unplanes(rows, kind, m))
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def _writer(name: str, end_id: int, kind: str, chunk_ids: int):
    def run(batches):
        shard, chunk, first = TaskContext.get().partitionId(), 0, 0
        doc_ids: list[pa.Array] = []
        lengths: list[np.ndarray] = []
        parts: list[np.ndarray] = []
        n = 0

        def row():
            sizes, payload = pack(np.concatenate(parts), kind)
            values = [[shard], [chunk], [first], [n], [pa.concat_arrays(doc_ids).to_pylist()], [np.concatenate(lengths).tolist()], [kind], [sizes], [payload]]
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(values, ARROW.types)], schema=ARROW)

        for batch in batches:
            for rows in pieces_of(batch):
                ids, counts = worker(name, True).ids(rows.column("text"))
                parts.append(np.insert(ids, np.cumsum(counts), end_id))
                doc_ids.append(rows.column("doc_id"))
                lengths.append(counts + 1)
                n += int(counts.sum()) + len(counts)
                if n >= chunk_ids:
                    yield row()
                    chunk, first, n = chunk + 1, first + n, 0
                    doc_ids, lengths, parts = [], [], []
        if n:
            yield row()

    return run


def write_tokens(docs: DataFrame, path: str, name: str = VOCABULARY, end_id: int = END_ID, kind: str = "byte", chunk_ids: int = CHUNK) -> None:
    """Encode every whole text of docs (doc_id, text), end_id after each, and write token files in order of doc_id.

    A null text is empty and gives the end id alone; null doc_ids come first; rows with one doc_id stand in order of their
    texts; other columns are ignored; an empty table gives files without chunks. Special strings inside texts are handled
    as the library does by default. Chunks hold whole documents, however long.
    """
    ordered = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).repartitionByRange(slots(docs.sparkSession), "doc_id").sortWithinPartitions("doc_id", "text")
    ordered.mapInArrow(_writer(name, end_id, kind, chunk_ids), SCHEMA).write.option("compression", "none").parquet(path)


def _chunks(spark: SparkSession, path: str) -> DataFrame:
    """The chunks with the place of each shard's first id among all ids. Shards are as many as tasks have written."""
    chunks = spark.read.schema(SCHEMA).parquet(path)
    sizes = chunks.groupBy("shard").agg(F.sum("n_ids").alias("n"))
    base = F.coalesce(F.sum("n").over(W.orderBy("shard").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    return chunks.join(F.broadcast(sizes.select("shard", base.cast("bigint").alias("base"))), "shard")


def _decoded(chunk) -> tuple[np.ndarray, np.ndarray]:
    lengths = np.array(chunk["lengths"], np.int64)
    return unpack(chunk["plane_sizes"], chunk["payload"], chunk["n_ids"], chunk["kind"]), limits(lengths)


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, ids from token files, in no particular order of rows."""

    def run(batches):
        for batch in batches:
            for chunk in batch.to_pylist():
                ids, ends = _decoded(chunk)
                starts = ends[:-1] + (chunk["base"] + chunk["first"])
                yield pa.RecordBatch.from_arrays([pa.array(chunk["doc_ids"], pa.int64()), pa.array(starts), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(ids.astype(np.int64)))], names=["doc_id", "start", "ids"])

    return _chunks(spark, path).mapInArrow(run, "doc_id bigint, start bigint, ids array<bigint>")


def read_digests(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens and the CRC-32 of the ids as little-endian unsigned 32-bit integers."""

    def run(batches):
        for batch in batches:
            for chunk in batch.to_pylist():
                ids, ends = _decoded(chunk)
                data = memoryview(ids.astype("<u4").tobytes())
                crc = [zlib.crc32(data[4 * a : 4 * b]) for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
                starts = ends[:-1] + (chunk["base"] + chunk["first"])
                yield pa.RecordBatch.from_arrays([pa.array(chunk["doc_ids"], pa.int64()), pa.array(starts), pa.array(np.diff(ends)), pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return _chunks(spark, path).mapInArrow(run, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def round_trip(docs: DataFrame, **options) -> DataFrame:
    """Write token files to the shared folder, and what they hold on reading them again."""
    path = scratch(docs.sparkSession)
    write_tokens(docs, path, **options)
    return read_digests(docs.sparkSession, path)
