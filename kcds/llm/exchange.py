"""Packed arrays that parts of a corpus and buckets of a key space send each other.

Documents are dealt into parts, 64-bit keys into buckets by range.  A part sends each bucket
one packed message of sorted distinct keys with values; a bucket merges its messages and
answers each part in the order of the part's own keys, so an answer needs no keys.  A key
held by a third of all documents costs one entry a part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kcds.llm.arrow import slices

_U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (splitmix)."""
    y = x >> _U(30)
    y ^= x
    y *= _U(0xBF58476D1CE4E5B9)
    z = y >> _U(27)
    y ^= z
    y *= _U(0x94D049BB133111EB)
    np.right_shift(y, _U(31), out=z)
    y ^= z
    return y


def pack(values: np.ndarray, ascending: bool = False) -> bytes:
    """Bytes of an integer array, transposed by byte significance and compressed; ascending arrays as differences."""
    if ascending and len(values):
        values = np.concatenate([values[:1], np.diff(values)])
    planes = np.ascontiguousarray(values.view(np.uint8).reshape(len(values), values.dtype.itemsize).T)
    return zstandard.ZstdCompressor(level=1).compress(planes.tobytes())


def unpack(data: bytes, dtype, ascending: bool = False) -> np.ndarray:
    size = np.dtype(dtype).itemsize
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    values = np.ascontiguousarray(planes.reshape(size, -1).T).reshape(-1).view(dtype)
    return np.cumsum(values, dtype=dtype) if ascending else values


def bucket_bounds(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Start of every bucket in a sorted key array, and its end; buckets are equal ranges of the key space."""
    edges = [(i << 64) // buckets for i in range(1, buckets)]
    return np.concatenate([[0], np.searchsorted(keys, np.array(edges, _U)), [len(keys)]]).astype(np.int64)


def n_parts(spark: SparkSession) -> int:
    """As many parts as the session deals a shuffle into."""
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def dealt(docs: DataFrame, parts: int, id_col: str, text_col: str) -> DataFrame:
    """(part, doc_id, text bytes), each part in one partition; the same rows always land in the same part."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
    doc = F.col(id_col).cast("long")
    return docs.select(F.pmod(F.xxhash64(doc), F.lit(parts)).cast("int").alias("part"), doc.alias("doc_id"), text.alias("text")).repartition(parts, "part")


#: Bytes of text that are packed together before they are dealt.
PACKED_BYTES = 32 << 20


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One compressed Arrow stream of (doc_id, text) a part and slice."""
    options = pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=3))
    for batch in batches:
        for piece in slices(batch, "text", PACKED_BYTES):
            table = pa.Table.from_batches([piece]).sort_by("part")
            part = table.column("part").to_numpy()
            start = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]])).tolist()
            docs = table.select(["doc_id", "text"])
            streams = []
            for i, j in zip(start, [*start[1:], len(part)]):
                sink = pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, docs.schema, options=options) as out:
                    out.write_table(docs.slice(i, j - i))
                streams.append(sink.getvalue().to_pybytes())
            yield pa.RecordBatch.from_arrays([pa.array(part[start], pa.int32()), pa.array(streams, pa.binary())], names=["part", "docs"])


def dealt_packed(docs: DataFrame, parts: int, id_col: str, text_col: str) -> DataFrame:
    """As dealt, in rows (part, docs) of packed documents, which take about half the disk; see unpacked."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
    doc = F.col(id_col).cast("long")
    rows = docs.select(F.pmod(F.xxhash64(doc), F.lit(parts)).cast("int").alias("part"), doc.alias("doc_id"), text.alias("text"))
    return rows.mapInArrow(_packed, "part int, docs binary").repartition(parts, "part")


def unpacked(table: pa.Table) -> Iterator[pa.Table]:
    """The documents (doc_id, text) of a part's rows, a stream at a time."""
    for stream in table.column("docs"):
        with pa.ipc.open_stream(stream.as_buffer()) as read:
            yield read.read_all()
