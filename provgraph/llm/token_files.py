"""Token ids in a byte-aligned variable-length format with separate control bytes.

Ids are renamed by falling frequency, so frequent ids take one byte. Four values share a
control byte, two bits each: the value's length in bytes less one; the values' bytes lie
apart from the control bytes. Decoding reads control bytes through a table of the 256
possible quadruples of lengths, without a loop over values.

A file set is one folder: ``blocks`` (documents in ascending doc_id order, in blocks; a
block has its documents' ids and lengths, its control bytes and its data bytes) and
``ranks`` (the id of each rank). Blocks are written by Spark's own writer, so a lost
executor's attempt leaves nothing behind.

Edge cases: null and empty texts hold only the end id; documents of equal or null doc_id keep
their rows, null first, ordered by text length, then by their ids; a very long text is encoded alone and
fills a block of its own; an empty table makes an empty file set; extra columns are ignored.
"""

from __future__ import annotations

import uuid
import zlib
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_texts, partitions, scratch, stored
from .encoding import encoder

#: For each control byte the four lengths.
_LENGTHS = (np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1
DOCUMENTS = "doc_id long, start long, n_tokens long, ids binary"
DIGESTS = "doc_id long, start long, n_tokens long, ids_crc32 long"
BLOCKS = "part int, block long, doc_ids array<long>, lengths array<long>, control binary, data binary"


def pack_values(values: np.ndarray) -> tuple[bytes, bytes]:
    """Control bytes and data bytes of unsigned 32-bit values."""
    v = values.astype(np.uint32)
    size = 1 + (v > 0xFF).astype(np.uint8) + (v > 0xFFFF) + (v > 0xFFFFFF)
    codes = np.zeros(-(-len(v) // 4) * 4, dtype=np.uint8)
    codes[: len(v)] = size - 1
    quads = codes.reshape(-1, 4)
    control = quads[:, 0] | quads[:, 1] << 2 | quads[:, 2] << 4 | quads[:, 3] << 6
    used = np.arange(4) < size[:, None]
    return control.astype(np.uint8).tobytes(), v.astype("<u4").view(np.uint8).reshape(-1, 4)[used].tobytes()


def unpack_values(control: bytes, data: bytes, count: int) -> np.ndarray:
    """The ``count`` values of ``pack_values``."""
    size = _LENGTHS[np.frombuffer(control, np.uint8)].ravel()[:count]
    used = np.arange(4) < size[:, None]
    out = np.zeros((count, 4), np.uint8)
    out[used] = np.frombuffer(data, np.uint8)
    return out.view("<u4").ravel()


def encode(docs: DataFrame, vocabulary: str, end_id: int = 0) -> DataFrame:
    """doc_id, n (ids with the end id), width (bytes of an id), ids (packed little-endian)."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        enc = encoder(vocabulary)
        end = np.array([end_id], dtype=enc.width).tobytes()
        ids = [enc.encode(t).astype(enc.width).tobytes() + end for t in batch.column(1).to_pylist()]
        width = int(enc.width[-1])
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) // width for x in ids], pa.int64()), pa.array([width] * len(ids), pa.int32()), pa.array(ids, pa.binary())], names=["doc_id", "n", "width", "ids"])

    return map_texts(docs.select("doc_id", "text"), run, "doc_id long, n long, width int, ids binary")


def id_ranks(encoded: DataFrame) -> list[int]:
    """Ids by falling frequency, ties by id; as many rows as the vocabulary at most."""

    def count(batches):
        total = np.zeros(0, np.int64)
        for batch in batches:
            for width, ids in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                seen = np.bincount(np.frombuffer(ids.as_buffer(), f"<u{width}"))
                if len(seen) > len(total):
                    total = np.pad(total, (0, len(seen) - len(total)))
                total[: len(seen)] += seen
        met = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(met), pa.array(total[met])], names=["id", "n"])

    counted = encoded.select("width", "ids").mapInArrow(count, "id long, n long").groupBy("id").agg(F.sum("n").alias("n"))
    return [r.id for r in sorted(counted.collect(), key=lambda r: (-r.n, r.id))]


def write(encoded: DataFrame, path: str, block_ids: int = 1 << 18) -> None:
    """Write a file set. ``encoded`` should be a stored table: it is read three times."""
    spark = encoded.sparkSession
    ranks = id_ranks(encoded)
    spark.createDataFrame([(k, x) for k, x in enumerate(ranks)], "rank int, id long").coalesce(1).write.parquet(f"{path}/ranks")
    rank = np.zeros(max(ranks, default=0) + 1, np.uint32)
    rank[ranks] = np.arange(len(ranks))
    ordered = encoded.repartitionByRange(partitions(encoded), "doc_id", "n").sortWithinPartitions("doc_id", "n", "ids")

    def blocks(batches):
        from pyspark import TaskContext

        from . import encoding

        encoding.release()  # the vocabulary is not needed any more
        part, block, docs, lengths, held = TaskContext.get().partitionId(), 0, [], [], []

        def done():
            control, data = pack_values(rank[np.concatenate(held)])
            return pa.RecordBatch.from_pylist([{"part": part, "block": block, "doc_ids": docs, "lengths": lengths, "control": control, "data": data}], schema=arrow)

        for batch in batches:
            for doc_id, width, ids in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                docs.append(doc_id)
                held.append(np.frombuffer(ids.as_buffer(), f"<u{width}"))
                lengths.append(len(held[-1]))
                if sum(lengths) >= block_ids or len(docs) >= 4096:
                    yield done()
                    block, docs, lengths, held = block + 1, [], [], []
        if docs:
            yield done()

    arrow = pa.schema([("part", pa.int32()), ("block", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("lengths", pa.list_(pa.int64())), ("control", pa.binary()), ("data", pa.binary())])
    ordered.mapInArrow(blocks, BLOCKS).write.parquet(f"{path}/blocks")


def read(spark, path: str, each: Callable[[pa.RecordBatch], pa.RecordBatch] | None = None, schema: str = DOCUMENTS) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids (packed little-endian
    unsigned 32-bit) of every document of a file set. ``each`` (giving ``schema``) is applied
    where a block is decoded, so that what needs only a part of it does not hand on all ids."""
    files = spark.read.schema(BLOCKS).parquet(f"{path}/blocks")
    ids = np.array([r.id for r in spark.read.schema("rank int, id long").parquet(f"{path}/ranks").orderBy("rank").collect()], np.uint32)
    totals = files.select("part", "block", F.aggregate("lengths", F.lit(0).cast("long"), lambda a, x: a + x).alias("n")).groupBy("part").agg(F.sum("n").alias("n"))
    before, parts = 0, []
    for r in sorted(totals.collect()):  # one row per written part
        parts.append((r.part, before))
        before += r.n
    base = spark.createDataFrame(parts, "part int, first long")
    from pyspark.sql import Window

    at = F.sum("n").over(Window.partitionBy("part").orderBy("block").rowsBetween(Window.unboundedPreceding, -1))
    sized = files.select("part", "block", F.aggregate("lengths", F.lit(0).cast("long"), lambda a, x: a + x).alias("n"))
    starts = sized.withColumn("inner", F.coalesce(at, F.lit(0))).join(F.broadcast(base), "part").select("part", "block", (F.col("first") + F.col("inner")).alias("first"))

    def run(batches):
        for batch in batches:
            for doc_ids, lengths, control, data, first in zip(*(batch.column(k) for k in range(2, 7)), strict=True):
                lengths = lengths.values.to_numpy()
                values = ids[unpack_values(control.as_py(), data.as_py(), int(lengths.sum()))]
                ends = np.cumsum(lengths)
                cut = [values[e - n : e].astype("<u4").tobytes() for n, e in zip(lengths, ends, strict=True)]
                out = pa.RecordBatch.from_arrays([doc_ids.values, pa.array(first.as_py() + ends - lengths), pa.array(lengths), pa.array(cut, pa.binary())], names=["doc_id", "start", "n_tokens", "ids"])
                yield each(out) if each else out

    # at most one row per block on either side; the blocks' bytes stay where they are when the starts are few
    joined = files.join(starts if files.count() > 200_000 else F.broadcast(starts), ["part", "block"])
    return joined.select("part", "block", "doc_ids", "lengths", "control", "data", "first").mapInArrow(run, schema)


def write_and_read(docs: DataFrame, vocabulary: str, end_id: int = 0, path: str | None = None, **reading) -> DataFrame:
    """Encode, write a file set (in the shared folder, until the application ends, unless ``path`` is given) and ``read`` it back."""
    path = path or f"{scratch(docs.sparkSession)}/token-files-{uuid.uuid4().hex}"
    write(stored(encode(docs, vocabulary, end_id), "encoded"), path)
    return read(docs.sparkSession, path, **reading)


def digests(tokens: pa.RecordBatch) -> pa.RecordBatch:
    """``read``'s rows with the CRC-32 of their ids instead of the ids; for ``each``."""
    crc = [zlib.crc32(x.as_buffer()) for x in tokens.column(3)]
    return pa.RecordBatch.from_arrays([*tokens.columns[:3], pa.array(crc, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])
