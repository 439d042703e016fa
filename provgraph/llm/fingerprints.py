"""Document fingerprints: a canonical exact digest.

A text is folded (Unicode NFKC, case folding, NFKC again, white space runs to one blank,
trimmed) and the UTF-8 of what is left is hashed with 128-bit xxhash. Rows of equal digest form a
bucket; inside a bucket the folded bytes themselves are compared, by their least and
greatest value, which partial aggregation computes before any shuffle. Where they differ
the members get the SHA-256 of their bytes as a suffix, so a fingerprint is shared
exactly by documents of equal folded bytes. Edited texts exist in one step only; in their buckets
SHA-256 stands for the bytes.

Edge cases: null and empty texts, and texts of white space only, fold to the empty text
and share its fingerprint; repeated rows share theirs; a null doc_id comes before all others
and stays null, and rows of one id are ordered by a hash of their text, then by the text, so
neither null nor repeated ids meet in one task; a text of any length is turned over alone, never
with a batch; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_texts, partitions, settle, slices, small, stored

#: The most document ids that are broadcast to fetch the members of shared buckets.
BROADCAST_IDS = 1_000_000
#: The most blocks of neighbouring documents (one row each on the driver); more documents make blocks longer, not fewer results.
MOST_BLOCKS = 50_000
#: Where a null doc_id stands in the order of documents.
_BEFORE_ALL = -(1 << 63)


def fold(text: str | None) -> bytes:
    if not text:
        return b""
    if text.isascii():
        return " ".join(text.lower().split()).encode()
    normal = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text).casefold())
    return " ".join(normal.split()).encode("utf-8", "surrogatepass")


def digest(text: str | None) -> str:
    return xxhash.xxh3_128_hexdigest(fold(text))


def collisions(docs: DataFrame, digests: DataFrame) -> DataFrame:
    """Digests whose bucket holds differing folded bytes. ``digests``: doc_id, fingerprint, one row for
    each of ``docs``."""
    shared = stored(digests.groupBy("fingerprint").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("fingerprint"), "shared", thin=16)
    if small(shared, BROADCAST_IDS):
        shared = F.broadcast(shared)
    of = F.coalesce("doc_id", F.lit(_BEFORE_ALL)).alias("doc_id")
    members = digests.join(shared, "fingerprint", "left_semi").select(of).distinct()
    if small(members, BROADCAST_IDS):
        members = F.broadcast(members)

    def folded(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = sorted(set(map(fold, batch.column(0).to_pylist())))  # of copies met together one is enough
        return pa.RecordBatch.from_arrays([pa.array([xxhash.xxh3_128_hexdigest(t) for t in texts], pa.string()), pa.array(texts, pa.binary())], names=["fingerprint", "folded"])

    found = map_texts(docs.select(of, "text").join(members, "doc_id", "left_semi").select("text"), folded, "fingerprint string, folded binary")
    return found.groupBy("fingerprint").agg(F.min("folded").alias("a"), F.max("folded").alias("b")).where("a <> b").select("fingerprint")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint for every row."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = [fold(t) for t in batch.column(1).to_pylist()]
        return pa.RecordBatch.from_arrays([batch.column(0), pa.array([xxhash.xxh3_128_hexdigest(t) for t in texts], pa.string()), pa.array([hashlib.sha256(t).hexdigest() for t in texts], pa.string())], names=["doc_id", "fingerprint", "exact"])

    base = stored(map_texts(docs.select("doc_id", "text"), run, "doc_id long, fingerprint string, exact string"), "fingerprints")
    return told_apart(base, collisions(docs, base.select("doc_id", "fingerprint")), ["fingerprint"]).drop("exact")


def told_apart(base: DataFrame, differing: DataFrame, columns: list[str]) -> DataFrame:
    """Add the exact suffix where a digest is in ``differing``; each digest column ``x`` has its
    SHA-256 in ``exact`` (for ``fingerprint``) or ``exact_x``."""
    if differing.limit(1).count() == 0:  # as good as always: no join over all rows for it
        return base
    for c in columns:
        exact = "exact" if c == "fingerprint" else f"exact_{c}"
        base = base.join(differing.select(F.col("fingerprint").alias(c), F.lit(True).alias("_clash")), c, "left").withColumn(c, F.when(F.col("_clash"), F.concat_ws("-", c, exact)).otherwise(F.col(c))).drop("_clash")
    return base


def duplicate_classes(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint, class_id (the smallest doc_id of the fingerprint), copies."""
    prints = fingerprints(docs)
    classes = prints.groupBy("fingerprint").agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("copies"))
    return prints.join(classes, "fingerprint")


COMPARED = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, exact string, exact_edited_fingerprint string"
_ARROW = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), *((c, pa.string()) for c in ("edited_sha256", "fingerprint", "edited_fingerprint")), ("near_edited", pa.float64()), ("near_next", pa.float64()), ("exact", pa.string()), ("exact_edited_fingerprint", pa.string())])


class Cuts:
    """Borders between blocks of neighbouring (key, tie). A key that alone fills several blocks (such as
    that of all null ids) is cut by its ties, which are hashes and so spread evenly."""

    def __init__(self, keys: list[int]):
        met = sorted(map(int, keys))
        many, ties = Counter(met), []
        for k, key in enumerate(met):
            ties.append(ties[-1] + (1 << 64) // many[key] if k and met[k - 1] == key else _BEFORE_ALL)
        self.keys, self.ties = np.array(met, np.int64), np.array(ties, np.int64)

    def of(self, keys: np.ndarray, ties: np.ndarray) -> np.ndarray:
        low, high = np.searchsorted(self.keys, keys, side="left"), np.searchsorted(self.keys, keys, side="right")
        out = low.copy()
        for k in np.unique(low[low < high]):
            rows = (low == k) & (high > k)
            top = int(high[rows][0])
            out[rows] = k + np.searchsorted(self.ties[k:top], ties[rows], side="right")
        return out.astype(np.int32)


def _packed(text: pa.StringScalar) -> bytes:
    """A text for the shuffle, which moves and stores all of them once: compressed, after its size."""
    data = text.as_buffer()
    return data.size.to_bytes(8, "little") + pa.compress(data, codec="zstd", asbytes=True)


def _unpacked(packed: bytes) -> str:
    size = int.from_bytes(packed[:8], "little")
    return pa.decompress(packed[8:], decompressed_size=size, codec="zstd", asbytes=True).decode("utf-8", "surrogatepass") if size else ""


def _compared(key: int, text: str, after: str | None) -> tuple:
    """A row of COMPARED; without a next document the text is its own."""
    after = text if after is None else after
    half = len(text) // 2
    edited = text[: len(text) - half] + after[:half]
    own, changed = fold(text), fold(edited)
    print_ = xxhash.xxh3_128_hexdigest(own)
    same = own == changed
    return (None if key == _BEFORE_ALL else key, len(text), hashlib.sha256(edited.encode("utf-8", "surrogatepass")).hexdigest(), print_, print_ if same else xxhash.xxh3_128_hexdigest(changed), float(same), float(own == fold(after)), hashlib.sha256(own).hexdigest(), hashlib.sha256(changed).hexdigest())


def compare_with_next(docs: DataFrame, rows_per_block: int = 2_000) -> DataFrame:
    """Fingerprint every text, the same text with its last half replaced by the start of the
    next document (ascending doc_id; after the last: the first), and tell how like
    both the edited and the next text are to it (1.0: equal folded bytes, else 0.0).

    Rows go to blocks of neighbouring ids, each kept in order; the first document of a block
    is also sent to the block before it, so a block never waits for another. Texts are
    shuffled once, compressed, and turned over one by one."""
    spark = docs.sparkSession
    keyed = docs.select(F.coalesce("doc_id", F.lit(_BEFORE_ALL)).alias("key"), F.xxhash64("text").alias("tie"), F.coalesce("text", F.lit("")).alias("text"))
    blocks = max(1, min(MOST_BLOCKS, docs.count() // rows_per_block))
    quantiles = [k / blocks for k in range(1, blocks)]
    cuts = Cuts(keyed.approxQuantile("key", quantiles, max(0.25 / blocks, 2e-5)) if quantiles else [])

    def numbered(batches):
        for b in batches:
            at = cuts.of(b.column(0).to_numpy(), b.column(1).to_numpy())
            texts = [pa.array(map(_packed, b.column(2)), pa.binary())] if b.num_columns > 2 else []
            yield pa.RecordBatch.from_arrays([*b.columns[:2], *texts, pa.array(at)], names=[*b.schema.names, "block"])

    def packed(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([*b.columns[:2], pa.array(map(_packed, b.column(2)), pa.binary()), b.column(3)], names=b.schema.names)

    order = F.struct("key", "tie")
    starts = keyed.select("key", "tie").mapInArrow(numbered, "key long, tie long, block int").groupBy("block").agg(F.min(order).alias("first"))
    firsts = sorted((r.block, r.first.key, r.first.tie) for r in starts.collect())  # one row per block
    if not firsts:
        return spark.createDataFrame([], COMPARED).drop("exact", "exact_edited_fingerprint")
    sent = spark.createDataFrame([(firsts[k][1], firsts[k][2], firsts[k - 1][0]) for k in range(len(firsts))], "key long, tie long, block int")
    dealt = keyed.mapInArrow(numbered, "key long, tie long, text binary, block int").withColumn("extra", F.lit(0))
    extra = keyed.join(F.broadcast(sent), ["key", "tie"]).select("key", "tie", "text", "block").mapInArrow(packed, "key long, tie long, text binary, block int").withColumn("extra", F.lit(1))
    n = min(max(partitions(docs), len(firsts) // 4), len(firsts))
    ordered = dealt.unionByName(extra).repartition(n, "block").sortWithinPartitions("block", "extra", "key", "tie", "text").select("key", "text", "block", "extra")

    def run(batches):
        settle("fingerprints")
        waiting, out = None, []  # waiting: block, key, text of the row whose next one is not there yet
        for batch in batches:
            for part in slices(batch):
                for key, data, block, extra in zip(*(c.to_pylist() for c in part.columns), strict=True):
                    text = _unpacked(data)
                    if waiting is not None:
                        out.append(_compared(*waiting[1:], text if waiting[0] == block else None))
                    # an extra row only ends its block; of several equal ones the first does
                    waiting = None if extra else (block, key, text)
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), _ARROW, strict=True)], schema=_ARROW)
                    out = []
        if waiting is not None:
            yield pa.RecordBatch.from_arrays([pa.array([x], f.type) for x, f in zip(_compared(*waiting[1:], None), _ARROW, strict=True)], schema=_ARROW)

    base = stored(ordered.mapInArrow(run, COMPARED), "compared")
    both = base.select("fingerprint", "exact").unionByName(base.select(F.col("edited_fingerprint").alias("fingerprint"), F.col("exact_edited_fingerprint").alias("exact")))
    unlike = both.groupBy("fingerprint").agg(F.min("exact").alias("a"), F.max("exact").alias("b")).where("a <> b").select("fingerprint")
    differing = stored(collisions(docs, base.select("doc_id", "fingerprint")).unionByName(unlike).distinct(), "differing", thin=16)
    return told_apart(base, differing, ["fingerprint", "edited_fingerprint"]).drop("exact", "exact_edited_fingerprint")
