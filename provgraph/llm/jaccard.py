"""Exact n-gram Jaccard join by partition and enumeration signatures.

A document's set is its distinct word shingles. Two sets of similarity at least ``percent``
differ in few features: at most ``k``, a number that follows from their sizes. Sizes are cut
into bands. In each band the domain of features is dealt into more than ``k / 2`` parts, so in
one of them at least two similar sets differ in at most one feature; each part is dealt again
into second-level parts, of which a single difference spoils one. So all subsets of
second-level parts that leave one out are enumerated, and a hash of (band, part, subset, features
in the subset) is a signature that the two sets share. Each set may leave out ``spare``
signatures of at most one feature, which would meet by chance, for parts are chosen so many that
similar sets share ``spare`` more. With more such signatures than ``spare`` it leaves out none. Where
``k`` is 0 only equal sets are similar, and these need no signatures. No pair is lost.

Within a slice of documents, those that share a signature are told to be linked by it there and then, and
only the first of them meets other slices, so a signature that a third of all documents have
is no large group anywhere.

Sets that share signatures are verified on the whole sets, without listing pairs:

1. Each set is compared with one pivot, the smallest id of the signatures it shares most.
   Links make components; equal sets are linked by a digest of them alone.
   A set that shares fewer signatures than its size demands of a similar one is left out.
2. A signature whose members are in one component by now has nothing more to tell. For the
   others, members with more features of their own than a link allows are settled;
   what is left falls into clusters connected by signatures, and clusters are compared
   block by block, each task multiplying the incidence matrices of two bounded blocks.

Edge cases: a null text and one without words have the empty set and link with nothing;
fewer words than a shingle are one feature; a very long text is turned over alone; rows of one doc_id are one node; rows of null
doc_id keep a null component; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Recent, partitions, settle, slices, small, stored
from .components import components

_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
#: The most document ids that are broadcast to choose texts, and the most rows of other tables; more are joined by
#: shuffling. What an executor holds of broadcasts must not follow the input.
BROADCAST_IDS, BROADCAST_ROWS = 1_000_000, 100_000
#: Members of a pivot compared in one task, and documents of a block.
PER_PIVOT, PER_BLOCK = 250, 256
#: Features that the documents of a block have on average at most.
BLOCK_FEATURES = 200_000

_WORDS = Recent(lambda w: xxhash.xxh64_intdigest(w), 80_000)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _A
    x = (x ^ (x >> np.uint64(29))) * _B
    return x ^ (x >> np.uint64(32))


def shingles(text: str | None, n: int) -> np.ndarray:
    """Sorted distinct hashes of the shingles of ``n`` words, ASCII letters lowered."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, len(words))
    width = min(n, len(h))
    out = h[: len(h) - width + 1].copy()
    for k in range(1, width):
        out = out * _A + h[k : len(h) - width + 1 + k]
    return np.unique(_mix(out + np.uint64(width)))


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    if len(a) > len(b):
        a, b = b, a
    if not len(a) or 100 * len(a) < percent * len(b):
        return False
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    common = int((b[at] == a).sum())
    return 100 * common >= percent * (len(a) + len(b) - common)


#: Second-level parts of a part, of which subsets leave one out: three up to so many differences, where parts are
#: few and longer signatures tell more, two (so that either is a subset) above, where three cost half as many again.
SECOND, SECOND_ABOVE, FEW = 3, 2, 12


class Bands:
    """Size bands and, for each, the number of first-level parts and of spare signatures."""

    def __init__(self, percent: int, widen: float | None = None):
        self.percent, self.widen = percent, widen or (1.5 if percent >= 85 else 1.3)
        self.low, self.high, self.parts, self.second, self.spare = [1], [1], [], [], []
        self._reach(1)

    def _reach(self, size: int) -> None:
        while self.high[-1] < size or len(self.parts) < len(self.low):
            if len(self.parts) == len(self.low):
                self.low.append(self.high[-1] + 1)
                self.high.append(max(self.low[-1], int(self.low[-1] * self.widen)))
            low, high = self.low[-1], self.high[-1]
            k = (100 - self.percent) * 2 * high // (100 + self.percent)
            parts, spare, second = (k + 2) // 2 if k else 0, 0, SECOND if k <= FEW else SECOND_ABOVE
            if k >= 2:  # as many spare ones as signatures of at most one feature are likely, within a fifth
                for spare in range(1, (k + 1) // 5 + 2):
                    parts = (k + 2 + spare) // 2
                    mean = low * (second - 1) / second / parts
                    if spare >= 1.3 * second * parts * math.exp(-mean) * (1 + mean):
                        break
            self.parts.append(parts)
            self.second.append(second)
            self.spare.append(spare)

    @staticmethod
    def shared(parts: int, apart: int, second: int = SECOND) -> int:
        """The least number of subsets on which two sets agree that differ in ``apart`` features: the first
        difference in a part spoils all subsets but one, another spoils that."""
        once = min(apart, parts)
        return second * parts - (second - 1) * once - min(apart - once, parts)

    def of(self, size: int) -> list[int]:
        """The bands in which a set of ``size`` may meet a similar one."""
        self._reach(100 * size // self.percent + 1)
        own = int(np.searchsorted(self.high, size))
        return [own, own + 1] if 100 * size // self.percent > self.high[own] else [own]

    def signatures(self, features: np.ndarray) -> tuple[np.ndarray, list[int | None]]:
        """Signatures, whose last bit is the band's; for either bit, how many of them a similar set
        shares at least (null without such a band)."""
        out, least, size = [], [None, None], len(features)
        for band in self.of(size) if size else ():
            parts, second = self.parts[band], self.second[band]
            if not parts:
                continue
            fine = second * parts
            part = ((features >> np.uint64(32)) * np.uint64(fine) >> np.uint64(32)).astype(np.int64)
            mixed = _mix(features + np.uint64(band))
            held = self._others(np.bincount(part, minlength=fine), second)
            upper = self._others(np.bincount(part, weights=(mixed >> np.uint64(32)).astype(np.float64), minlength=fine), second).astype(np.uint64)
            lower = self._others(np.bincount(part, weights=(mixed & np.uint64(0xFFFFFFFF)).astype(np.float64), minlength=fine), second).astype(np.uint64)
            sign = _mix(_mix(upper + np.uint64(fine)) + lower * _B + np.arange(fine, dtype=np.uint64) * _A + np.uint64(band))
            sign = sign << np.uint64(1) | np.uint64(band & 1)
            weak = next((w for w in (held <= 1, held == 0) if w.sum() <= self.spare[band]), np.zeros(fine, bool))
            partner = min(100 * size // self.percent, self.high[band]) if size >= self.low[band] else 100 * size // self.percent
            apart = (100 - self.percent) * (size + partner) // (100 + self.percent)
            # of the subsets they agree on, either set may have left out as many as it has spare
            least[band & 1] = self.shared(parts, apart, second) - min(int((held <= 1).sum()), self.spare[band])
            out.append(sign[~weak])
        return np.concatenate(out).view(np.int64) if out else np.zeros(0, np.int64), least

    @staticmethod
    def _others(values: np.ndarray, second: int) -> np.ndarray:
        """For each second-level part the sum over the others of its part."""
        grouped = values.reshape(-1, second)
        return (grouped.sum(axis=1, keepdims=True) - grouped).ravel()


SIZED = "doc_id long, n_shingles long, same_set binary, least array<int>"


def sized(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """SIZED of every row; ``least`` is null for the empty set."""
    return _passed(docs, n, percent, False)


def signatures(docs: DataFrame, n: int, percent: int) -> DataFrame:
    """sign, doc, pivot, deal: of equal sets met in one task only the first has signatures. A null pivot is to
    be found among all of the signature; otherwise the slice has others of it, the first of which is
    the pivot. ``deal``: where the row goes. Texts are read again: that costs less than to keep the
    signatures, and nothing depends on which of equal sets comes first."""
    return _passed(docs, n, percent, True)


def _dealt(sign: np.ndarray, doc: np.ndarray) -> pa.RecordBatch:
    order = np.lexsort((doc, sign))
    sign, doc = sign[order], doc[order]
    new = np.concatenate([[True], sign[1:] != sign[:-1]])
    first = np.flatnonzero(new)
    many = np.diff(np.append(first, len(sign)))[np.cumsum(new) - 1] > 1
    pivot = doc[first][np.cumsum(new) - 1]
    # the first of several is dealt twice: as one that the signature's others may meet, and as its slice's pivot
    sent = np.concatenate([np.flatnonzero(new), np.flatnonzero(many)])
    met = np.arange(len(sent)) >= len(first)
    deal = np.where(met, doc[sent], sign[sent])
    return pa.RecordBatch.from_arrays([pa.array(sign[sent]), pa.array(doc[sent]), pa.array(pivot[sent], mask=~met), pa.array(deal)], names=["sign", "doc", "pivot", "deal"])


def _passed(docs: DataFrame, n: int, percent: int, signs: bool) -> DataFrame:
    names = ["doc_id", "n_shingles", "same_set", "least"]
    kinds = (pa.int64(), pa.int64(), pa.binary(), pa.list_(pa.int32()))

    def run(batches):
        settle("signatures" if signs else "sizes")
        bands, met = Bands(percent), Recent(lambda key: True, 200_000)
        for batch in batches:
            for part in slices(batch):
                rows, own = [], []
                for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    features = shingles(text, n)
                    key = xxhash.xxh3_128_digest(features)
                    if not signs:
                        rows.append((doc_id, len(features), key, bands.signatures(features)[1] if len(features) else None))
                    elif doc_id is not None and len(features) and not (key in met or key in met.older):
                        met[key]  # noqa: B018  remembers it
                        own.append((doc_id, bands.signatures(features)[0]))
                if not signs:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                elif own and (sign := np.concatenate([x for _, x in own])).size:
                    yield _dealt(sign, np.repeat(np.array([d for d, _ in own], np.int64), [len(x) for _, x in own]))

    return docs.select("doc_id", "text").mapInArrow(run, "sign long, doc long, pivot long, deal long" if signs else SIZED)


def shared(signs: DataFrame) -> DataFrame:
    """sign, doc, pivot (smallest doc of the signature, or of it within a slice) for signatures of two rows
    or more. Rows stream past in order, so no group is ever held."""
    dealt = signs.repartition(partitions(signs), "deal").sortWithinPartitions("sign", "doc")

    def run(batches):
        settle("shared signatures")
        sign = pivot = None  # of the run that earlier batches ended with, already told to be shared
        pending = (np.zeros(0, np.int64), np.zeros(0, np.int64))  # its only row otherwise
        for batch in batches:
            known = batch.column(2).is_valid().to_numpy(zero_copy_only=False)
            every, docs = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            if known.any():
                yield pa.RecordBatch.from_arrays([pa.array(every[known]), pa.array(docs[known]), pa.array(batch.column(2).drop_null())], names=["sign", "doc", "pivot"])
            s, d = np.concatenate([pending[0], every[~known]]), np.concatenate([pending[1], docs[~known]])
            if not len(s):
                continue
            new = np.concatenate([[True], s[1:] != s[:-1]])
            first = np.flatnonzero(new)
            size = np.diff(np.append(first, len(s)))
            pivots = d[first]
            multi = size > 1
            if sign is not None and s[0] == sign:
                pivots[0], multi[0] = pivot, True
            pending = (np.zeros(0, np.int64), np.zeros(0, np.int64))
            if multi[-1]:
                sign, pivot = s[-1], pivots[-1]
            else:
                pending, sign = (s[-1:], d[-1:]), None
            run_of = np.cumsum(new) - 1
            keep = multi[run_of]
            if keep.any():
                yield pa.RecordBatch.from_arrays([pa.array(s[keep]), pa.array(d[keep]), pa.array(pivots[run_of[keep]])], names=["sign", "doc", "pivot"])

    return dealt.mapInArrow(run, "sign long, doc long, pivot long")


def enough(rows: DataFrame, least: DataFrame) -> DataFrame:
    """The rows (sign, doc, ...) of documents that share as many signatures as a similar set must.
    ``least``: doc, least. What a document shares both within its slice and beyond counts twice, so
    some may stay that need not."""
    bit = F.col("sign").bitwiseAND(F.lit(1)).cast("int").alias("bit")
    counted = rows.groupBy("doc", bit).count().join(least, "doc").where(F.col("count") >= F.element_at("least", F.col("bit") + 1)).select("doc", "bit")
    able = stored(counted, "able", thin=16)
    return rows.withColumn("bit", bit).join(F.broadcast(able) if small(able, BROADCAST_ROWS) else able, ["doc", "bit"], "left_semi").drop("bit")


def chosen(docs: DataFrame, ids: DataFrame, n: int) -> DataFrame:
    """doc_id and features of the rows of ``docs`` whose doc_id is in ``ids`` (distinct, column doc_id), with its other
    columns. Only the ids choose texts; the other columns meet the sets, which are smaller, and by shuffling
    where they are many."""
    ids = stored(ids, "chosen", thin=16)
    keys = ids.select("doc_id")
    texts = docs.select("doc_id", "text").join(F.broadcast(keys) if small(keys, BROADCAST_IDS) else keys, "doc_id", "left_semi")

    def sets(batches):
        for batch in batches:
            for part in slices(batch):
                features = [shingles(t, n).view(np.int64) for t in part.column(1).to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(features, pa.list_(pa.int64()))], names=["doc_id", "features"])

    held = texts.mapInArrow(sets, "doc_id long, features array<long>")
    return held.join(F.broadcast(ids) if small(ids, BROADCAST_ROWS) else ids, "doc_id")


def pivot_links(docs: DataFrame, edges: DataFrame, n: int, percent: int) -> DataFrame:
    """u, v: the rows of ``edges`` (doc, pivot; one pivot each) whose sets are similar."""
    groups = edges.groupBy("pivot").agg(F.ceil(F.count(F.lit(1)) / PER_PIVOT).cast("int").alias("parts"))
    members = edges.join(groups, "pivot").select(F.col("doc").alias("doc_id"), "pivot", F.pmod(F.xxhash64("doc"), F.col("parts")).cast("int").alias("part"), F.lit(1).alias("member"))
    heads = groups.select(F.col("pivot").alias("doc_id"), "pivot", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(0).alias("member"))
    asked = members.unionByName(heads).groupBy("doc_id").agg(F.collect_list(F.struct("pivot", "part", "member")).alias("asks"))
    rows = chosen(docs, asked, n).select("doc_id", F.explode("asks").alias("ask"), "features").select("doc_id", "ask.pivot", "ask.part", "ask.member", "features")
    dealt = rows.repartition(partitions(docs), "pivot", "part").sortWithinPartitions("pivot", "part", "member")

    def compare(batches):
        settle("pivots")
        key, heads = None, []
        for batch in batches:
            found = []
            values = batch.column(4)
            flat, ends = values.values.to_numpy(), values.offsets.to_numpy()
            for k, (doc_id, pivot, part, member) in enumerate(zip(*(batch.column(c).to_pylist() for c in range(4)), strict=True)):
                features = flat[ends[k] : ends[k + 1]].view(np.uint64)
                if (pivot, part) != key:
                    key, heads = (pivot, part), []
                if not member:
                    heads.append(features.copy())
                elif any(similar(h, features, percent) for h in heads):
                    found.append((doc_id, pivot))
            if found:
                u, v = zip(*found, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["u", "v"])

    return dealt.mapInArrow(compare, "u long, v long")


def block_links(first: list[np.ndarray], second: list[np.ndarray] | None, percent: int) -> list[tuple[int, int]]:
    """Index pairs of similar sets, within ``first`` or between the two lists. Common features are
    counted by products of incidence matrices over slices of the features met twice or more."""
    sets = first + (second or [])
    flat = np.concatenate(sets)
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    _, number, met = np.unique(flat, return_inverse=True, return_counts=True)
    shared_ids = np.cumsum(met > 1) - 1
    keep = met[number] > 1
    owner, number = owner[keep], shared_ids[number[keep]]
    n, m, width = len(first), len(second or first), 4096
    common = np.zeros((n, m), np.float32)
    order = np.argsort(number, kind="stable")
    owner, number = owner[order], number[order]
    for low in range(0, int((met > 1).sum()), width):
        a, b = np.searchsorted(number, [low, low + width])
        incidence = np.zeros((len(sets), width), np.float32)
        incidence[owner[a:b], number[a:b] - low] = 1
        common += incidence[:n] @ (incidence[n:] if second is not None else incidence).T
    size = np.array([len(s) for s in sets])
    union = size[:n, None] + size[None, n:] - common if second is not None else size[:, None] + size[None, :] - common
    i, j = np.nonzero((100 * common >= percent * union) & (common > 0))
    return [(int(a), int(b)) for a, b in zip(i, j, strict=True) if second is not None or a < b]


def residual_links(docs: DataFrame, met: DataFrame, least: DataFrame, firsts: DataFrame, labels: DataFrame, n: int, percent: int) -> DataFrame:
    """u, v: links between different components that share a signature.
    ``met``: sign, doc, pivot; ``firsts``: doc, one for each set; ``labels``: node, component."""
    label = labels.select(F.col("node").alias("doc"), "component")
    placed = met.select("sign", "doc").join(label, "doc", "left").select("sign", "doc", F.coalesce("component", "doc").alias("component"))
    open_rows = placed.join(firsts.select("doc"), "doc", "left_semi")
    for _ in range(2):  # what the first round drops leaves fewer signatures to the second
        open_signs = stored(open_rows.groupBy("sign").agg(F.min("component").alias("a"), F.max("component").alias("b")).where("a < b").select("sign"), "open-signs", thin=16)
        open_rows = stored(open_rows.join(F.broadcast(open_signs) if small(open_signs, BROADCAST_ROWS) else open_signs, "sign", "left_semi"), "open", thin=4)
        open_rows = enough(open_rows, least)
    open_rows = stored(open_rows, "open", thin=16)
    asked = open_rows.select(F.col("doc").alias("doc_id"), "component").distinct()
    held = stored(chosen(docs, asked, n).select(F.col("doc_id").alias("doc"), "component", "features"), "open-sets")
    own = held.select("doc", F.explode("features").alias("f")).groupBy("f").agg(F.count(F.lit(1)).alias("c"), F.min("doc").alias("doc")).where("c = 1").groupBy("doc").agg(F.count(F.lit(1)).alias("own"))
    able = held.join(own, "doc", "left").where(F.coalesce("own", F.lit(0)) * 100 <= (100 - percent) * F.size("features"))
    able = able.select("doc", "component", "features")
    rows = open_rows.join(able.select("doc").distinct(), "doc", "left_semi")
    heads = rows.groupBy("sign").agg(F.min("doc").alias("v"), F.min("component").alias("a"), F.max("component").alias("b")).where("a < b").select("sign", "v")
    stars = rows.join(heads, "sign").select(F.col("doc").alias("u"), "v").where("u <> v")
    clusters = components(stars)
    able_size = able.select(F.col("doc").alias("node"), F.size("features").alias("size"))
    sizes = clusters.join(able_size, "node").groupBy("component").agg(F.greatest(F.count(F.lit(1)) / PER_BLOCK, F.sum("size") / BLOCK_FEATURES).alias("weight"))
    blocks = clusters.join(sizes, "component").select(F.col("node").alias("doc"), F.col("component").alias("cluster"), F.ceil("weight").cast("int").alias("blocks"))
    blocks = blocks.withColumn("block", F.pmod(F.xxhash64("doc"), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tasks = able.join(blocks, "doc").select("cluster", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "block", "doc", "component", "features")

    def compare(key, rows):
        settle("blocks")
        low, high = key[1].as_py(), key[2].as_py()
        rows = rows.sort_by("doc")
        block, component = (rows[c].to_numpy() for c in ("block", "component"))
        held = pa.concat_arrays(rows["features"].chunks)
        flat, ends = held.values.to_numpy().view(np.uint64), held.offsets.to_numpy()
        parts = [np.flatnonzero(block == b) for b in ((low,) if low == high else (low, high))]
        sets_of = [[flat[ends[k] : ends[k + 1]] for k in p] for p in parts]
        pairs = block_links(sets_of[0], sets_of[1] if len(sets_of) > 1 else None, percent) if all(sets_of) else []
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            while parent.setdefault(x, x) != x:
                parent[x] = parent[parent[x]]
                x = parent[x]
            return x

        out = []
        ca, cb = component[parts[0]], component[parts[-1]]
        for i, j in pairs:
            a, b = root(int(ca[i])), root(int(cb[j]))
            if a != b:  # a forest is enough
                parent[max(a, b)] = min(a, b)
                out.append((int(ca[i]), int(cb[j])))
        u, v = zip(*out, strict=True) if out else ((), ())
        return pa.table([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["u", "v"])

    return tasks.groupBy("cluster", "low", "high").applyInArrow(compare, "u long, v long")


def link_components(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable by links)."""
    table = stored(sized(docs, n, percent), "sized")
    least = table.where("least is not null and doc_id is not null").select(F.col("doc_id").alias("doc"), "least")
    met = stored(enough(stored(shared(signatures(docs, n, percent)), "met", thin=4), least), "met", thin=8)
    heads = met.select(F.col("doc").alias("pivot")).distinct()
    pivots = met.where("doc <> pivot").join(F.broadcast(heads) if small(heads, BROADCAST_ROWS) else heads, "pivot", "left_semi").groupBy("doc", "pivot").count()
    edges = pivots.groupBy("doc").agg(F.max_by("pivot", F.struct("count", -F.col("pivot"))).alias("pivot"))
    verified = pivot_links(docs, stored(edges, "edges", thin=16), n, percent)
    sets = table.where("n_shingles > 0 and doc_id is not null").select("doc_id", "same_set")
    several = stored(sets.groupBy("same_set").agg(F.min("doc_id").alias("doc"), F.count(F.lit(1)).alias("c")).where("c > 1").select("same_set", "doc"), "copies", thin=16)
    several = F.broadcast(several) if small(several, BROADCAST_ROWS) else several
    copies = sets.join(several, "same_set").select(F.col("doc_id").alias("u"), F.col("doc").alias("v"))
    # of equal sets, one that has met others
    firsts = stored(met.select(F.col("doc").alias("doc_id")).distinct().join(sets, "doc_id").groupBy("same_set").agg(F.min("doc_id").alias("doc")), "firsts", thin=16)
    labels = stored(components(verified.unionByName(copies)), "labels", thin=16)
    more = stored(residual_links(docs, met, least, firsts, labels, n, percent), "more", thin=4)
    if not more.isEmpty():
        joined = components(more).select(F.col("node").alias("old"), F.col("component").alias("new"))
        alone = joined.join(labels, F.col("old") == F.col("component"), "left_anti").select(F.col("old").alias("node"), F.col("new").alias("component"))
        labels = labels.join(joined, F.col("component") == F.col("old"), "left").select("node", F.coalesce("new", "component").alias("component")).unionByName(alone)
    return table.select("doc_id", "n_shingles").join(labels.select(F.col("node").alias("doc_id"), "component"), "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"))


def representatives(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` without the rows whose component holds a smaller doc_id; all columns stay.
    Documents without words, and rows of null doc_id, stay."""
    gone = link_components(docs, n, percent).where("component_id < doc_id").select("doc_id").distinct()
    gone = stored(gone, "near-copies", thin=16)
    return docs.join(F.broadcast(gone) if small(gone, BROADCAST_IDS) else gone, "doc_id", "left_anti").select(*docs.columns)
