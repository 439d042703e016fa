"""Best-fit packing of tokenised documents into sequences of a fixed capacity.

Lengths never exceed the capacity, so how the pieces are packed follows from a histogram
with one count for each length, however many documents there are. The driver plans on
that histogram with linear grouping; the plan says, for ranges of ranks within a length,
which sequences they fill, and executors look their rows up in it. No row leaves the
executors, and the plan's size is bounded by the capacity.

Planning:

1. Lengths above ``capacity // small_part`` are large (several borders are tried and the
   plan with the fewest sequences stays). Sorted from long to short they are
   cut into groups of equal cardinality, each rounded up to its longest member.
2. For these few sizes the best mix of configurations (contents of one sequence) is the
   solution of a linear programme; its columns are generated by a knapsack over the
   duals. Multiplicities are rounded down.
3. The actual pieces of each group take the places of the rounded ones; sequences that
   hold the same lengths stay together as one class.
4. Large pieces left over by the rounding, and then the small ones, go from long to
   short into the sequence with the least room that still takes them.

Edge cases: null and empty texts are one end id; an empty table packs to no rows; repeated
rows are packed once each, and of equal (doc_id, piece) any order will do; a null doc_id stays null; a very long text
is turned over alone; extra columns of the input are ignored.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_texts, stored
from .encoding import encoder, release

#: Pieces of one length that are ranked together.
BUCKET_ROWS = 500_000
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def cut(docs: DataFrame, vocabulary: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """One row per piece: documents longer than ``capacity`` ids are cut, others stay whole."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        enc, rows = encoder(vocabulary), []
        for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            ids = np.append(enc.encode(text), end_id).astype("<u4")
            for k, start in enumerate(range(0, len(ids), capacity)):
                part = ids[start : start + capacity]
                rows.append((doc_id, k, start, len(part), zlib.crc32(part.tobytes())))
        names = ("doc_id", "piece", "start", "length", "ids_crc32")
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
        columns = zip(*rows, strict=True) if rows else ([],) * 5
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=names)

    return map_texts(docs.select("doc_id", "text"), run, PIECES)


def grouped(counts: dict[int, int], groups: int) -> list[tuple[int, list[tuple[int, int, int]]]]:
    """Linear grouping: (rounded size, runs of (length, first rank, count)), long to short."""
    lengths = sorted(counts, reverse=True)
    if len(lengths) <= groups:
        return [(n, [(n, 0, counts[n])]) for n in lengths]
    total = sum(counts.values())
    bounds = [total * (g + 1) // groups for g in range(groups)]
    out, g, seen, runs = [], 0, 0, []
    for n in lengths:
        first, left = 0, counts[n]
        while left:
            take = min(left, bounds[g] - seen)
            if take:
                runs.append((n, first, take))
                first, left, seen = first + take, left - take, seen + take
            if seen >= bounds[g] and g < groups - 1:
                if runs:
                    out.append((runs[0][0], runs))
                g, runs = g + 1, []
    if runs:
        out.append((runs[0][0], runs))
    merged: list[tuple[int, list]] = []
    for size, runs in out:
        if merged and merged[-1][0] == size:
            merged[-1][1].extend(runs)
        else:
            merged.append((size, runs))
    return merged


def _knapsack(values: np.ndarray, sizes: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """The most valuable multiset of sizes that fits, and its worth."""
    best, pick = np.zeros(capacity + 1), np.full(capacity + 1, -1)
    for room in range(int(sizes.min()), capacity + 1):
        fits = sizes <= room
        gain = np.where(fits, values + best[np.where(fits, room - sizes, 0)], -1.0)
        k = int(gain.argmax())
        if gain[k] > best[room - 1] + 1e-12:
            best[room], pick[room] = gain[k], k
        else:
            best[room] = best[room - 1]
    column, room = np.zeros(len(sizes)), capacity
    while room > 0:
        if pick[room] < 0:
            room -= 1
        else:
            column[pick[room]] += 1
            room -= int(sizes[pick[room]])
    return float(best[capacity]), column


def configurations(sizes: list[int], demand: list[int], capacity: int, rounds: int = 1500) -> list[tuple[np.ndarray, int]]:
    """Configurations and whole multiplicities (rounded down) of the fractional optimum."""
    size, need = np.array(sizes), np.array(demand, dtype=float)
    basis = np.diag((capacity // size).astype(float))
    for _ in range(rounds):
        duals = np.linalg.solve(basis.T, np.ones(len(size)))
        worth, column = _knapsack(duals, size, capacity)
        if worth <= 1 + 1e-9:
            break
        amount, change = np.linalg.solve(basis, need), np.linalg.solve(basis, column)
        ratio = np.where(change > 1e-9, np.maximum(amount, 0) / np.where(change > 1e-9, change, 1), np.inf)
        basis[:, int(ratio.argmin())] = column
    amount = np.floor(np.linalg.solve(basis, need) + 1e-7).astype(int)
    out, left = [], np.array(demand)
    for k, m in enumerate(amount):
        column = basis[:, k].astype(int)
        fits = min((int(left[j] // column[j]) for j in np.flatnonzero(column)), default=0)
        m = max(0, min(int(m), fits))
        if m:
            out.append((column, m))
            left -= m * column
    return out


class _Bins:
    """Sequences in classes of equal content, found by the room they have left. A class is
    (first sequence, how many, [(length, first rank, pieces in each)])."""

    def __init__(self, capacity: int):
        self.capacity, self.made = capacity, 0
        self.by_room: dict[int, list] = defaultdict(list)

    def open(self, many: int, content: list) -> None:
        room = self.capacity - sum(n * k for n, _, k in content)
        self.by_room[room].append((self.made, many, content))
        self.made += many

    def best_fit(self, length: int, rank: int, count: int) -> None:
        rooms = sorted(r for r, held in self.by_room.items() if held and r >= length)
        for room in rooms:
            each, held = room // length, self.by_room[room]
            while held and count:
                base, many, content = held.pop()
                full = min(many, count // each)
                if full:
                    self.by_room[room - each * length].append((base, full, [*content, (length, rank, each)]))
                    rank, count = rank + full * each, count - full * each
                if full < many:
                    base, many, content = base + full, many - full, self._after(content, full)
                    if count:
                        self.by_room[room - count * length].append((base, 1, [*content, (length, rank, count)]))
                        base, many, content = base + 1, many - 1, self._after(content, 1)
                        rank, count = rank + count, 0
                    if many:
                        held.append((base, many, content))
            if not count:
                return
        if count:
            each = self.capacity // length
            if full := count // each:
                self.open(full, [(length, rank, each)])
            if rest := count % each:
                self.open(1, [(length, rank + full * each, rest)])

    @staticmethod
    def _after(content: list, bins: int) -> list:
        return [(n, rank + bins * k, k) for n, rank, k in content]

    def rows(self) -> np.ndarray:
        """(length, first rank, end rank, first sequence, pieces in each, offset), sorted."""
        out = []
        for held in self.by_room.values():
            for base, many, content in held:
                offset = 0
                for n, rank, k in content:
                    out.append((n, rank, rank + many * k, base, k, offset))
                    offset += n * k
        return np.array(sorted(out), dtype=np.int64).reshape(-1, 6)


def best_plan(counts: dict[int, int], capacity: int = 2048, small_parts: tuple[int, ...] = (2, 3, 4, 8), groups: int = 64) -> tuple[np.ndarray, int]:
    """The plan with the fewest sequences over several borders between large and small,
    ending early at the least number that the total length allows."""
    least, best = -(-sum(n * c for n, c in counts.items()) // capacity), None
    for part in small_parts:
        found = plan(counts, capacity, part, groups)
        if best is None or found[1] < best[1]:
            best = found
        if best[1] <= least:
            break
    return best


def plan(counts: dict[int, int], capacity: int = 2048, small_part: int = 8, groups: int = 64) -> tuple[np.ndarray, int]:
    """Where each (length, rank) goes, and how many sequences there are."""
    bins, counts = _Bins(capacity), {n: c for n, c in counts.items() if c}
    if counts.get(capacity):
        bins.open(counts[capacity], [(capacity, 0, 1)])
    large = {n: c for n, c in counts.items() if capacity // small_part < n < capacity}
    left: list[tuple[int, int, int]] = []
    if large:
        by_group = grouped(large, groups)
        queues = [list(reversed(runs)) for _, runs in by_group]
        for column, many in configurations([s for s, _ in by_group], [sum(r[2] for r in runs) for _, runs in by_group], capacity):
            places = []  # for each place in the configuration: the runs that fill it, one piece for each sequence
            for j in np.flatnonzero(column):
                for _ in range(column[j]):
                    taken, need = [], many
                    while need:
                        n, rank, count = queues[j].pop()
                        take = min(need, count)
                        taken.append((n, rank, take))
                        if take < count:
                            queues[j].append((n, rank + take, count - take))
                        need -= take
                    places.append(taken)
            ends = sorted({int(e) for taken in places for e in np.cumsum([t[2] for t in taken])})
            at = 0
            cursors = [[list(t) for t in taken] for taken in places]
            for end in ends:
                content = []
                for taken in cursors:
                    n, rank, count = taken[0]
                    content.append((n, rank, 1))
                    taken[0] = [n, rank + end - at, count - (end - at)]
                    if not taken[0][2]:
                        taken.pop(0)
                bins.open(end - at, content)
                at = end
        left = sorted((run for queue in queues for run in queue), reverse=True)
    for n, rank, count in left:
        bins.best_fit(n, rank, count)
    for n in sorted((n for n in counts if n <= capacity // small_part and n < capacity), reverse=True):
        bins.best_fit(n, 0, counts[n])
    return bins.rows(), bins.made


def pack(pieces: DataFrame, capacity: int = 2048, *, bucket_rows: int = BUCKET_ROWS, small_parts: tuple[int, ...] = (2, 3, 4, 8), groups: int = 64, order: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """``pieces`` (with a column ``length`` from 1 to ``capacity``) and where each one lies.

    ``pieces`` should be a stored table: it is read three times. A length is ranked in buckets of about
    ``bucket_rows`` pieces, so no task gets all pieces of a length that most of them share, however many there are."""
    spark = pieces.sparkSession
    many = [(r.length, -(-r["count"] // bucket_rows)) for r in pieces.groupBy("length").count().collect()]  # at most capacity rows
    buckets = F.broadcast(spark.createDataFrame(many, "length long, _buckets long"))
    dealt = pieces.join(buckets, "length").withColumn("_bucket", F.pmod(F.xxhash64(*order), F.col("_buckets")).cast("int")).select(*pieces.columns, "_bucket")
    found = dealt.groupBy("length", "_bucket").count().collect()  # at most capacity + pieces / bucket_rows rows
    counts: dict[int, int] = defaultdict(int)
    first: dict[tuple[int, int], int] = {}
    for length, bucket, n in sorted(map(tuple, found)):
        first[length, bucket] = counts[length]
        counts[length] += n
    rows, _ = best_plan(counts, capacity, small_parts, groups)
    base = spark.createDataFrame([(n, b, r) for (n, b), r in first.items()], "length long, _bucket int, _first long")
    within = Window.partitionBy("length", "_bucket").orderBy(*order)
    ranked = dealt.withColumn("_rank", F.row_number().over(within) - 1).join(F.broadcast(base), ["length", "_bucket"])
    ranked = ranked.select(*pieces.columns, (F.col("_first") + F.col("_rank")).alias("_rank"))
    names = pieces.columns

    def place(batches):
        release()  # the vocabulary is not needed any more
        keys = (rows[:, 0] << 44) | rows[:, 1]
        for batch in batches:
            length, rank = (batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", "_rank"))
            at = rows[np.searchsorted(keys, (length << 44) | rank, side="right") - 1] if len(rank) else rows[:0]
            steps = rank - at[:, 1]
            out = [batch.column(batch.schema.get_field_index(c)) for c in names]
            out += [pa.array(at[:, 3] + steps // at[:, 4]), pa.array(at[:, 5] + steps % at[:, 4] * length)]
            yield pa.RecordBatch.from_arrays(out, names=[*names, "sequence_id", "offset"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    return ranked.mapInArrow(place, f"{schema}, sequence_id long, offset long")


def best_fit_packing(docs: DataFrame, vocabulary: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """Tokenise, cut and pack: PIECES and sequence_id, offset."""
    return pack(stored(cut(docs, vocabulary, capacity, end_id), "pieces"), capacity)
