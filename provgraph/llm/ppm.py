"""Language-model scores by prediction by partial matching over bytes.

A trie of byte contexts up to ORDER bytes is held as sorted tables of (context, symbol)
counts. A symbol is looked up under the longest context the trie has; where it was not seen
there, an escape is paid (distinct symbols / (occurrences + distinct symbols)) and the next
shorter context is asked, without the symbols that the longer one has already excluded.
Symbols seen under a context were seen under each of its suffixes, so for every context one
number, its share of the shorter context's mass, settles the exclusion ahead of time.
Every text ends with an end symbol, and starts in a context of end symbols.

A *pretrained* model counts the training documents: each task counts its texts and counts are
summed by gram. A trie of at most ``max_grams`` longest grams is sent out whole. A larger one
stays in shared tables, from which nothing is left out: the final log probabilities of its
most frequent grams are sent out, and all other grams that the texts ask for are looked up
by shuffled joins, level by level, with the same result. An *adaptive* code starts empty and
learns each text as it reads.

Edge cases: a null text is the empty one; the empty text costs its end symbol; without
training texts every symbol is uniform; a very long text is turned over in windows; repeated rows score alike and are counted as often
as they occur; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter, defaultdict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SLICE_BYTES, broadcast_if_small, slices, small, stored

ORDER, SYMBOLS, BITS = 4, 257, 9
MAX_GRAMS = 1_500_000
#: Rows of a table of grams or contexts that may be broadcast to a join.
KNOWN_ROWS = 50_000
#: Words with known counts that are broadcast; all others are joined by shuffling.
FREQUENT_WORDS = 150_000


def grams(texts: Iterable[str | None], order: int = ORDER) -> np.ndarray:
    """Each position of each text as a packed gram of ``order`` context symbols and its own."""
    parts = []
    for text in texts:
        parts += [np.zeros(order, np.uint64), np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint64) + 1]
    if not parts:
        return np.zeros(0, np.uint64)
    symbols = np.concatenate([*parts, np.zeros(order, np.uint64)])
    packed = symbols[: len(symbols) - order].copy()
    for k in range(1, order + 1):
        packed = packed << np.uint64(BITS) | symbols[k : len(symbols) - order + k]
    starts = np.cumsum([0] + [len(parts[k]) + order for k in range(1, len(parts), 2)])
    keep = np.ones(len(packed), bool)  # positions that would predict the padding before the next text
    for s in starts[1:-1]:
        keep[s - order + 1 : s] = False
    keep[starts[-1] - order + 1 :] = False
    return packed[keep]


#: Bytes of a text above which it is turned over in windows.
LONG = 1 << 19


def windows(text: str, order: int = ORDER, size: int = LONG) -> Iterator[np.ndarray]:
    """The grams of one long text, as ``grams`` gives them, in parts; each part begins with the last symbols of the
    one before, so none is lost."""
    data = text.encode("utf-8", "surrogatepass")
    for at in range(0, len(data) + 1, size):
        before = np.frombuffer(data[max(0, at - order) : at], np.uint8).astype(np.uint64) + 1
        here = np.frombuffer(data[at : at + size], np.uint8).astype(np.uint64) + 1
        end = np.zeros(1 if at + size > len(data) else 0, np.uint64)
        symbols = np.concatenate([np.zeros(order - len(before), np.uint64), before, here, end])
        packed = symbols[: len(symbols) - order].copy()
        for k in range(1, order + 1):
            packed = packed << np.uint64(BITS) | symbols[k : len(symbols) - order + k]
        yield packed


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order]
    if not len(keys):
        return keys, counts
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[first], np.add.reduceat(counts, first)


class Table:
    """Sorted keys behind a direct table of their upper hash bits."""

    def __init__(self, keys: np.ndarray):
        self.keys = keys
        self.bits = max(10, int(len(keys)).bit_length() + 1)
        self.slots = np.full(1 << self.bits, -1, np.int32)
        home = self._home(keys)
        self.slots[home[::-1]] = np.arange(len(keys), dtype=np.int32)[::-1]

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Index of each key, or -1."""
        if not len(self.keys):
            return np.full(len(keys), -1, np.int64)
        at = self.slots[self._home(keys)].astype(np.int64)
        wrong = np.flatnonzero((at >= 0) & (self.keys[at] != keys))
        if len(wrong):
            asked = keys[wrong]
            k = np.searchsorted(self.keys, asked)
            k[k == len(self.keys)] = 0
            at[wrong] = np.where(self.keys[k] == asked, k, -1)
        return at


class Model:
    """``levels[k]``: sorted packed grams of ``k`` context symbols and one more, and their counts.
    Each gram's suffix has to be in the level below."""

    def __init__(self, levels: list[tuple[np.ndarray, np.ndarray]]):
        self.order, self.levels = len(levels) - 1, []
        for k, (keys, n) in enumerate(levels):
            keys, n = keys.astype(np.uint64), n.astype(np.float64)
            contexts = keys >> np.uint64(BITS)
            new = np.concatenate([[True], contexts[1:] != contexts[:-1]]) if len(keys) else np.zeros(0, bool)
            first = np.flatnonzero(new)
            total = np.add.reduceat(n, first) if len(first) else np.zeros(0)
            kinds = np.diff(np.append(first, len(keys))).astype(np.float64)
            # the last entry of each array stands for a context that is not there
            level = {"log_n": np.log10(n), "under": (np.cumsum(new) - 1).astype(np.int32), "whole": _log(total + kinds), "escape": _log(kinds) - _log(total + kinds), "total": total, "kinds": kinds, "n": n}
            level["seen"], level["known"] = Table(keys), Table(contexts[first])
            if k and len(keys):
                below = self.levels[k - 1]
                suffix = below["seen"].find(keys & np.uint64((1 << BITS * k) - 1))
                taken, parent = np.add.reduceat(below["n"][suffix], first), below["under"][suffix[first]]
                left, left_kinds = below["total"][parent] - taken, below["kinds"][parent] - kinds
                level["rest"] = _log(left + left_kinds)
                level["rest_escape"] = np.where(left_kinds > 0, _log(left_kinds) - level["rest"], 0.0)
            else:
                level["rest"] = level["rest_escape"] = np.zeros(len(first))
            self.levels.append(level)
        for level in self.levels:
            for name in ("total", "kinds", "n"):
                del level[name]
        self.unseen = -math.log10(max(SYMBOLS - len(levels[0][0]), 1))

    @classmethod
    def of(cls, keys: np.ndarray, counts: np.ndarray, order: int = ORDER) -> Model:
        """From the sorted grams of the longest order alone."""
        levels = [(keys.astype(np.uint64), counts)]
        for k in range(order - 1, -1, -1):
            levels.append(summed(levels[-1][0] & np.uint64((1 << BITS * (k + 1)) - 1), levels[-1][1]))
        return cls(levels[::-1])

    def log10(self, packed: np.ndarray) -> np.ndarray:
        """Log probability of each gram's last symbol after its context."""
        out = np.zeros(len(packed))
        at = np.arange(len(packed))
        longer = None  # for each open position the context it escaped from, or -1
        for k in range(self.order, -1, -1):
            level = self.levels[k]
            asked = packed[at] & np.uint64((1 << BITS * (k + 1)) - 1)
            seen = level["seen"].find(asked)
            hit = np.flatnonzero(seen >= 0)
            miss = np.flatnonzero(seen < 0)
            under = level["under"][seen[hit]]
            if longer is None:
                out[at[hit]] += level["log_n"][seen[hit]] - level["whole"][under]
            else:
                above, old = self.levels[k + 1], longer[hit]
                entered = np.where(old >= 0, above["rest"][old] if len(above["rest"]) else 0.0, level["whole"][under])
                out[at[hit]] += level["log_n"][seen[hit]] - entered
            context = level["known"].find(asked[miss] >> np.uint64(BITS))
            there = np.flatnonzero(context >= 0)
            pay = level["escape"][context[there]]
            if longer is not None:
                old = longer[miss[there]]
                above = self.levels[k + 1]
                pay = np.where(old >= 0, above["rest_escape"][old] if len(above["rest"]) else 0.0, pay)
            out[at[miss[there]]] += pay
            at, longer = at[miss], context
        out[at] += self.unseen
        return out

    def scores(self, texts: list[str | None]) -> list[float]:
        if any(t and len(t) > LONG for t in texts):
            return [math.fsum(float(self.log10(w).sum()) for w in windows(t, self.order)) if t and len(t) > LONG else self.scores([t])[0] for t in texts]
        sizes = [len((t or "").encode("utf-8", "surrogatepass")) + 1 for t in texts]
        return np.add.reduceat(self.log10(grams(texts, self.order)), np.cumsum([0, *sizes[:-1]])).tolist() if texts else []


def _log(x: np.ndarray) -> np.ndarray:
    return np.log10(np.maximum(x, 1e-300))


def adaptive_bits(text: str | None, order: int = 3) -> float:
    """Code length of one text by a trie that learns as it goes, with symbol exclusion."""
    data = [b + 1 for b in (text or "").encode("utf-8", "surrogatepass")] + [0]
    seen: dict[tuple, Counter] = defaultdict(Counter)
    history, bits = [0] * order, 0.0
    for s in data:
        excluded: set[int] = set()
        for k in range(order, -1, -1):
            met = seen.get(tuple(history[order - k :]))
            if not met:
                continue
            left = {x: c for x, c in met.items() if x not in excluded}
            whole = sum(left.values()) + len(left)
            if s in left:
                bits -= math.log2(left[s] / whole)
                break
            if left:
                bits -= math.log2(len(left) / whole)
            excluded |= met.keys()
        else:
            bits += math.log2(SYMBOLS - len(excluded))
        for k in range(order + 1):
            seen[tuple(history[order - k :])][s] += 1
        history = [*history[1:], s] if order else []
    return bits


def held_out(doc_id: int | None) -> bool:
    return zlib.crc32(str(doc_id).encode()) % 10 == 0 if doc_id is not None else False


def words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def train_grams(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """gram, n over the training documents."""

    def run(batches):
        keys, counts, size = np.zeros(0, np.uint64), np.zeros(0, np.int64), 0
        held: list[str | None] = []

        def add(packed: np.ndarray) -> None:
            nonlocal keys, counts
            fresh, n = np.unique(packed, return_counts=True)
            keys, counts = summed(np.concatenate([keys, fresh]), np.concatenate([counts, n]))

        def fold():
            nonlocal size
            add(grams(held, order))
            held.clear()
            size = 0

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if not held_out(doc_id):
                    if text and len(text) > LONG:
                        for part in windows(text, order):
                            add(part)
                        continue
                    held.append(text)
                    size += len(text or "")
                    if size > SLICE_BYTES // 2:
                        fold()
            if len(keys) > 4_000_000:
                yield pa.RecordBatch.from_arrays([pa.array(keys.astype(np.int64)), pa.array(counts)], names=["gram", "n"])
                keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        if held:
            fold()
        for k in range(0, len(keys), 200_000):
            yield pa.RecordBatch.from_arrays([pa.array(keys[k : k + 200_000].astype(np.int64)), pa.array(counts[k : k + 200_000])], names=["gram", "n"])

    return docs.select("doc_id", "text").mapInArrow(run, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n"))


def _arrays(df: DataFrame, value: str, kind: type) -> tuple[np.ndarray, np.ndarray]:
    rows = df.select("gram", value).toArrow()
    keys = rows["gram"].to_numpy().astype(np.uint64)
    by = np.argsort(keys)
    return keys[by], rows[value].to_numpy().astype(kind)[by]


class Ready:
    """Final log probabilities of some grams; ``log10`` is NaN for all others."""

    def __init__(self, keys: np.ndarray, logs: np.ndarray, order: int):
        self.table, self.logs, self.order = Table(keys), np.append(logs, np.nan), order

    def log10(self, packed: np.ndarray) -> np.ndarray:
        return self.logs[self.table.find(packed)]


class Tables:
    """The trie as shared tables: for each level its grams, and for each context what an escape from
    it and a hit below it cost."""

    def __init__(self, counted: DataFrame, order: int):
        self.order, self.grams, self.contexts = order, [], []
        for k in range(order + 1):
            grams_k = counted if k == order else stored(counted.groupBy(self._suffix(k).alias("gram")).agg(F.sum("n").alias("n")), "grams", thin=4)
            own = grams_k.select("gram", "n", self._context().alias("context"))
            if k:
                below = self.grams[k - 1].select(F.col("gram").alias("suffix"), F.col("n").alias("m"))
                own = own.withColumn("suffix", self._suffix(k - 1)).join(broadcast_if_small(below, KNOWN_ROWS), "suffix")
            else:
                own = own.withColumn("m", F.lit(0))
            found = own.groupBy("context").agg(F.sum("n").alias("total"), F.count(F.lit(1)).alias("kinds"), F.sum("m").alias("taken"))
            if k:
                above = self.contexts[k - 1].select(F.col("context").alias("parent"), F.col("total").alias("t"), F.col("kinds").alias("q"))
                found = found.withColumn("parent", F.col("context").bitwiseAND(F.lit((1 << BITS * (k - 1)) - 1))).join(broadcast_if_small(above, KNOWN_ROWS), "parent")
                left, left_kinds = F.col("t") - F.col("taken"), F.col("q") - F.col("kinds")
                rest = _log_of(left + left_kinds)
                found = found.withColumns({"rest": rest, "rest_escape": F.when(left_kinds > 0, _log_of(left_kinds) - rest).otherwise(0.0)})
            else:
                found = found.withColumns({"rest": F.lit(0.0), "rest_escape": F.lit(0.0)})
            whole = _log_of(F.col("total") + F.col("kinds"))
            self.grams.append(grams_k)
            self.contexts.append(stored(found.select("context", "total", "kinds", whole.alias("whole"), (_log_of(F.col("kinds")) - whole).alias("escape"), "rest", "rest_escape"), "contexts", thin=4))
        self.unseen = -math.log10(max(SYMBOLS - self.grams[0].count(), 1))

    @staticmethod
    def _suffix(k: int) -> Column:
        return F.col("gram").bitwiseAND(F.lit((1 << BITS * (k + 1)) - 1))

    @staticmethod
    def _context() -> Column:
        return F.shiftright("gram", BITS)

    def logs(self, asked: DataFrame) -> DataFrame:
        """gram, log of distinct grams of the longest order."""
        free = asked.select("gram").withColumns({"log": F.lit(0.0), "rest": F.lit(None).cast("double"), "rest_escape": F.lit(None).cast("double")})
        settled = None
        for k in range(self.order, -1, -1):
            level = self.grams[k].select(F.col("gram").alias("key"), "n")
            known = self.contexts[k].select(F.col("context").alias("under"), "whole", "escape", F.col("rest").alias("own_rest"), F.col("rest_escape").alias("own_escape"))
            at = free.withColumn("key", self._suffix(k)).join(broadcast_if_small(level, KNOWN_ROWS), "key", "left")
            at = stored(at.withColumn("under", F.shiftright("key", BITS)).join(broadcast_if_small(known, KNOWN_ROWS), "under", "left"), "asked")
            hit = at.where("n is not null").select("gram", (F.col("log") + F.log10("n") - F.coalesce("rest", "whole")).alias("log"))
            settled = hit if settled is None else settled.unionByName(hit)
            there = F.col("escape").isNotNull()
            paid = F.when(there, F.coalesce("rest_escape", "escape")).otherwise(0.0)
            free = at.where("n is null").select("gram", (F.col("log") + paid).alias("log"), F.col("own_rest").alias("rest"), F.col("own_escape").alias("rest_escape"))
        return settled.unionByName(free.select("gram", (F.col("log") + F.lit(self.unseen)).alias("log")))

    def ready(self, most: int) -> Ready:
        frequent = self.grams[self.order].orderBy(F.desc("n"), "gram").limit(most)
        return Ready(*_arrays(self.logs(stored(frequent, "frequent")), "log", np.float64), self.order)


def _log_of(x: Column) -> Column:
    return F.log10(F.greatest(x.cast("double"), F.lit(1e-300)))


def train(docs: DataFrame, order: int = ORDER, max_grams: int = MAX_GRAMS) -> Model:
    """A whole model to send out, for texts scored elsewhere. One of more than ``max_grams`` grams cannot be sent and
    raises; ``score`` has no such limit."""
    counted = stored(train_grams(docs, order), "grams", thin=8)
    if not small(counted, max_grams):
        raise ValueError(f"more than {max_grams} grams")
    return Model.of(*_arrays(counted, "n", np.int64), order)


def word_counts(docs: DataFrame) -> DataFrame:
    """word (ASCII letters lowered), n over the training documents."""

    def run(batches):
        seen: Counter = Counter()

        def done():
            names, counts = list(seen), list(seen.values())
            for k in range(0, len(names), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(names[k : k + 100_000], pa.binary()), pa.array(counts[k : k + 100_000], pa.int64())], names=["word", "n"])
            seen.clear()

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if not held_out(doc_id):
                    seen.update(words(text))
                    if len(seen) > 600_000:
                        yield from done()
        yield from done()

    return docs.select("doc_id", "text").mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


def score(docs: DataFrame, order: int = ORDER, max_grams: int = MAX_GRAMS, frequent: int = FREQUENT_WORDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score (add-a-tenth unigrams over
    words and the end) and score (the trie's log10 probability of the text)."""
    counts = stored(word_counts(docs), "words", thin=4)
    texts = docs.select("doc_id").mapInArrow(_count_training, "n long").agg(F.sum("n")).first()[0] or 0
    n_words, kinds = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    total, distinct = n_words + texts, kinds + (texts > 0)
    base = math.log10(total + 0.1 * (distinct + 1))
    common = {bytes(r.word): r.n for r in counts.orderBy(F.desc("n")).limit(frequent).collect()}
    counted = stored(train_grams(docs, order), "grams", thin=8)
    tables = None if small(counted, max_grams) else Tables(counted, order)
    model = Model.of(*_arrays(counted, "n", np.int64), order) if tables is None else tables.ready(max_grams)
    sent = docs.sparkSession.sparkContext.broadcast((model, {w: math.log10(n + 0.1) - base for w, n in common.items()}))
    end = math.log10(texts + 0.1) - base

    def run(batches):
        from pyspark import TaskContext

        trie, known = sent.value
        row = TaskContext.get().partitionId() << 36
        for batch in batches:
            for part in slices(batch, most_bytes=1 << 20):
                out = []
                held = part.column(1).to_pylist()
                values, asked, asked_n = whole_scores(trie, held)
                for doc_id, text, value, grams_asked, grams_n in zip(part.column(0).to_pylist(), held, values, asked, asked_n, strict=True):
                    tokens = words(text)
                    found = list(map(known.get, tokens))
                    rare = Counter(w for w, f in zip(tokens, found, strict=True) if f is None) if None in found else {}
                    logs = [f for f in found if f is not None]
                    out.append((row, doc_id, held_out(doc_id), len(tokens) + 1, len(logs) + (texts > 0), math.fsum(logs) + end, value, list(rare), list(rare.values()), grams_asked, grams_n))
                    row += 1
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds_out, strict=True)], names=names)

    names = ["row", "doc_id", "held_out", "n_tokens", "n_common", "base_common", "score", "rare", "rare_n", "asked", "asked_n"]
    kinds_out = [pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.list_(pa.binary()), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int64())]
    schema = "row long, doc_id long, held_out boolean, n_tokens long, n_common long, base_common double, score double, rare array<binary>, rare_n array<long>, asked array<long>, asked_n array<long>"
    scored = stored(docs.select("doc_id", "text").mapInArrow(run, schema), "scored")
    pairs = scored.select("row", F.explode(F.arrays_zip("rare", "rare_n")).alias("x")).select("row", F.col("x.rare").alias("word"), F.col("x.rare_n").alias("m"))
    n = F.coalesce("n", F.lit(0))
    rare = pairs.join(counts, "word", "left").groupBy("row").agg(F.sum(F.when(n > 0, F.col("m")).otherwise(0)).alias("n_rare"), F.sum(F.col("m") * (F.log10(n + F.lit(0.1)) - F.lit(base))).alias("base_rare"))
    if tables is not None:
        wanted = stored(scored.select("row", F.explode(F.arrays_zip("asked", "asked_n")).alias("x")).select("row", F.col("x.asked").alias("gram"), F.col("x.asked_n").alias("m")), "asked")
        found = wanted.join(tables.logs(wanted.select("gram").distinct()), "gram").groupBy("row").agg(F.sum(F.col("m") * F.col("log")).alias("asked_score"))
        scored = scored.join(found, "row", "left").withColumn("score", F.col("score") + F.coalesce("asked_score", F.lit(0.0)))
    return scored.drop("rare", "rare_n", "asked", "asked_n").join(rare, "row", "left").select("doc_id", "held_out", "n_tokens", (F.col("n_common") + F.coalesce("n_rare", F.lit(0))).alias("n_known"), F.lit(total).cast("long").alias("train_tokens"), (F.col("base_common") + F.coalesce("base_rare", F.lit(0.0))).alias("base_score"), "score")


def whole_scores(trie: Model | Ready, texts: list[str | None]) -> tuple[list[float], list, list]:
    """Scores, and for each text the grams the score leaves open with their counts (or nothing)."""
    if isinstance(trie, Model):
        return trie.scores(texts), [None] * len(texts), [None] * len(texts)
    values, asked, counts = [], [], []
    for text in texts:
        value, keys, n = 0.0, np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for packed in windows(text, trie.order) if text and len(text) > LONG else [grams([text], trie.order)]:
            logs = trie.log10(packed)
            open_ = np.isnan(logs)
            value += float(logs[~open_].sum())
            fresh, m = np.unique(packed[open_], return_counts=True)
            keys, n = summed(np.concatenate([keys, fresh]), np.concatenate([n, m]))
        values.append(value)
        asked.append(keys.astype(np.int64).tolist())
        counts.append(n.tolist())
    return values, asked, counts


def _count_training(batches):
    for b in batches:
        yield pa.RecordBatch.from_arrays([pa.array([sum(not held_out(x) for x in b.column(0).to_pylist())], pa.int64())], names=["n"])
