"""Quality rules as a short-circuit cascade.

Every rule is a test on one text with its own cost. On a bounded sample each rule's cost
(seconds of CPU) and selectivity (share rejected) are estimated, and the rules are ordered
by rejection per cost. The cascade stops at the first rule that rejects. The order changes
the work, never the verdict: a document is kept if no rule rejects it.

Words are maximal runs without ASCII white space. Edge cases: a null text has no words; it,
the empty text and texts of white space have zero in every measure and fail the base rule;
repeated rows are judged alike; an empty table gives no rows; extra columns are ignored by
``measure`` and passed through by ``keep``.
"""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import slices

#: The characters counted as symbols, and ASCII white space.
SYMBOLS, BLANKS = "#*$%&|<>", " \t\n\x0b\x0c\r"
WINDOW = 8
#: Rows of the sample that orders the cascade; the bound holds at every input size.
SAMPLE_ROWS = 400
SAMPLE_LONGEST = 50_000

_ALPHABETIC = re.compile(r"[^\W\d_]")


class Text:
    """A text and its measures, each computed when first asked for."""

    def __init__(self, text: str | None):
        self.text = text or ""

    @cached_property
    def words(self) -> list[bytes]:
        return self.text.encode("utf-8", "surrogatepass").split()

    @cached_property
    def n_words(self) -> int:
        return len(self.words)

    @cached_property
    def word_chars(self) -> int:
        return len(self.text) - sum(map(self.text.count, BLANKS))

    @cached_property
    def n_symbols(self) -> int:
        return sum(map(self.text.count, SYMBOLS))

    @cached_property
    def lines(self) -> list[str]:
        return [x for x in self.text.split("\n") if x.strip(BLANKS)]

    @cached_property
    def n_dup_lines(self) -> int:
        return len(self.lines) - len(set(self.lines))

    @cached_property
    def n_repeat_words(self) -> int:
        """Words inside windows of WINDOW words that occur twice or more. Pairs of equal ids are
        renumbered three times, so equal numbers mean equal windows without hashing."""
        if self.n_words <= WINDOW:
            return 0
        numbers: dict[bytes, int] = {}
        ids = np.array([numbers.setdefault(w, len(numbers)) for w in self.words], dtype=np.int64)
        step = 1
        while step < WINDOW:
            pairs = ids[:-step] * (int(ids.max()) + 1) + ids[step:]
            ordered = np.sort(pairs)
            if not (ordered[1:] == ordered[:-1]).any():
                return 0
            ids = np.unique(pairs, return_inverse=True)[1]
            step *= 2
        again = np.bincount(ids)[ids] > 1
        cover = np.zeros(len(ids) + WINDOW, dtype=np.int32)
        cover[np.flatnonzero(again)] += 1
        cover[np.flatnonzero(again) + WINDOW] -= 1
        return int((np.cumsum(cover) > 0).sum())

    @cached_property
    def n_echoes(self) -> int:
        """Words equal to the word before them."""
        return sum(map(bytes.__eq__, self.words[1:], self.words))

    @cached_property
    def n_alphabetic(self) -> int:
        """Words with a letter."""
        found, seen = 0, {}
        for w in self.words:
            has = seen.get(w)
            if has is None:
                has = seen[w] = bool(_ALPHABETIC.search(w.decode("utf-8", "surrogatepass")))
            found += has
        return found


@dataclass(frozen=True)
class Rule:
    name: str
    rejects: Callable[[Text], bool]


#: Thresholds in whole numbers, so no verdict hangs on rounding.
RULES = (
    Rule("few_words", lambda t: t.n_words < 20),
    Rule("repeated_windows", lambda t: 100 * t.n_repeat_words > 30 * t.n_words),
    Rule("symbols", lambda t: 10 * t.n_symbols > t.n_words),
    Rule("word_length", lambda t: not 2 * t.n_words <= t.word_chars <= 15 * t.n_words),
    Rule("repeated_lines", lambda t: 100 * t.n_dup_lines > 60 * len(t.lines)),
    Rule("echoed_words", lambda t: 100 * t.n_echoes > 20 * t.n_words),
    Rule("few_letters", lambda t: 100 * t.n_alphabetic < 70 * t.n_words),
)
BASE = ("few_words", "repeated_windows")


@dataclass(frozen=True)
class Estimate:
    name: str
    cost_s: float
    rejected: float

    @property
    def worth(self) -> float:
        return self.rejected / max(self.cost_s, 1e-9)


def estimate(texts: list[str | None], rules: tuple[Rule, ...] = RULES) -> list[Estimate]:
    """Mean cost and share rejected of every rule, each measured alone on fresh texts."""
    out = []
    for rule in rules:
        fresh = [Text(t) for t in texts]
        began = time.process_time()
        rejected = sum(map(rule.rejects, fresh))
        out.append(Estimate(rule.name, (time.process_time() - began) / max(len(texts), 1), rejected / max(len(texts), 1)))
    return out


def ordered(texts: list[str | None], rules: tuple[Rule, ...] = RULES) -> tuple[Rule, ...]:
    """Rules by falling rejection per cost; ties keep the given order."""
    worth = {e.name: e.worth for e in estimate(texts, rules)}
    return tuple(sorted(rules, key=lambda r: -worth[r.name]))


def sample_texts(docs: DataFrame, rows: int = SAMPLE_ROWS) -> list[str | None]:
    return [r.text for r in docs.select("text").where(F.coalesce(F.length("text"), F.lit(0)) < SAMPLE_LONGEST).sample(0.2, seed=7).limit(rows).collect()]


def first_rejection(text: Text, rules: tuple[Rule, ...]) -> str | None:
    for rule in rules:
        if rule.rejects(text):
            return rule.name
    return None


MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def measure(docs: DataFrame, rules: tuple[Rule, ...] | None = None) -> DataFrame:
    """doc_id, the five base measures, base_failed and kept."""
    rules = rules or ordered(sample_texts(docs))
    base = {r.name: r for r in rules if r.name in BASE}

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                rows = []
                for text in map(Text, part.column(1).to_pylist()):
                    failed = any(r.rejects(text) for r in base.values())
                    rows.append((*(getattr(text, m) for m in MEASURES), failed, not failed and first_rejection(text, rules) is None))
                kinds = [pa.int64()] * 5 + [pa.bool_()] * 2
                columns = [pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], names=["doc_id", *MEASURES, "base_failed", "kept"])

    schema = ", ".join(["doc_id long", *(f"{m} long" for m in MEASURES), "base_failed boolean", "kept boolean"])
    return docs.select("doc_id", "text").mapInArrow(run, schema)


def keep(docs: DataFrame, rules: tuple[Rule, ...] | None = None) -> DataFrame:
    """The rows of ``docs`` that no rule rejects, with all their columns."""
    rules = rules or ordered(sample_texts(docs))

    def run(batches):
        for batch in batches:
            at = batch.schema.get_field_index("text")
            for part in slices(batch):
                stays = [first_rejection(Text(t), rules) is None for t in part.column(at).to_pylist()]
                if any(stays):
                    yield part.filter(pa.array(stays))

    return docs.mapInArrow(run, docs.schema)
