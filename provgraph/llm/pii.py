"""Personal data by patterns and by a semi-Markov conditional random field.

Base spans come from fixed patterns with checks (leftmost, non-overlapping for each kind).
The model adds spans that the patterns miss. It scores whole candidate segments of tokens:
features of a segment see all of it at once (digit groups, separators, checksums, the
words before it). An unbroken run of letters and digits is one token and may be a segment at
any length; segments of several tokens are bounded. Dynamic programming over the tokens
chooses boundaries and kinds jointly, and training maximises the conditional likelihood
with the same recursion. Only the surroundings of digits, ``@`` and spelt-out
addresses are decoded; elsewhere no feature could fire.

The model is trained here, on lines made by a rule and on a bounded sample of documents. Of
the sample only the base kinds are known: base spans are labelled, all else is none of the base
kinds, and whether it is one of the others is left open and summed over.

Base patterns are found in time linear in the text, whatever it holds: addresses are looked for
around each ``@``, and dotted numbers as chains.

Edge cases: a null text is the empty one and has no spans; white space only, ties and
repeated rows need no care; positions are code points; an empty table gives no rows;
extra columns are ignored by ``find`` and kept by ``mask``.
"""

from __future__ import annotations

import hashlib
import random
import re
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import settle, slices

#: The patterns and limits of the base kinds.
EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
_CHAIN, _NUMBERS = re.compile(r"[0-9]+(?:\.[0-9]+)+"), re.compile("[0-9]+")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "id", "iban", "secret")

_DIGIT = re.compile("[0-9]")
_TOKEN = re.compile(r"[^\W_]+|\s+|.", re.DOTALL)
_TRIGGER = re.compile(r"[0-9@]|[\[(]at[\])]|\bdot\b")
#: Characters around a trigger that are decoded with it (whole runs of letters and digits at both
#: ends), and tokens and characters of the longest segment of several tokens.
CONTEXT, LONGEST, WIDEST = 32, 24, 64
#: Documents whose base spans help to train, and the characters that each may have; the bounds hold at every input size.
SAMPLE_ROWS, SAMPLE_LONGEST = 200, 20_000

#: The score by which a known label wins or a ruled-out one loses in training.
SURE = 60.0

Span = tuple[int, int, str]


def luhn(digits: str) -> bool:
    total = sum(int(d) if k % 2 == 0 else sum(divmod(2 * int(d), 10)) for k, d in enumerate(reversed(digits)))
    return total % 10 == 0


def base_spans(text: str) -> list[Span]:
    """By start, then by kind as listed."""
    out: list[Span] = []
    if "@" in text:
        out += [(*span, "email") for span in _addresses(text)]
    if _DIGIT.search(text):
        if "." in text:
            out += [(*span, "ip") for span in _dotted(text) if all(len(p := part.lstrip("0")) <= 3 and int(p or 0) <= 255 for part in text[slice(*span)].split("."))]
        for m in CARD.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 14 <= len(digits) <= 19 and luhn(digits):
                out.append((*m.span(), "card"))
        if "+" in text:
            out += [(*m.span(), "phone") for m in PHONE.finditer(text) if 10 <= len(_DIGIT.findall(m[0])) <= 15]
    return sorted(out, key=_order)


_IN_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")


def _addresses(text: str) -> Iterable[tuple[int, int]]:
    """Matches of EMAIL from left to right: each starts with the whole run before an ``@``."""
    done, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > done and text[start - 1] in _IN_LOCAL:
            start -= 1
        m = EMAIL.match(text, start) if start < at else None
        if m:
            yield m.span()
            done = m.end()
        else:
            done = at + 1
        at = text.find("@", done)


def _dotted(text: str) -> Iterable[tuple[int, int]]:
    """Matches of IP from left to right: each four numbers of a chain, beginning with its first."""
    for chain in _CHAIN.finditer(text):
        parts = [m.span() for m in _NUMBERS.finditer(text, *chain.span())]
        yield from ((parts[k][0], parts[k + 3][1]) for k in range(0, len(parts) - 3, 4))


def _order(span: Span) -> tuple[int, int, int]:
    return span[0], KINDS.index(span[2]), span[1]


def regions(text: str) -> list[tuple[int, int]]:
    """Stretches around triggers, within a line, merged where they touch."""
    out: list[list[int]] = []
    for m in _TRIGGER.finditer(text):
        if out and m.start() + CONTEXT <= out[-1][1]:
            continue
        start = max(m.start() - CONTEXT, 0)
        start = max(start, text.rfind("\n", start, m.start()) + 1)
        stop = min(m.end() + CONTEXT, len(text))
        line = text.find("\n", m.end(), stop)
        stop = stop if line < 0 else line
        while stop < len(text) and text[stop].isalnum() and text[stop - 1].isalnum():
            stop += 1
        if out and start <= out[-1][1]:
            out[-1][1] = max(out[-1][1], stop)
        else:
            while start and text[start].isalnum() and text[start - 1].isalnum():
                start -= 1
            out.append([start, stop])
    return [(a, b) for a, b in out]


def _bucket(n: int) -> str:
    return str(n) if n < 5 else "5-8" if n < 9 else "9" if n == 9 else "10-13" if n < 14 else "14-19" if n < 20 else "20+"


def features(text: str, start: int, stop: int) -> list[str]:
    """What a segment shows as a whole, and what stands around it."""
    s = text[start:stop]
    digits = "".join(_DIGIT.findall(s))
    groups = [str(min(len(g), 9)) for g in re.findall("[0-9]+", s)]
    rest = re.sub("[0-9]", "", s)
    letters = [c for c in rest if c.isalpha()]
    marks = "".join(sorted(set(re.sub(r"\w", "", s))))[:6]
    left, right = text[max(0, start - 1) : start], text[stop : stop + 1]
    before = re.findall(r"[^\W\d_]+|=", text[max(0, start - 16) : start])
    out = ["digits=" + _bucket(len(digits)), "groups=" + "-".join(groups[:7]), "marks=" + marks, f"start={'9' if s[0].isdigit() else 'a' if s[0].isalpha() else s[0]}", f"end={'9' if s[-1].isdigit() else 'a' if s[-1].isalpha() else s[-1]}"]
    out.append("left=" + ("" if not left or left.isspace() else "a" if left.isalpha() else "9" if left.isdigit() else left))
    out.append("right=" + ("" if not right or right.isspace() else "a" if right.isalpha() else "9" if right.isdigit() else right))
    out.append(f"letters={'none' if not letters else 'upper' if all(c.isupper() for c in letters) else 'hex' if all(c in 'abcdef' for c in letters) else 'some'}&{_bucket(len(digits))}")
    if before:
        out.append("before=" + before[-1].lower()[:8])
    if letters and digits and len(s) >= 16 and s.isalnum():
        out.append("mixed=" + ("key" if s.isupper() else "hex" if all(c in "0123456789abcdef" for c in s) else "other"))
    if "@" in s:
        out.append("address=" + str(bool(EMAIL.fullmatch(s))))
    if (len(s) <= WIDEST or not s.isalnum()) and re.fullmatch(r"[\w.+-]+ ?[\[(]?(?:at|@)[\])]? ?[\w-]+(?: ?[\[(]?(?:dot|\.)[\])]? ?[\w-]+)+", s):
        out.append("spelt")
    if len(digits) >= 14 and not letters:
        out.append("luhn=" + str(luhn(digits)))
    if IP.fullmatch(s):
        out.append("dotted=" + str(all(int(p) <= 255 for p in s.split("."))))
    if re.fullmatch(r"[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?", s):
        out.append("iban")
    return out


class Lattice:
    """Tokens of a region and its candidate segments."""

    def __init__(self, text: str, start: int, stop: int):
        self.bounds = [start, *(start + m.end() for m in _TOKEN.finditer(text[start:stop]))]
        solid = [not text[a:b].isspace() and (text[a] in "+([" or text[a:b].isalnum()) for a, b in zip(self.bounds, self.bounds[1:], strict=False)]
        closes = [text[a:b].isalnum() for a, b in zip(self.bounds, self.bounds[1:], strict=False)]
        n = len(solid)
        self.segments: list[tuple[int, int]] = []
        self.features: list[list[str]] = []
        for i in range(n):
            if not solid[i] or (i and text[self.bounds[i] - 1].isalnum() and text[self.bounds[i]].isalnum()):
                continue
            for j in range(i + 1, min(n, i + LONGEST) + 1):
                a, b = self.bounds[i], self.bounds[j]
                if not closes[j - 1] or b < len(text) and text[b].isalnum() or b - a < 7:
                    continue
                if j > i + 1 and ("\n" in text[a:b] or b - a > WIDEST):
                    break
                if _TRIGGER.search(text, a, b):
                    self.segments.append((i, j))
                    self.features.append(features(text, a, b))

    @property
    def length(self) -> int:
        return len(self.bounds) - 1


def _sum(values: list[float]) -> float:
    most = max(values)
    return most + float(np.log(np.exp(np.array(values) - most).sum()))


class SemiMarkov:
    """Weights for (feature, kind); a token outside segments scores nothing."""

    def __init__(self, kinds: tuple[str, ...] = KINDS):
        self.kinds, self.index, self.weights = kinds, {}, np.zeros((1, len(kinds)))

    def _ids(self, names: Iterable[str], grow: bool = False) -> list[int]:
        if grow:
            return [self.index.setdefault(n, len(self.index) + 1) for n in ("bias", *names)]
        return [self.index[n] for n in ("bias", *names) if n in self.index]

    def _scores(self, ids: list[list[int]]) -> np.ndarray:
        return np.array([self.weights[x].sum(axis=0) for x in ids]).reshape(-1, len(self.kinds))

    @staticmethod
    def _ending(lattice: Lattice) -> list[list[int]]:
        ends: list[list[int]] = [[] for _ in range(lattice.length + 1)]
        for k, (_, j) in enumerate(lattice.segments):
            ends[j].append(k)
        return ends

    def decode(self, text: str, start: int, stop: int) -> list[Span]:
        lattice = Lattice(text, start, stop)
        if not lattice.segments:
            return []
        scores, ends = self._scores([self._ids(f) for f in lattice.features]), self._ending(lattice)
        kind = scores.argmax(axis=1)
        best, back = [0.0] * (lattice.length + 1), [-1] * (lattice.length + 1)
        for j in range(1, lattice.length + 1):
            best[j] = best[j - 1]
            for k in ends[j]:
                value = best[lattice.segments[k][0]] + scores[k, kind[k]]
                if value > best[j]:
                    best[j], back[j] = value, k
        out, j = [], lattice.length
        while j > 0:
            if back[j] < 0:
                j -= 1
            else:
                i, e = lattice.segments[back[j]]
                out.append((lattice.bounds[i], lattice.bounds[e], self.kinds[kind[back[j]]]))
                j = i
        return out[::-1]

    def expected(self, lattice: Lattice, scores: np.ndarray, ends: list[list[int]]) -> np.ndarray:
        """How likely each segment is there with each kind, over all segmentations."""
        most = scores.max(axis=1)
        whole = np.log(np.exp(scores - most[:, None]).sum(axis=1)) + most
        n, segments = lattice.length, lattice.segments
        ahead, behind = [0.0] * (n + 1), [0.0] * (n + 1)
        starts: list[list[int]] = [[] for _ in range(n + 1)]
        for k, (i, _) in enumerate(segments):
            starts[i].append(k)
        for j in range(1, n + 1):
            ahead[j] = _sum([ahead[j - 1], *(ahead[segments[k][0]] + whole[k] for k in ends[j])]) if ends[j] else ahead[j - 1]
        for i in range(n - 1, -1, -1):
            behind[i] = _sum([behind[i + 1], *(behind[segments[k][1]] + whole[k] for k in starts[i])]) if starts[i] else behind[i + 1]
        edge = np.array([ahead[i] + behind[j] - ahead[n] for i, j in segments])
        return np.exp(edge[:, None] + scores)

    def fit(self, examples: list[tuple[str, list[Span], tuple[str, ...]]], epochs: int = 6, rate: float = 0.3, decay: float = 1e-4) -> SemiMarkov:
        """Stochastic gradient ascent on the likelihood of what is known: each example has its text, its
        spans, and the kinds of which it does not tell where they are."""
        held = []
        for text, spans, unknown in examples:
            for start, stop in regions(text):
                lattice = Lattice(text, start, stop)
                if not lattice.segments:
                    continue
                true = {(a, b): k for a, b, k in spans}
                # added to the scores: what the labels rule out, and what they are sure of
                labels = np.tile([0.0 if k in unknown else -SURE for k in self.kinds], (len(lattice.segments), 1))
                for k, (i, j) in enumerate(lattice.segments):
                    kind = true.get((lattice.bounds[i], lattice.bounds[j]))
                    if kind is not None:
                        labels[k] = [SURE if x == kind else -SURE for x in self.kinds]
                held.append((lattice, [self._ids(f, grow=True) for f in lattice.features], labels, self._ending(lattice)))
        self.weights = np.zeros((len(self.index) + 1, len(self.kinds)))
        order = random.Random(11)
        for epoch in range(epochs):
            order.shuffle(held)
            for lattice, ids, labels, ends in held:
                scores = self._scores(ids)
                change = self.expected(lattice, scores, ends) - self.expected(lattice, scores + labels, ends)
                step = rate / (1 + epoch)
                for k in np.flatnonzero(np.abs(change).max(axis=1) > 1e-4):
                    self.weights[ids[k]] -= step * change[k]
            self.weights *= 1 - decay
        return self


def made_lines(n: int = 700, seed: int = 5) -> list[tuple[str, list[Span]]]:
    """Lines of invented words around one sensitive or harmless item, by a rule."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice(("on", "er", "ta", "mi", "le", "ku", "sa", "ré", "in", "do")) for _ in range(r.randint(1, 4)))
    ds = lambda k: "".join(r.choice("0123456789") for _ in range(k))
    hexa = lambda k: "".join(r.choice("0123456789abcdef") for _ in range(k))
    name = lambda: "".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(r.randint(3, 9)))
    tld = lambda: r.choice(("com", "org", "net", "de", "fr"))

    def card() -> str:
        body = r.choice("3456") + ds(14)
        whole = next(body + c for c in "0123456789" if luhn(body + c))
        return r.choice((whole, " ".join(whole[i : i + 4] for i in range(0, 16, 4)), "-".join(whole[i : i + 4] for i in range(0, 16, 4))))

    def unlucky() -> str:
        body = "".join(r.choice("0123456789") for _ in range(r.randint(13, 18)))
        return next(body + c for c in "1234567890" if not luhn(body + c))

    def iban() -> str:
        whole = r.choice(("DE", "FR", "ES", "GB")) + ds(20)
        return r.choice((whole, " ".join(whole[i : i + 4] for i in range(0, len(whole), 4))))

    makers = (
        ("email", lambda: r.choice((f"{name()}.{ds(2)}@mail{ds(1)}.{name()}.{tld()}", f"{name()}@{name()}.{tld()}", f"{name()} at {name()} dot {tld()}", f"{name()} [at] {name()} [dot] {tld()}", f"{name()}(at){name()}.{tld()}"))),
        ("ip", lambda: ".".join(str(r.randint(1, 255)) for _ in range(4))),
        ("card", card),
        ("phone", lambda: r.choice((f"+1 ({ds(3)}) {ds(3)}-{ds(4)}", f"({ds(3)}) {ds(3)}-{ds(4)}", f"{ds(3)}-{ds(3)}-{ds(4)}", f"{ds(3)}.{ds(3)}.{ds(4)}", f"+{r.randint(20, 99)} {ds(3)} {ds(4)} {ds(3)}", f"+{r.randint(20, 99)}{ds(9)}"))),
        ("id", lambda: f"{ds(3)}-{ds(2)}-{ds(4)}"),
        ("iban", iban),
        ("secret", lambda: "AKIA" + "".join(r.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567") for _ in range(16))),
        ("secret", lambda: r.choice(("password=", "token=", "api_key=", 'token = "', 'secret: "')) + "\0" + hexa(r.choice((18, 32, 40)))),
    )
    harmless = (
        lambda: f"{r.randint(1900, 2030)}-{r.randint(1, 12):02}-{r.randint(1, 28):02}", lambda: f"{ds(1)}.{ds(1)}", lambda: f"version {ds(1)}.{ds(1)}.{ds(2)}", lambda: f"{r.randint(1900, 2030)}", lambda: f"{ds(2)},{ds(3)}.{ds(2)}",
        lambda: f"{r.randint(1900, 2000)}-{r.randint(2001, 2030)}", lambda: f"{r.randint(0, 23)}:{ds(2)}:{ds(2)}", lambda: f"978-{ds(1)}-{ds(2)}-{ds(6)}-{ds(1)}", lambda: f"#{ds(r.randint(3, 8))}", lambda: ds(r.randint(1, 12)), lambda: f"{ds(3)} {ds(3)} {ds(3)}", lambda: f"{name()}{ds(2)}",
        lambda: f"{ds(3)}-{ds(4)}", lambda: f"{ds(3)} {word()} {ds(4)}", lambda: f"{r.randint(1, 28)}.{r.randint(1, 12)}.{r.randint(1950, 2030)}", lambda: f"{word()} dot {word()}", lambda: f"{ds(2)}/{ds(2)}/{ds(4)}", lambda: f"({ds(4)})", lambda: f"{word()} @ {word()}", unlucky, unlucky,
    )
    out = []
    for k in range(n):
        left, right = " ".join(word() for _ in range(r.randint(0, 5))), " ".join(word() for _ in range(r.randint(0, 5)))
        kind, make = (None, harmless[k // 2 % len(harmless)]) if k % 2 else makers[k // 2 % len(makers)]
        lead, mark, item = (x := make()).partition("\0")
        lead, item = (lead, item) if mark else ("", x)
        text = f"{left} {lead}" if left else lead
        span = (len(text), len(text) + len(item), kind)
        text += item + ('"' if lead.endswith('"') else "") + r.choice(("", ".", ",", " ")) + " " + right
        out.append((text, [span] if kind else []))
    return out


def train(sample: Iterable[str | None] = ()) -> SemiMarkov:
    """A model from made lines, which are labelled in full, and from the base spans of ``sample``, of which
    only the regions count and the other kinds are left open."""
    others = tuple(k for k in KINDS if k not in BASE_KINDS)
    return SemiMarkov().fit([*((t, spans, ()) for t, spans in made_lines()), *((t, base_spans(t), others) for t in sample if t)])


def sample_texts(docs: DataFrame, rows: int = SAMPLE_ROWS, longest: int = SAMPLE_LONGEST) -> list[str | None]:
    """Training texts, the same in every run: of those with digits, the ones whose ids have the smallest hashes."""
    some = docs.select("text", F.xxhash64("doc_id").alias("a"), F.xxhash64("text").alias("b")).where((F.length("text") < longest) & F.col("text").rlike("[0-9]"))
    picked = docs.sparkSession.createDataFrame([tuple(r) for r in some.select("a", "b").distinct().orderBy("a", "b").limit(rows).collect()], "a long, b long")
    found = some.join(F.broadcast(picked), ["a", "b"]).groupBy("a", "b").agg(F.min("text").alias("text"))
    return [r.text for r in found.orderBy("a", "b").collect()]


def find_spans(text: str | None, model: SemiMarkov) -> tuple[list[Span], list[Span]]:
    """Base spans, and all spans: base ones and those of the model that touch none of them, or whose
    unbroken run of letters and digits only happens to hold the digits of a card."""
    text = text or ""
    base = base_spans(text)
    added = []
    if _TRIGGER.search(text):
        for start, stop in regions(text):
            inside = [s for s in base if s[0] < stop and s[1] > start]
            for span in model.decode(text, start, stop):
                run = span[2] in ("secret", "iban") and text[span[0] : span[1]].isalnum() and not text[span[0] : span[1]].isdigit()
                if all(span[1] <= a or span[0] >= b or run and kind == "card" for a, b, kind in inside):
                    added.append(span)
    return base, sorted([*base, *added], key=_order)


def joined(spans: list[Span]) -> str:
    return ",".join(f"{kind}:{start}:{stop}" for start, stop, kind in spans)


def find(docs: DataFrame, model: SemiMarkov | None = None) -> DataFrame:
    """doc_id, counts of the base kinds, base_sha256 and spans."""
    model = model or train(sample_texts(docs))

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                rows = []
                for text in part.column(1).to_pylist():
                    base, every = find_spans(text, model)
                    rows.append((*(sum(s[2] == k for s in base) for k in BASE_KINDS), hashlib.sha256(joined(base).encode()).hexdigest(), joined(every)))
                kinds = [pa.int64()] * 4 + [pa.string()] * 2
                columns = [pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), *columns], names=["doc_id", *(f"n_{k}" for k in BASE_KINDS), "base_sha256", "spans"])

    counts = ", ".join(f"n_{k} long" for k in BASE_KINDS)
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id long, {counts}, base_sha256 string, spans string")


def masked(text: str, spans: list[Span]) -> str:
    """Each stretch of overlapping spans gives way to the name of its first kind."""
    out, at = [], 0
    stretch: list | None = None
    for start, stop, kind in [*spans, (len(text) + 1, len(text) + 1, "")]:
        if stretch and start >= stretch[1]:
            out += [text[at : stretch[0]], f"<{stretch[2]}>"]
            at, stretch = stretch[1], None
        if stretch:
            stretch[1] = max(stretch[1], stop)
        else:
            stretch = [start, stop, kind]
    return "".join([*out, text[at:]])


def mask(docs: DataFrame, model: SemiMarkov | None = None) -> DataFrame:
    """``docs`` with every span masked; ``n_chars`` follows the text if it is there. Null stays null."""
    model = model or train(sample_texts(docs))
    names = docs.columns

    def run(batches):
        settle("personal data")
        for batch in batches:
            for part in slices(batch):
                texts = part.column(names.index("text")).to_pylist()
                changed = [t if t is None else masked(t, s) if (s := find_spans(t, model)[1]) else t for t in texts]
                columns = list(part.columns)
                columns[names.index("text")] = pa.array(changed, part.schema.field("text").type)
                if "n_chars" in names:
                    k = names.index("n_chars")
                    columns[k] = pa.array([n if a == b else len(b) for a, b, n in zip(texts, changed, columns[k].to_pylist(), strict=True)], columns[k].type)
                yield pa.RecordBatch.from_arrays(columns, schema=part.schema)

    return docs.mapInArrow(run, docs.schema)
