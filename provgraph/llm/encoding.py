"""Token ids of whole texts, as the ``tokenizers`` library gives them.

For Latin letters, digits and common marks the library's merges are replayed over whole texts by
a faster merge routine, loaded with the merges of the same file and compared with the library
when it is loaded; if any id differs there, and for all other and odd texts, the library itself
is asked. A worker holds the library's own vocabulary only once it meets such a text.

numpy finds where words or pieces end, from a table of character classes, and writes each byte as
one character, of the upper half where it ends one; a word vocabulary also drops the white space. So
the routine splits at marked characters alone. Nothing is remembered from text to text.
"""

from __future__ import annotations

import json
import re
import unicodedata

import numpy as np

from .common import forget

_ENCODERS: dict[str, TextEncoder] = {}
#: What a text may not hold for the faster routine: characters other than Latin ones and common marks, a
#: dotted capital I (two characters in lower case) and separators that count as blanks in one library only.
_ODD = re.compile(r"[^\x00-\x1b\x20-\u012f\u0131-\u017f\u2010-\u2027]").search
#: Texts with this never reach the faster routine; named as its special token, it spares the routine a search at every byte.
_NEVER = "<|"
_SPACE, _LETTER, _NUMBER, _MARK = range(4)


def _classes() -> np.ndarray:
    """Class of every character that the faster routine meets."""
    out = np.full(0x2030, _MARK, np.uint8)
    for code in (*range(0x180), *range(0x2010, 0x2028)):
        kind = unicodedata.category(chr(code))[0]
        out[code] = _LETTER if kind == "L" else _NUMBER if kind == "N" else _SPACE if chr(code).isspace() else _MARK
    return out


_CLASS = _classes()
_BYTES = np.where(np.arange(0x2030) < 0x80, 1, np.where(np.arange(0x2030) < 0x800, 2, 3)).astype(np.int64)
#: What an apostrophe takes with it.
_SHORTENED = ("s", "t", "re", "ve", "m", "ll", "d")


def _byte_letters() -> dict[str, int]:
    """The letters by which byte-level vocabularies write bytes: printable ones stand for themselves,
    the others follow from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(hidden)}


def _ends_of_words(text: str, code: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Where a word ends in a vocabulary that drops white space: a run of letters or of marks, one number, or a
    shortened word."""
    ends = np.append(kind[1:] != kind[:-1], True)
    ends |= kind == _NUMBER
    _shorten(text, code, kind, ends)
    return ends


def _ends_of_pieces(text: str, code: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Where a piece ends in a byte vocabulary: runs of a class, to which one blank before them belongs; of longer
    white space the last character stands apart from the others, if something follows."""
    ends = np.append(kind[1:] != kind[:-1], True)
    space = kind == _SPACE
    last = np.flatnonzero(space[:-1] & ~space[1:])
    inner = last[last > 0]
    ends[inner[space[inner - 1]] - 1] = True
    ends[last[code[last] == 32]] = False
    _shorten(text, code, kind, ends)
    return ends


def _shorten(text: str, code: np.ndarray, kind: np.ndarray, ends: np.ndarray) -> None:
    """An apostrophe that begins a piece and stands before a shortened word takes it along."""
    for at in np.flatnonzero((code == 39) & ends) if "'" in text else ():  # a mark alone, before another class
        if at == 0 or ends[at - 1]:
            taken = next((w for w in _SHORTENED if text.startswith(w, at + 1)), None)
            if taken:
                ends[at], ends[at + len(taken)] = False, True


def _symbols(text: str, words: bool) -> str:
    """One character for each byte of the text's UTF-8, 256 higher at the end of each piece; for ``words`` in lower
    case and without white space."""
    if words:
        text = text.lower()
    code = np.frombuffer(text.encode("utf-16-le"), np.uint16)
    kind = _CLASS[code]
    ends = (_ends_of_words if words else _ends_of_pieces)(text, code, kind)
    if text.isascii():
        units = code + (ends.astype(np.uint16) << 8)
        kept = kind != _SPACE if words else None
    else:
        many = _BYTES[code]
        units = np.frombuffer(text.encode(), np.uint8).astype(np.uint16)
        units[np.cumsum(many)[ends] - 1] += 256
        kept = np.repeat(kind != _SPACE, many) if words else None
    return (units if kept is None else units[kept]).tobytes().decode("utf-16-le")


class _Merges:
    """Merges of a vocabulary file, by rank, over the symbols of ``_symbols``. Where only ends of words have tokens
    of their own, a symbol has its token's id as rank; a byte vocabulary has each token twice, as the end of a piece
    and not, so that no merge can cross the end of a piece: its ranks are twice the ids, and one more at an end."""

    def __init__(self, path: str, library):
        from tiktoken import Encoding

        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.ending = model.get("end_of_word_suffix") or ""
        letters, ranks = _byte_letters(), {bytes([b]): (1 << 20) + b for b in range(256)}
        for token, i in model["vocab"].items():
            last = bool(self.ending) and token.endswith(self.ending)
            plain = token[: len(token) - len(self.ending)] if last else token
            if plain and all(c in letters for c in plain):
                head, end = "".join(chr(letters[c]) for c in plain[:-1]), letters[plain[-1]]
                if self.ending:
                    ranks[(head + chr(end + 256 * last)).encode()] = i
                else:
                    ranks[(head + chr(end)).encode()], ranks[(head + chr(end + 256)).encode()] = 2 * i, 2 * i + 1
        self.whole = Encoding("merges", pat_str="[^\u0100-\u01ff]*[\u0100-\u01ff]", mergeable_ranks=ranks, special_tokens={_NEVER: 1 << 21}).encode_to_numpy
        whole = [t for t in list(model["vocab"])[:: max(1, len(model["vocab"]) // 600)] if t.isascii() and "<" not in t]
        tried = [a.replace("Ġ", "").replace(self.ending or "\0", "") + b for a, b in zip(whole, ["", ",", "Ab", "é", "42", "!?", "'s", "ß-x", "'sea", "''ll", "½x", "–'re", " 's", "\n't", " \n x", "  7"] * 60, strict=False)]
        text = " ".join(tried)
        self.trusted = self.ids(text).tolist() == library.encode(text, add_special_tokens=False).ids and all(self.ids(" " + c).tolist() == library.encode(" " + c, add_special_tokens=False).ids for c in tried)

    def ids(self, text: str) -> np.ndarray:
        ids = self.whole(_symbols(text, bool(self.ending)), disallowed_special=())
        return ids if self.ending else ids >> 1


class TextEncoder:
    """Ids come as numpy arrays of unsigned integers; ``width`` is the type that holds all of them."""

    def __init__(self, path: str):
        self.path, self._library = path, None
        self.width = "<u2" if self.library.get_vocab_size(with_added_tokens=True) <= 1 << 16 else "<u4"
        merges = _Merges(path, self.library)
        self.merges = merges if merges.trusted else None
        if self.merges is not None:
            self._library = None

    @property
    def library(self):
        if self._library is None:
            from tokenizers import Tokenizer

            self._library = Tokenizer.from_file(self.path)
        return self._library

    def _direct(self, text: str) -> np.ndarray:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, np.uint32)

    def encode(self, text: str | None) -> np.ndarray:
        """The ids of ``text``; null is the empty text."""
        if not text:
            return np.zeros(0, np.uint32)
        if self.merges is None or _NEVER in text or _ODD(text):
            return self._direct(text)
        return self.merges.ids(text)


def encoder(path: str) -> TextEncoder:
    """One encoder for each vocabulary and Python worker."""
    if path not in _ENCODERS:
        forget()
        _ENCODERS[path] = TextEncoder(path)
        forget()
    return _ENCODERS[path]


def release() -> None:
    """Let go of this worker's encoders."""
    if _ENCODERS:
        _ENCODERS.clear()
        forget()
