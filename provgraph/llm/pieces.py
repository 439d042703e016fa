"""SentencePiece encoding and decoding, batched in numpy.

A text becomes blank-marked words; pieces never continue over the start of a word, so each
distinct word is searched once. Words of equal length form one matrix of code points and
advance together: for each end position every start is tried for all words at once. A
substring's hash, from prefix hashes, probes the sorted hashes of the pieces; a vectorised
maximum keeps the best score and a back pointer (Viterbi). Characters that no piece covers
fall back to their bytes.

Viterbi maximises the sum of piece scores, as the library does for unigram models. A model
built by merging has ranks for scores, whose sums mean little, and the library replays its
merges. For it every word gets both: its Viterbi ids with their score, and, from the same
probes, the merges of all words of a length one at a time, so that the ids are the library's.
Words above LONG characters are searched one by one: Viterbi over a table, merges with a heap.

Edge cases: null and empty texts have no ids; a null doc_id stays null; repeated rows are
encoded alike; a very long text is turned over alone and in memory that follows its length, as
does one word without blanks; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import heapq
import math
import zlib
from array import array
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import Recent, slices

MARK = "▁"
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_MODELS: dict[str, Pieces] = {}
#: Words kept between batches of a worker.
REMEMBERED = 300_000
LONG = 96


def _number(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        byte = data[at]
        value |= (byte & 127) << shift
        at, shift = at + 1, shift + 7
        if byte < 128:
            return value, at


def _fields(data: bytes):
    """(field, value) of a serialised message; nested messages stay bytes."""
    at = 0
    while at < len(data):
        tag, at = _number(data, at)
        if tag & 7 == 0:
            value, at = _number(data, at)
        elif tag & 7 == 2:
            n, at = _number(data, at)
            value, at = data[at : at + n], at + n
        else:
            n = 4 if tag & 7 == 5 else 8
            value, at = data[at : at + n], at + n
        yield tag >> 3, value


def built_by_merging(proto: bytes) -> bool:
    """The model type (field 3 of the trainer's part, field 2) is 2 for merges, 1 for unigrams."""
    return any(f == 3 and v == 2 for field, part in _fields(proto) if field == 2 for f, v in _fields(part))


class Pieces:
    def __init__(self, path: str):
        from sentencepiece import SentencePieceProcessor

        library = SentencePieceProcessor(model_file=path)
        n = library.get_piece_size()
        self.merges = built_by_merging(library.serialized_model_proto())
        self.names = [library.id_to_piece(i) for i in range(n)]
        self.bytes_of = {i: int(self.names[i][3:5], 16) for i in range(n) if library.is_byte(i)}
        self.byte_ids = np.zeros(256, np.uint32)
        for i, b in self.bytes_of.items():
            self.byte_ids[b] = i
        self.unknown = library.unk_id()
        self.fallback = Recent(lambda c: [int(self.byte_ids[x]) for x in c.encode("utf-8", "surrogatepass")], 50_000)
        normal = [i for i in range(n) if not (library.is_byte(i) or library.is_control(i) or library.is_unknown(i) or library.is_unused(i))]
        scores = np.array([library.get_score(i) for i in normal])
        hashes = np.array([self._hash(self.names[i]) for i in normal], np.uint64)
        order = np.argsort(hashes)
        self.keys, self.ids, self.scores = hashes[order], np.array(normal, np.uint32)[order], scores[order]
        # the last entry stands for what is no piece
        self.worth, self.id_of = np.append(self.scores, -np.inf), np.append(self.ids, self.unknown).astype(np.uint32)
        self.slots = np.full(1 << 20, -1, np.int32)
        self.slots[self._home(self.keys)[::-1]] = np.arange(len(self.keys), dtype=np.int32)[::-1]
        if (self.keys[1:] == self.keys[:-1]).any():
            raise ValueError("two pieces share a hash")
        self.longest = max(len(self.names[i]) for i in normal)
        self.uncovered = float(scores.min()) - 10.0
        self.words: dict[str, tuple[bytes, bytes, float]] = {}
        self.score_of = {self.names[i]: (s, int(i)) for i, s in zip(self.ids, self.scores, strict=True)}
        self.raw = [bytes([self.bytes_of[i]]) if i in self.bytes_of else x.encode() for i, x in enumerate(self.names)]

    @staticmethod
    def _hash(piece: str) -> np.uint64:
        h = np.zeros(1, np.uint64)
        for c in piece:
            h = h * _BASE + np.uint64(ord(c) + 1)
        return h[0]

    @staticmethod
    def _home(keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(44)).astype(np.int64)

    def search(self, words: list[str]) -> dict[str, tuple[bytes, bytes, float]]:
        """The ids of each word, packed as little-endian unsigned 32-bit integers: as the library gives them,
        by Viterbi, and the Viterbi score."""
        by_length = defaultdict(list)
        for w in words:
            by_length[len(w)].append(w)
        out = {}
        for length, same in by_length.items():
            per = max(1, 2_000_000 // (length + 1) ** 2)
            for k in range(0, len(same), per):
                some = same[k : k + per]
                if length > LONG:
                    found, score = zip(*map(self._viterbi_long, some), strict=True)
                    merged = map(self._merge_long, some) if self.merges else found
                else:
                    pieces = self._pieces(some, length)
                    found, score = self._viterbi(some, length, pieces)
                    merged = self._merge(some, length, pieces) if self.merges else found
                out.update(zip(some, zip(merged, found, score, strict=True), strict=True))
        return out

    def _hashes(self, words: list[str], length: int) -> tuple[np.ndarray, np.ndarray]:
        """Prefix hashes, a column for each word, and the powers of their base."""
        chars = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), "<u4").reshape(-1, length).T.astype(np.uint64)
        prefix = np.zeros((length + 1, len(words)), np.uint64)
        power = np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(length, _BASE, np.uint64)]))
        for j in range(length):
            prefix[j + 1] = prefix[j] * _BASE + chars[j] + np.uint64(1)
        return prefix, power

    def _probe(self, hashed: np.ndarray) -> np.ndarray:
        """Place of each hash among the sorted ones, or -1. Upper bits of the hash lead to the first key that
        shares them; only where another stands there the keys are searched."""
        at = self.slots[self._home(hashed)]
        wrong = np.flatnonzero((at >= 0) & (self.keys[at] != hashed))
        if len(wrong):
            k = np.searchsorted(self.keys, hashed[wrong])
            k[k == len(self.keys)] = 0
            at[wrong] = np.where(self.keys[k] == hashed[wrong], k, -1)
        return at

    def _pieces(self, words: list[str], length: int) -> np.ndarray:
        """For every start, end and word the place of the piece, or -1."""
        prefix, power = self._hashes(words, length)
        out = np.full((length + 1, length + 1, len(words)), -1, np.int32)
        for j in range(1, length + 1):
            for i in range(max(0, j - self.longest), j):
                out[i, j] = self._probe(prefix[j] - prefix[i] * power[j - i])
        return out

    def _merge(self, words: list[str], length: int, pieces: np.ndarray) -> list[bytes]:
        columns, out = np.arange(len(words)), [b""] * len(words)
        bounds = np.repeat(np.arange(length + 1)[:, None], len(words), axis=1)
        while len(columns):
            if len(bounds) > 2:
                value = self.worth[pieces[bounds[:-2], bounds[2:], columns]]
                k = value.argmax(axis=0)
                more = value[k, np.arange(len(columns))] > -np.inf
            else:
                k, more = np.zeros(len(columns), int), np.zeros(len(columns), bool)
            if not more.all():
                ended, of = bounds[:, ~more], columns[~more]
                self._pack(words, of, ended.T, self.id_of[pieces[ended[:-1], ended[1:], of]].T, out)
                bounds, columns, k = bounds[:, more], columns[more], k[more]
            if len(columns):
                stays = np.ones(bounds.T.shape, bool)
                stays[np.arange(len(columns)), k + 1] = False
                bounds = bounds.T[stays].reshape(len(columns), -1).T
        return out

    def _pack(self, words: list[str], columns: np.ndarray, bounds: np.ndarray, ids: np.ndarray, out: list[bytes]) -> None:
        """Write the ids of some words, all of as many pieces, as bytes."""
        data, width, odd = np.ascontiguousarray(ids, "<u4").tobytes(), 4 * ids.shape[1], (ids == self.unknown).any(axis=1)
        for c, column in enumerate(columns.tolist()):
            out[column] = data[c * width : (c + 1) * width]
        for c in np.flatnonzero(odd).tolist():
            out[columns[c]] = self._packed(words[columns[c]], bounds[c], ids[c])

    def _packed(self, word: str, bounds, ids) -> bytes:
        out, bounds = [], list(map(int, bounds))
        for a, b, i in zip(bounds, bounds[1:], ids.tolist(), strict=False):
            if i == self.unknown:
                out += self.fallback[word[a:b]]
            else:
                out.append(i)
        return array("I", out).tobytes()

    def _merge_long(self, word: str) -> bytes:
        score = self.score_of
        n = len(word)
        end, before, alive = list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
        heap: list[tuple[float, int, int]] = []

        def propose(a: int) -> None:
            if a >= 0 and end[a] < n:
                b = end[end[a]]
                if b - a <= self.longest and (held := score.get(word[a:b])):
                    heapq.heappush(heap, (-held[0], a, b))

        for a in range(n - 1):
            propose(a)
        while heap:
            _, a, b = heapq.heappop(heap)
            if not alive[a] or end[a] >= n or end[end[a]] != b:
                continue
            alive[end[a]] = False
            end[a] = b
            if b < n:
                before[b] = a
            propose(before[a])
            propose(a)
        bounds = [a for a in range(n) if alive[a]] + [n]
        ids = np.array([score.get(word[a:b], (0, self.unknown))[1] for a, b in zip(bounds, bounds[1:], strict=False)])
        return self._packed(word, bounds, ids)

    def _viterbi_long(self, word: str) -> tuple[bytes, float]:
        best, start = [0.0], [0]
        for j in range(1, len(word) + 1):
            top, at = best[j - 1] + self.uncovered if word[j - 1] not in self.score_of else -math.inf, j - 1
            for i in range(max(0, j - self.longest), j):
                held = self.score_of.get(word[i:j])
                if held is not None and best[i] + held[0] > top:
                    top, at = best[i] + held[0], i
            best.append(top)
            start.append(at)
        bounds = [len(word)]
        while bounds[-1]:
            bounds.append(start[bounds[-1]])
        bounds.reverse()
        ids = np.array([self.score_of.get(word[a:b], (0, self.unknown))[1] for a, b in zip(bounds, bounds[1:], strict=False)])
        return self._packed(word, bounds, ids), best[-1]

    def _viterbi(self, words: list[str], length: int, pieces: np.ndarray) -> tuple[list[bytes], list[float]]:
        n = len(words)
        best, start, piece = np.full((length + 1, n), -np.inf), np.zeros((length + 1, n), np.int32), np.full((length + 1, n), -1, np.int32)
        best[0] = 0
        for j in range(1, length + 1):
            for i in range(max(0, j - self.longest), j):
                at = pieces[i, j]
                value = best[i] + self.worth[at]
                if i == j - 1:
                    value[at < 0] = best[i][at < 0] + self.uncovered
                better = value > best[j]
                np.copyto(best[j], value, where=better)
                np.copyto(start[j], i, where=better)
                np.copyto(piece[j], at, where=better)
        # all words go back together; those of as many pieces end together
        out, columns, ends = [b""] * n, np.arange(n), np.full((1, n), length, np.int32)
        while len(columns):
            first = start[ends[0], columns]
            ends = np.concatenate([first[None], ends])
            over = first == 0
            if over.any():
                done, of = ends[:, over], columns[over]
                self._pack(words, of, done.T, self.id_of[piece[done[1:], of]].T, out)
                ends, columns = ends[:, ~over], columns[~over]
        return out, best[length].tolist()

    @staticmethod
    def split(text: str) -> list[str]:
        """Words with their leading marks; together they are the marked text."""
        if not text:
            return []
        parts = text.replace(MARK, " ").split(" ")
        words, marks = [], 1
        for part in parts:
            if part:
                words.append(MARK * marks + part)
                marks = 1
            else:
                marks += 1
        if marks > 1:
            words.append(MARK * (marks - 1))
        return words

    def _found(self, texts: list[str | None]) -> list[list[tuple[bytes, bytes, float]]]:
        split = [self.split(t or "") for t in texts]
        if len(self.words) > REMEMBERED:
            self.words.clear()
        new = {w for words in split for w in words if w not in self.words}
        self.words.update(self.search(sorted(new)))
        return [list(map(self.words.__getitem__, words)) for words in split]

    def encode(self, texts: list[str | None]) -> list[bytes]:
        """Ids as the library gives them."""
        return [b"".join(f[0] for f in found) for found in self._found(texts)]

    def encode_both(self, texts: list[str | None]) -> list[tuple[bytes, bytes, float]]:
        """Ids as the library gives them; Viterbi ids and the sum of their scores."""
        return [(b"".join(a), b"".join(b), math.fsum(c)) for a, b, c in (zip(*found, strict=True) if found else ((), (), ()) for found in self._found(texts))]

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.raw.__getitem__, np.frombuffer(ids, "<u4").tolist())).decode("utf-8", "surrogatepass").replace(MARK, " ")[1:]


def model(path: str) -> Pieces:
    if path not in _MODELS:
        _MODELS[path] = Pieces(path)
    return _MODELS[path]


def encode(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_pieces, ids (packed little-endian unsigned 32-bit)."""

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                ids = model(path).encode(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(ids, pa.binary())], names=["doc_id", "n_pieces", "ids"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_pieces long, ids binary")


def decode(encoded: DataFrame, path: str) -> DataFrame:
    """doc_id, text of ``encode``'s rows; a mark character in the original comes back as a blank."""

    def run(batches):
        for batch in batches:
            texts = [model(path).decode(x.as_py()) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


COMPARED = "doc_id long, n_pieces long, ids_crc32 long, n_bytes long, same boolean, viterbi_pieces long, viterbi_crc32 long, viterbi_score double, differs boolean"


def encoded_and_decoded(docs: DataFrame, path: str) -> DataFrame:
    """COMPARED. Of the library's ids: n_pieces, ids_crc32, n_bytes (byte pieces), same (decoding gives the text
    back); of the Viterbi ids: how many, their checksum and score; ``differs``: the two encodings are not equal."""
    kinds = [pa.int64()] * 3 + [pa.bool_()] + [pa.int64()] * 2 + [pa.float64(), pa.bool_()]
    names = [f.split()[0] for f in COMPARED.split(", ")]

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                m, rows = model(path), []
                low = np.zeros(len(m.names), bool)
                low[list(m.bytes_of)] = True
                texts = [t or "" for t in part.column(1).to_pylist()]
                for text, (ids, best, score) in zip(texts, m.encode_both(texts), strict=True):
                    back = text.replace(MARK, " ")
                    rows.append((len(ids) // 4, zlib.crc32(ids), int(low[np.frombuffer(ids, "<u4")].sum()), m.decode(ids) == back, len(best) // 4, zlib.crc32(best), score, ids != best))
                yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True))], names=names)

    return docs.select("doc_id", "text").mapInArrow(run, COMPARED)
