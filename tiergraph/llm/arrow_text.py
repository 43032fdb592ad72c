"""Pieces of Arrow batches of texts, for operators that work in Python on whole columns at a time."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text handled at once; a longer text is handled alone, whole.
SLICE = 2 << 20


def whole(column) -> pa.Array:
    """A text column as one array, null texts as empty ones."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return pc.fill_null(column.cast(pa.string()), "")


def slices(batches: Iterator[pa.RecordBatch], column: str = "text", limit: int = SLICE) -> Iterator[pa.RecordBatch]:
    """The rows of the batches again, in pieces of at most `limit` bytes of text (or of one row)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            base = ends[at - 1] if at else 0
            upto = max(at + 1, int(np.searchsorted(ends, base + limit, side="right")))
            yield batch.slice(at, upto - at)
            at = upto


def raw(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string array and its n + 1 offsets into them."""
    offsets = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = texts.buffers()[2]
    body = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return body[offsets[0] : offsets[-1]], offsets - offsets[0]


def folded(texts: pa.Array) -> pa.Array:
    """The texts with A-Z in lower case and a full stop or comma after an ASCII letter standing alone: fewer distinct
    words, for vocabularies that fold case and end words there anyway. Texts with a mark like <| stay as they are."""
    body, edges = raw(texts)
    if ((body[:-1] == 0x3C) & (body[1:] == 0x7C)).any():
        return texts
    low = _LOWER[body]
    stop = (low == 0x2E) | (low == 0x2C)
    at = np.flatnonzero(stop[1:] & (low[:-1] >= 97) & (low[:-1] <= 122)) + 1
    low = np.insert(low, at, 0x20)
    edges = edges + np.searchsorted(at, edges)
    return pa.StringArray.from_buffers(len(texts), pa.py_buffer(edges.astype(np.int32)), pa.py_buffer(low))


class Memo:
    """Number sequences of strings, remembered up to `limit` strings: gathers those of many strings at once.

    `encode` takes a list of new strings and returns all their numbers, one after the other, and their counts.
    """

    def __init__(self, encode: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], limit: int = 400_000):
        self.encode, self.limit = encode, limit
        self.clear()

    def clear(self) -> None:
        self.place: dict[str, int] = {}
        self.start, self.length, self.flat, self.used = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64), np.zeros(1 << 18, np.int32), 0

    def _room(self, name: str, n: int) -> None:
        a = getattr(self, name)
        if n > len(a):
            setattr(self, name, np.concatenate([a, np.zeros(max(n - len(a), len(a)), a.dtype)]))

    def places(self, strings: list[str]) -> np.ndarray:
        """Where each string's numbers are held; the strings may repeat."""
        if len(self.place) > self.limit:
            self.clear()
        get = self.place.get
        got = np.fromiter((get(s, -1) for s in strings), np.int64, len(strings))
        missing = np.flatnonzero(got < 0)
        if len(missing):
            new = list(dict.fromkeys(strings[i] for i in missing))
            numbers, lengths = self.encode(new)
            n, m = len(self.place), len(numbers)
            for name, size in (("start", n + len(new)), ("length", n + len(new)), ("flat", self.used + m)):
                self._room(name, size)
            self.flat[self.used : self.used + m] = numbers
            self.start[n : n + len(new)] = self.used + np.cumsum(lengths) - lengths
            self.length[n : n + len(new)] = lengths
            self.used += m
            self.place.update(zip(new, range(n, n + len(new)), strict=True))
            got[missing] = np.fromiter((get(strings[i]) for i in missing), np.int64, len(missing))
        return got

    def gather(self, spot: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The numbers of the strings at these places, one after the other, and where each string's end."""
        lengths = self.length[spot]
        ends = np.cumsum(lengths)
        total = int(ends[-1]) if len(ends) else 0
        return self.flat[np.repeat(self.start[spot] - (ends - lengths), lengths) + np.arange(total)], ends

    def rows(self, texts: pa.Array, fold: bool = False) -> tuple[np.ndarray, np.ndarray]:
        """The numbers of all words of the texts, one after the other, and the offsets of the texts in them."""
        lists = pc.ascii_split_whitespace(folded(texts) if fold else texts)
        coded = lists.values.dictionary_encode()
        first, last = lists.offsets[0].as_py(), lists.offsets[-1].as_py()
        flat, ends = self.gather(self.places(coded.dictionary.to_pylist())[coded.indices.to_numpy()[first:last]])
        return flat, np.concatenate([[0], ends])[lists.offsets.to_numpy().astype(np.int64) - first]


_M1, _M2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_S33 = np.uint64(33)


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection of 64 bits that spreads every bit over all."""
    h = (h ^ (h >> _S33)) * _M1
    h = (h ^ (h >> _S33)) * _M2
    return h ^ (h >> _S33)


_rng = np.random.Generator(np.random.PCG64(20240229))
_LETTER = _rng.integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers = np.ones(1, np.uint64)


def powers(n: int) -> np.ndarray:
    global _powers
    if len(_powers) < n:
        _powers = np.concatenate([[np.uint64(1)], np.full(max(n, 1024) - 1, _BASE)]).cumprod(dtype=np.uint64)
    return _powers


def word_hashes(body: np.ndarray, edges: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """64-bit hashes of all words of texts, A-Z in lower case: hashes, first byte of each word, words before each text."""
    if not len(body):
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(len(edges), np.int64)
    inside = ~_IS_SPACE[body]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cut = edges[:-1][edges[:-1] < len(body)]
    begins[cut] = inside[cut]
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.zeros(0, np.uint64), starts, np.zeros(len(edges), np.int64)
    letters = np.flatnonzero(inside)
    owner = np.cumsum(begins)[letters] - 1
    spot = letters - starts[owner]
    value = _LETTER[_LOWER[body[letters]]] * powers(int(spot.max()) + 1)[spot]
    return mixed(np.add.reduceat(value, np.searchsorted(letters, starts))), starts, np.searchsorted(starts, edges)
