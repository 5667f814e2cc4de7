"""Words of whole texts as numpy arrays, a slice of an Arrow batch at a time.

Texts are looked at as UTF-8 bytes: both word rules in use here separate at ASCII bytes only, and every byte of a
longer character is above 0x7F. A word is known by a 64-bit hash that mixes its bytes eight at a time (words of up to
eight bytes and one length never share it); a run of words by 64-bit hashes that are rolled over the words with prefix
sums, so the cost of a text does not depend on how long the runs are. Hashes only bring words together: same() and
numbers() compare the bytes themselves, and every operator does so before a decision is final.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Bytes of text that are turned into arrays at a time (a longer text is a slice of its own).
SLICE_BYTES = 1 << 19

#: Words longer than this are hashed one by one.
LONG = 64

_U = np.uint64
_BASE = _U(0x9E3779B97F4A7C15)
_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
_ROLL = (_U(0xD6E8FEB86659FD93), _U(0xA0761D6478BD642F))


def _classes(kind: str) -> np.ndarray:
    """Class of each byte; a word is a run of one class, and class 0 separates. "space": everything but white space.
    "alnum": ASCII letters and digits and all other characters. "marks": as "alnum", and runs of ASCII marks."""
    space, alnum = np.zeros(256, bool), np.zeros(256, bool)
    space[[0x20, *range(0x09, 0x0E)]] = True
    alnum[0x30:0x3A] = alnum[0x41:0x5B] = alnum[0x61:0x7B] = alnum[0x80:] = True
    if kind == "space":
        return (~space).astype(np.uint8)
    if kind == "alnum":
        return alnum.astype(np.uint8)
    return np.where(space, 0, np.where(alnum, 1, 2)).astype(np.uint8)


CLASSES = {kind: _classes(kind) for kind in ("space", "alnum", "marks")}
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 32

try:
    _give_back = ctypes.CDLL("libc.so.6").malloc_trim
except (OSError, AttributeError):  # another C library

    def _give_back(_: int) -> None:
        pass


_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _inverse(x: np.uint64) -> np.uint64:
    return _U(pow(int(x), -1, 1 << 64))


def powers(base: np.uint64, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n at least."""
    have = _powers.get(int(base))
    if have is None or len(have[0]) < n:
        n = max(n, 1 << 16)

        def run(x: np.uint64) -> np.ndarray:
            out = np.full(n, x, _U)
            out[0] = 1
            return np.cumprod(out, dtype=_U)

        have = _powers[int(base)] = (run(base), run(_inverse(base)))
        if n > 4 * SLICE_BYTES:  # a giant text must not keep giant tables in the worker
            del _powers[int(base)]
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values in which each bit of x moves about half of the bits."""
    x = x ^ (x >> _U(30))
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


@dataclass
class Words:
    """Words of consecutive texts: word i is data[start[i]:end[i]]; text t has words first[t] to first[t + 1]."""

    data: np.ndarray
    start: np.ndarray
    end: np.ndarray
    first: np.ndarray
    hash: np.ndarray

    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def text_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), self.counts())

    def runs(self, n: int, lane: int = 0) -> np.ndarray:
        """Hash of words i to i + n for each i at which n words are left in the slice (texts may end in between)."""
        return rolled(self.hash, lane).runs(n)


@dataclass
class Rolled:
    total: np.ndarray
    back: np.ndarray

    def span(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Hash of the words from i to j (not included); runs of unlike lengths never share it but by chance."""
        return mix(((self.total[j] - self.total[i]) * self.back[i]) ^ ((j - i).astype(_U) * _BASE))

    def runs(self, n: int) -> np.ndarray:
        m = max(len(self.total) - n, 0)  # total has an entry more than there are words
        return self.span(np.arange(m), np.arange(n, n + m))


def rolled(hashes: np.ndarray, lane: int = 0) -> Rolled:
    base = _ROLL[lane]
    up, back = powers(base, len(hashes) + 1)
    total = np.zeros(len(hashes) + 1, _U)
    np.cumsum(mix(hashes + _U(lane * 0x632BE59BD9B4E019 % (1 << 64))) * up[: len(hashes)], out=total[1:])
    return Rolled(total, back)


def _eights(data: np.ndarray) -> np.ndarray:
    """The eight bytes from each place of data on, as a number; zeros follow the last one."""
    padded = np.zeros(len(data) + 8, np.uint8)
    padded[: len(data)] = data
    return np.ndarray(len(data) + 1, "<u8", padded.data, 0, (1,))


def _hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int) -> np.ndarray:
    size = end - start
    eights = _eights(data)
    first = _U((seed * 0x9E3779B97F4A7C15 + 0x1F83D9ABFB41BD6B) % (1 << 64))
    h = mix(mix(size.astype(_U) + first) ^ (eights[start] & _MASK[np.minimum(size, 8)]))
    more = np.flatnonzero((size > 8) & (size <= LONG))
    at = 8
    while len(more):
        piece = eights[start[more] + at] & _MASK[np.minimum(size[more] - at, 8)]
        h[more] = mix(h[more] * _ROLL[0] + mix(piece ^ (first + _U(at))))
        at += 8
        more = more[size[more] > at]
    for k in np.flatnonzero(size > LONG):
        raw = hashlib.blake2b(data[start[k] : end[k]].tobytes(), digest_size=8, key=seed.to_bytes(8, "little")).digest()
        h[k] = np.frombuffer(raw, "<u8")[0]
    return h


def same(data_a: np.ndarray, start_a: np.ndarray, end_a: np.ndarray, data_b: np.ndarray, start_b: np.ndarray, end_b: np.ndarray) -> np.ndarray:
    """Whether the bytes data_a[start_a[k]:end_a[k]] and data_b[start_b[k]:end_b[k]] are equal, for each k."""
    size = end_a - start_a
    out = size == end_b - start_b
    a, b = _eights(data_a), _eights(data_b) if data_b is not data_a else None
    b = a if b is None else b
    left, at = np.flatnonzero(out), 0
    while len(left) and at < LONG:
        out[left] = ((a[start_a[left] + at] ^ b[start_b[left] + at]) & _MASK[np.minimum(size[left] - at, 8)]) == 0
        at += 8
        left = left[out[left] & (size[left] > at)]
    for k in left:  # long words
        out[k] = np.array_equal(data_a[start_a[k] : end_a[k]], data_b[start_b[k] : end_b[k]])
    return out


def split_words(data: np.ndarray, bounds: np.ndarray, kind: str, lower: bool, seed: int = 0) -> Words:
    """Words of the texts data[bounds[t]:bounds[t + 1]]; with `lower`, of the texts with A-Z lower-cased."""
    bounds = bounds - bounds[0]
    if lower:
        data = _LOWER[data]
    cls = CLASSES[kind][data]
    inside, same_class = cls > 0, cls[1:] == cls[:-1]
    n = len(data)
    edge = np.zeros(n + 1, bool)
    edge[bounds] = True
    before = np.zeros(n, bool)
    before[1:] = inside[:-1] & same_class
    before &= ~edge[:n]
    after = np.zeros(n, bool)
    after[:-1] = inside[1:] & same_class
    after &= ~edge[1:]
    start, end = np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1
    return Words(data, start, end, np.searchsorted(start, bounds), _hashes(data, start, end, seed))


def numbers(w: Words) -> np.ndarray:
    """A number for each word; two words share it if and only if their bytes are equal."""
    order = np.argsort(w.hash, kind="stable")
    h = w.hash[order]
    a, b = order[:-1], order[1:]
    again = h[1:] == h[:-1]
    equal = np.zeros(len(again), bool)
    equal[again] = same(w.data, w.start[a[again]], w.end[a[again]], w.data, w.start[b[again]], w.end[b[again]])
    out = np.zeros(len(order), np.int64)
    if (equal != again).any():  # unlike words with one hash
        known: dict[bytes, int] = {}
        raw = w.data.tobytes()
        return np.array([known.setdefault(raw[i:j], len(known)) for i, j in zip(w.start, w.end, strict=True)], np.int64)
    out[order[1:]] = np.cumsum(~again)
    return out


def slices(texts: pa.Array, most: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Parts of a string array of about `most` bytes: first row, end row, their bytes, bounds of each row in them. A
    null is an empty text."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if texts.null_count:
        texts = pc.fill_null(texts, "")
    if not len(texts):
        return
    _, offsets, data = texts.buffers()
    kind = np.int64 if pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type) else np.int32
    at = np.frombuffer(offsets, kind)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    i = 0
    while i < len(texts):
        j = max(i + 1, int(np.searchsorted(at, at[i] + most, "right")) - 1)
        yield i, j, raw[at[i] : at[j]], at[i : j + 1] - at[i]
        i = j
    _give_back(0)  # a worker lives on, and its freed arrays would stay with it


def known_words(data: np.ndarray, end: np.ndarray) -> Words:
    """Words that stand one after the other, each a text of its own, with the hashes that split_words() gives."""
    bounds = np.append(0, end)
    return Words(data, bounds[:-1], bounds[1:], np.arange(len(bounds)), _hashes(data, bounds[:-1], bounds[1:], 0))


def listed(words: list[bytes]) -> Words:
    return known_words(np.frombuffer(b"".join(words), np.uint8), np.cumsum([len(w) for w in words], dtype=np.int64))
