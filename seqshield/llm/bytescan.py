"""Word, token, line and n-gram arithmetic on the UTF-8 bytes of many texts at once, in numpy.

Texts of an Arrow column are laid end to end with a line feed after each, so that no word or line
crosses two texts. A word's hash is a difference of prefix sums of byte codes times powers of an odd
base, modulo 2**64, so all words of a block cost a few vector operations.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Texts are handled in blocks of about so many bytes; a longer text is a block of its own.
BLOCK = 2 << 20

_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_CODE = np.random.default_rng(20240607).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
_held: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64 bits that spreads every input bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse."""
    if "up" not in _held or len(_held["up"]) < n:
        size = max(n, BLOCK + (1 << 17))
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _held[name] = np.cumprod(steps, dtype=np.uint64)
    return _held["up"][:n], _held["down"][:n]


def spans_hash(codes: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hash of codes[start:end] for each pair, independent of where the span lies."""
    up, down = powers(len(codes) + 1)
    total = np.zeros(len(codes) + 1, np.uint64)
    np.cumsum(codes * up[:-1], dtype=np.uint64, out=total[1:])
    return mix((total[end] - total[start]) * down[start])


class Block:
    """Some texts of a column: bytes, and the first byte of each text."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.n = len(offsets) - 1
        lengths = np.diff(offsets)
        self.first = np.zeros(self.n + 1, np.int64)
        np.cumsum(lengths + 1, out=self.first[1:])
        self.data = np.full(self.first[-1], 10, np.uint8)
        body = np.ones(len(self.data), bool)
        body[self.first[1:] - 1] = False
        self.data[body] = data[offsets[0] : offsets[-1]]

    def owner(self, at: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.first, at, "right") - 1

    def runs(self, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and ends of the maximal runs where inside holds; every text ends outside."""
        edge = np.flatnonzero(inside[1:] != inside[:-1]) + 1
        if len(inside) and inside[0]:
            edge = np.concatenate(([0], edge))
        return edge[0::2], edge[1::2]

    def words(self) -> tuple[np.ndarray, np.ndarray]:
        return self.runs(~_SPACE[self.data])

    def lines(self) -> tuple[np.ndarray, np.ndarray]:
        end = np.flatnonzero(self.data == 10)
        return np.concatenate(([0], end[:-1] + 1)), end

    def tokens(self) -> tuple[np.ndarray, np.ndarray]:
        """Maximal runs of one class of bytes: letters, digits and bytes over 127; or other marks."""
        kind = _kinds()[self.data]
        cut = np.flatnonzero(kind[1:] != kind[:-1]) + 1
        start, end = np.concatenate(([0], cut)), np.concatenate((cut, [len(kind)]))
        solid = kind[start] > 0
        return start[solid], end[solid]

    def count_of(self, flags: np.ndarray) -> np.ndarray:
        """How many flagged bytes each text has."""
        total = np.zeros(len(flags) + 1, np.int64)
        np.cumsum(flags, out=total[1:])
        return total[self.first[1:]] - total[self.first[:-1]]

    def code_points(self) -> np.ndarray:
        """Prefix counts of code points."""
        total = np.zeros(len(self.data) + 1, np.int64)
        np.cumsum((self.data & 0xC0) != 0x80, out=total[1:])
        return total


def _kinds() -> np.ndarray:
    if "kinds" not in _held:
        kinds = np.full(256, 2, np.uint8)
        kinds[_SPACE] = 0
        for lo, hi in ((48, 58), (65, 91), (97, 123), (128, 256)):
            kinds[lo:hi] = 1
        _held["kinds"] = kinds
    return _held["kinds"]


def lower_ascii(data: np.ndarray) -> np.ndarray:
    """A-Z to a-z, other bytes as they are."""
    return np.where((data >= 65) & (data <= 90), data + 32, data).astype(np.uint8)


def codes(data: np.ndarray) -> np.ndarray:
    return _CODE[data]


def blocks(column: pa.Array) -> Iterator[Block]:
    """The column's texts in order, nulls as empty ones."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_string()).fill_null("")
    _, spots, body = column.buffers()
    offsets = np.frombuffer(spots, np.int64, len(column) + 1 + column.offset)[column.offset :] if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(body, np.uint8) if body is not None else np.zeros(0, np.uint8)
    at = 0
    while at < len(column):
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + BLOCK, "right")) - 1)
        yield Block(data, offsets[at : to + 1])
        at = to


def repeated(keys: np.ndarray) -> np.ndarray:
    """True where a key occurs at least twice."""
    order = np.argsort(keys)
    ordered = keys[order]
    same = ordered[1:] == ordered[:-1]
    out = np.zeros(len(keys), bool)
    out[order[1:][same]] = True
    out[order[:-1][same]] = True
    return out


def seen_before(keys: np.ndarray) -> np.ndarray:
    """True where an equal key stands earlier."""
    order = np.argsort(keys, kind="stable")
    ordered = keys[order]
    out = np.zeros(len(keys), bool)
    out[order[1:][ordered[1:] == ordered[:-1]]] = True
    return out
