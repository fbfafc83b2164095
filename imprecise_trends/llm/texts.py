"""Words of many texts at once, as 64-bit hashes in arrays: no word becomes an object, and nothing is remembered.

Texts are joined into pieces of 65,536 characters, lower-cased and read as code points. A word is a run of
characters of a class; its hash is a polynomial over mixed characters, taken from running sums, so that all
words of a piece, and all their beginnings, cost a few passes over arrays. A text longer than a piece is read in several.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np

PIECE = 1 << 16
GOLDEN, MIX_A, MIX_B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
BASE = 0x9FB21C651E98DF25  # odd, so that it has an inverse modulo 2^64


def mixed(x: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64."""
    x = (x ^ (x >> np.uint64(30))) * MIX_A
    x = (x ^ (x >> np.uint64(27))) * MIX_B
    return x ^ (x >> np.uint64(31))


@lru_cache(maxsize=2)
def _class(digits: bool) -> np.ndarray:
    """Which code points stand in words: letters, and digits where asked for."""
    out = np.zeros(0x110000, dtype=bool)
    for k in range(0x32000):  # what lies beyond has no letters but one late block of ideographs
        c = chr(k)
        out[k] = c.isalnum() and (digits or not c.isdecimal())
    out[0x32000:0x33480] = True
    return out


@lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    """A random number for each code point."""
    return mixed(np.arange(1, 0x110001, dtype=np.uint64) * GOLDEN)


@lru_cache(maxsize=1)
def _powers() -> tuple[np.ndarray, np.ndarray]:
    n = 2 * PIECE + 2
    up, down = np.full(n, BASE, dtype=np.uint64), np.full(n, pow(BASE, -1, 1 << 64), dtype=np.uint64)
    up[0] = down[0] = 1
    return np.cumprod(up, dtype=np.uint64), np.cumprod(down, dtype=np.uint64)


def _pieces(texts: list) -> Iterator[tuple[str, np.ndarray, np.ndarray]]:
    """(piece, start of each text in it, number of each text): texts are parted by a line end."""
    held, starts, numbers, size = [], [], [], 0
    for k, text in enumerate(texts):
        if not text:
            continue
        text = text.lower()
        if size and size + len(text) > PIECE:
            yield "\n".join(held), np.array(starts), np.array(numbers)
            held, starts, numbers, size = [], [], [], 0
        at = 0
        while len(text) - at > PIECE:  # cut where a word ends
            end = at + PIECE
            while end > at and text[end - 1].isalnum():
                end -= 1
            end = end if end > at else at + PIECE
            yield text[at:end], np.array([0]), np.array([k])
            at = end
        starts.append(size)
        numbers.append(k)
        held.append(text[at:] if at else text)
        size += len(held[-1]) + 1
    if held:
        yield "\n".join(held), np.array(starts), np.array(numbers)


def words(texts: list, digits: bool = True, beginnings: tuple[int, ...] = ()) -> Iterator[tuple[np.ndarray, np.ndarray, list[np.ndarray]]]:
    """(text number, hash) of the words of some texts, in order, piece by piece; and for each length in `beginnings` the hash of
    each word's first letters, 0 where a word is not longer. A run of 65,536 characters without a gap is cut."""
    up, down = _powers()
    table, letters = _class(digits), _letters()
    for piece, starts, numbers in _pieces(texts):
        code = np.frombuffer(piece.encode("utf-32-le", errors="surrogatepass"), dtype=np.uint32)
        inside = table[code]
        edge = np.flatnonzero(np.diff(inside, prepend=False, append=False))
        begin, end = edge[::2], edge[1::2]
        if not len(begin):
            continue
        sums = np.zeros(len(code) + 1, dtype=np.uint64)
        np.cumsum(letters[code] * up[: len(code)], out=sums[1:])
        first = down[begin]
        part = lambda stop, kind: mixed((sums[stop] - sums[begin]) * first + np.uint64(kind * int(GOLDEN) % 2**64))
        text = numbers[np.searchsorted(starts, begin, side="right") - 1]
        yield text, part(end, 1), [np.where(end - begin > n, part(np.minimum(begin + n, end), 1 + n), np.uint64(0)) for n in beginnings]


def words_of(texts: list, digits: bool = True) -> list[np.ndarray]:
    """The hashes of each text's words, in order."""
    parts: list[list[np.ndarray]] = [[] for _ in texts]
    for text, hashes, _ in words(texts, digits):
        cuts = np.flatnonzero(np.diff(text)) + 1
        for k, own in zip(text[np.concatenate([[0], cuts])].tolist(), np.split(hashes, cuts), strict=True):
            parts[k].append(own)
    return [np.concatenate(p) if len(p) > 1 else p[0] if p else np.empty(0, dtype=np.uint64) for p in parts]
