"""Hashed character n-grams of whole texts, vectorised, in bounded pieces."""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np

#: Code points handled at a time; a longer text is cut into pieces that overlap by the longest n-gram less one.
PIECE = 400_000
_BLANK = 32
_MIX = np.uint64(0x9E3779B97F4A7C15)


@cache
def _fold() -> np.ndarray:
    """For each code point below U+30000 its lower-case letter, or a blank for what isn't a letter; above: itself."""
    table = np.full(0x30000, _BLANK, np.uint32)
    for c in range(0x30000):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            table[c] = ord(low) if len(low) == 1 else c
    return table


def letters(text: str) -> np.ndarray:
    """Code points of a text with non-letters as blanks and letters in lower case, a blank at both ends."""
    raw = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    table = _fold()
    out = np.full(len(raw) + 2, _BLANK, np.uint32)
    if len(raw):
        # code points beyond the table keep their value: they count as letters
        out[1:-1] = np.where(raw < len(table), table[np.minimum(raw, len(table) - 1)], raw)
    return out


def grams(codes: np.ndarray, orders: tuple[int, ...], buckets: int, first: int, last: int) -> np.ndarray:
    """Buckets of the n-grams that start in [first, last) and begin or end with a letter."""
    found = []
    for n in orders:
        stop = min(last, len(codes) - n + 1)
        if stop <= first:
            continue
        h = np.full(stop - first, n, np.uint64)
        for k in range(n):
            h = (h ^ codes[first + k : stop + k]) * _MIX
            h ^= h >> np.uint64(29)
        good = (codes[first:stop] != _BLANK) | (codes[first + n - 1 : stop + n - 1] != _BLANK)
        found.append((h[good] % np.uint64(buckets)).astype(np.int64))
    return np.concatenate(found) if found else np.zeros(0, np.int64)


def text_grams(text: str, orders: tuple[int, ...], buckets: int) -> Iterator[np.ndarray]:
    """All n-gram buckets of a text with repeats, in pieces of bounded size; nothing for a text without a letter."""
    codes = letters(text)
    if not (codes != _BLANK).any():
        return
    for first in range(0, len(codes), PIECE):
        yield grams(codes, orders, buckets, first, first + PIECE)


def packed_grams(texts: list[str], orders: tuple[int, ...], buckets: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(index of the text, its buckets' sum boundaries) is what callers need: yields (owner, buckets) for groups of texts.

    Short texts are joined, with blanks between them, so that one vectorised pass serves many; ``owner`` gives for each
    bucket the text it comes from.
    """
    group: list[np.ndarray] = []
    owners: list[int] = []
    held = 0

    def flush() -> tuple[np.ndarray, np.ndarray]:
        codes = np.concatenate(group)
        owner = np.repeat(np.array(owners), [len(g) for g in group])
        both_o, both_g = [], []
        for n in orders:
            stop = len(codes) - n + 1
            if stop <= 0:
                continue
            h = np.full(stop, n, np.uint64)
            for k in range(n):
                h = (h ^ codes[k : stop + k]) * _MIX
                h ^= h >> np.uint64(29)
            good = ((codes[:stop] != _BLANK) | (codes[n - 1 :] != _BLANK)) & (owner[:stop] == owner[n - 1 :])
            both_g.append((h[good] % np.uint64(buckets)).astype(np.int64))
            both_o.append(owner[:stop][good])
        return np.concatenate(both_o), np.concatenate(both_g)

    for i, text in enumerate(texts):
        if len(text) > PIECE // 4:
            for found in text_grams(text, orders, buckets):
                yield np.full(len(found), i), found
            continue
        codes = letters(text)
        if held + len(codes) > PIECE and group:
            yield flush()
            group, owners, held = [], [], 0
        group.append(codes)
        owners.append(i)
        held += len(codes)
    if group:
        yield flush()
