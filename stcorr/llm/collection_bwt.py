"""Burrows-Wheeler transform and common prefixes of a collection of byte strings, built column by column."""

from __future__ import annotations

import numpy as np


class CollectionBwt:
    """The transform of all suffixes of all strings, each string ending in a mark of its own, with common prefixes.

    Strings are read from their ends: a round puts the next symbol of every string into the transform at the place of
    that string's latest suffix, and the stable order of the symbols then gives the places of the suffixes that are one
    symbol longer. The same round updates the common prefixes: two neighbours c + S and c + T share one symbol more
    than S and T, which share the least prefix between their places. Only neighbours of a suffix that is new in this
    round are looked up so; all others keep what they had. Every round is a few sequential passes over flat arrays;
    there are as many rounds as the longest string has symbols. Marks sort before all bytes, and by string number
    among each other, so no two suffixes are equal.

    After the last round ``string`` and ``length`` name the suffix at each place, ``symbols`` holds the transform
    (0 for a whole string, else byte + 1), and ``prefix`` how many symbols a suffix shares with the one before, up to
    ``depth`` (at most 255).
    """

    def __init__(self, strings: list[bytes], depth: int = 255):
        n = len(strings)
        self.size = np.array([len(s) for s in strings], np.int64)
        longest = int(self.size.max(initial=0))
        width = longest + 1
        # symbols right-aligned: column k holds the symbol that stands k places before the end; 0 past the start
        raw = np.frombuffer(b"".join(strings), np.uint8)
        kind = np.uint8 if raw.max(initial=0) < 255 else np.uint16
        text = np.zeros((n, width), kind)
        row = np.repeat(np.arange(n), self.size)
        back = np.repeat(np.cumsum(self.size), self.size) - 1 - np.arange(len(raw))
        text[row, back] = raw.astype(kind) + kind(1)
        flat = text.ravel()
        # a suffix is its place in ``flat``: string * width + length
        first = (np.arange(n) * width).astype(np.int32 if n * width < 1 << 31 else np.int64)
        at, symbols = first, text[:, 0].copy()
        prefix, fresh = np.zeros(n, np.uint8), np.ones(n, bool)
        for _ in range(longest):
            order = np.argsort(symbols, kind="stable")
            order = order[len(symbols) - np.count_nonzero(symbols) :]  # whole strings have no longer suffix
            new = np.concatenate([np.zeros(n, bool), fresh[order]])
            after = np.empty(len(new), np.uint8)
            after[~new] = prefix
            touched = new.copy()
            touched[1:] |= new[:-1]
            k = np.flatnonzero(touched[n:])
            after[n + k] = self._shared(symbols, prefix, order[np.maximum(k - 1, 0)], order[k], k > 0, depth)
            prefix, fresh = after, new
            at = np.concatenate([first, at[order] + first.dtype.type(1)])
            symbols = flat[at]
        self.string, self.length, self.symbols, self.prefix = at // width, at % width, symbols, prefix

    @staticmethod
    def _shared(symbols: np.ndarray, prefix: np.ndarray, a: np.ndarray, b: np.ndarray, inside: np.ndarray, depth: int) -> np.ndarray:
        """Common prefix of each pair of neighbours, given the places a < b of what follows their first symbols."""
        out = np.zeros(len(a), np.uint8)
        same = inside & (symbols[a] == symbols[b])
        if same.any():
            edges = np.empty(2 * int(same.sum()), np.int64)
            edges[::2], edges[1::2] = a[same] + 1, b[same] + 1
            least = np.minimum.reduceat(np.append(prefix, np.uint8(0)), edges)[::2]
            out[same] = np.minimum(least, depth - 1) + np.uint8(1)
        return out

    def prefix_classes(self, depth: int) -> np.ndarray:
        """A number for each suffix, equal for neighbours that share ``depth`` symbols; a shorter suffix is alone."""
        return np.cumsum(self.prefix < depth)
