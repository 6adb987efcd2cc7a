"""Numpy kernels over batches of texts: word boundaries and 64-bit hashes without a Python loop over words."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np

SLICE_BYTES = 1 << 20
_rng = np.random.default_rng(20240611)
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BYTE[65:91] = _BYTE[97:123]
_BASE = 0x9E3779B97F4A7C15
_STEP = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_pow: dict[str, np.ndarray] = {}

WHITE = np.ones(256, bool)
WHITE[[0x20, *range(0x09, 0x0E)]] = False
"""Word bytes where words are runs of anything but ASCII white space."""
ALNUM = np.zeros(256, bool)
ALNUM[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
"""Word bytes where words are runs of digits, letters and non-ASCII characters."""


def mix(h: np.ndarray) -> np.ndarray:
    """The finaliser of splitmix64."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_pow.get("up", ())) < n:
        size = max(n, SLICE_BYTES + 1)
        for name, base in (("up", _BASE), ("down", pow(_BASE, -1, 1 << 64))):
            out = np.ones(size, np.uint64)
            out[1:] = np.uint64(base)
            _pow[name] = np.multiply.accumulate(out)
    return _pow["up"][:n], _pow["down"][:n]


def slices(texts: Sequence[str | None], limit: int = SLICE_BYTES) -> Iterator[tuple[int, list[bytes]]]:
    """(first index, UTF-8 texts) in slices of about `limit` bytes; a null is an empty text."""
    first, out, size = 0, [], 0
    for i, t in enumerate(texts):
        b = t.encode("utf-8", "replace") if isinstance(t, str) else b""
        if out and size + len(b) > limit:
            yield first, out
            first, out, size = i, [], 0
        out.append(b)
        size += len(b) + 1
    if out:
        yield first, out


class Words:
    """Words of a slice: byte ranges, hashes of their A-Z-lowered bytes, and each document's range of words."""

    def __init__(self, docs: list[bytes], word_bytes: np.ndarray):
        self.data = b"\n".join([*docs, b""])
        raw = np.frombuffer(self.data, np.uint8)
        on = word_bytes[raw]
        edge = np.flatnonzero(np.diff(on, prepend=False, append=False))
        self.starts, self.ends = edge[0::2], edge[1::2]
        self.offsets = np.concatenate([[0], np.cumsum([len(d) + 1 for d in docs])]).astype(np.int64)
        self.first = np.searchsorted(self.starts, self.offsets)
        if len(self.starts):
            up, down = _powers(len(raw))
            val = np.where(on, _BYTE[raw] * up, np.uint64(0))
            self.hash = mix(np.add.reduceat(val, self.starts) * down[self.starts])
        else:
            self.hash = np.zeros(0, np.uint64)

    def doc_of(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))

    def windows(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        """(first word, hash) of every run of n words inside one document."""
        m = len(self.hash) - n + 1
        if m <= 0:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        h = np.zeros(m, np.uint64)
        for j in range(n):
            h += self.hash[j : j + m] * _STEP[j % 64] + (np.uint64(j) if j else np.uint64(0))
        last = np.repeat(self.first[1:], np.diff(self.first))[:m]
        at = np.flatnonzero(np.arange(m) + n <= last)
        return at, mix(h[at] + np.uint64(n))

    def word(self, i: int) -> bytes:
        return self.data[self.starts[i] : self.ends[i]].lower()
