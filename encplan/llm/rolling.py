"""Words, rolling fingerprints and window minima over batches of documents, in numpy.

All functions work on whole arrays: a prefix sum of ``value * base**position`` (mod 2**64) gives the fingerprint of any slice with two
look-ups, and a sliding minimum over fingerprints of short slices gives every longer window
a content-chosen representative: equal windows have equal representatives wherever they stand.  Fingerprints only say what may be
equal; whoever needs to know compares bytes (``same_bytes``).
"""

from __future__ import annotations

import numpy as np

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _geometric(step: int, n: int) -> np.ndarray:
    """step**0 .. step**(n-1) mod 2**64, by doubling."""
    out = np.ones(max(n, 1), dtype=U64)
    done = 1
    while done < n:
        take = min(done, n - done)
        out[done : done + take] = out[:take] * U64(pow(step, done, 1 << 64))
        done += take
    return out


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i for i < n; kept for the worker's life, at most a few times the longest batch."""
    if "up" not in _powers or len(_powers["up"]) < n:
        size = max(n, 1 << 16)
        _powers["up"], _powers["down"] = _geometric(_BASE, size), _geometric(_INVERSE, size)
    return _powers["up"][:n], _powers["down"][:n]


def mix(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the whole word."""
    x = x ^ U64(salt & (2**64 - 1)) if salt else x.copy()
    x ^= x >> U64(33)
    x *= U64(0xFF51AFD7ED558CCD)
    x ^= x >> U64(33)
    x *= U64(0xC4CEB9FE1A85EC53)
    x ^= x >> U64(33)
    return x


def byte_values(salt: int = 0) -> np.ndarray:
    return mix(np.arange(1, 257, dtype=U64) * U64(0xD6E8FEB86659FD93), salt)


BYTE_VALUES = byte_values()


def prefix_sums(values: np.ndarray) -> np.ndarray:
    """values: uint64. out[i] = sum of values[j] * base**j for j < i."""
    up, _ = powers(len(values) + 1)
    out = np.zeros(len(values) + 1, dtype=U64)
    np.cumsum(values * up[: len(values)], out=out[1:])
    return out


def slice_hash(sums: np.ndarray, start: np.ndarray, stop: np.ndarray, salt: int = 0) -> np.ndarray:
    """Fingerprints of the slices [start, stop); equal contents give equal fingerprints at any place."""
    _, down = powers(len(sums))
    return mix((sums[stop] - sums[start]) * down[start] + (stop - start).astype(U64), salt)


def window_hash(sums: np.ndarray, k: int, salt: int = 0) -> np.ndarray:
    """Fingerprints of all slices of k tokens."""
    n = len(sums) - k
    if n <= 0:
        return np.zeros(0, dtype=U64)
    _, down = powers(len(sums))
    return mix((sums[k:] - sums[:n]) * down[:n] + U64(k), salt)


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive entries, by doubling the span."""
    span = 1
    while span * 2 <= w:
        x = np.minimum(x[:-span], x[span:])
        span *= 2
    return np.minimum(x[: len(x) - (w - span)], x[w - span :]) if span < w else x


def is_space() -> np.ndarray:
    t = np.zeros(256, dtype=bool)
    t[[0x20, *range(0x09, 0x0E)]] = True  # fixed values: the separators of the word contract
    return t


_SPACE = is_space()


def word_spans(data: np.ndarray, step: int = 1 << 22) -> tuple[np.ndarray, np.ndarray]:
    """First byte and end of each maximal run without white space."""
    begin, end, last = [], [], False
    for a in range(0, len(data), step):
        inside = np.empty(len(data[a : a + step]) + 1, dtype=bool)
        inside[0] = last
        np.logical_not(_SPACE[data[a : a + step]], out=inside[1:])
        begin.append(np.flatnonzero(inside[1:] & ~inside[:-1]) + a)
        end.append(np.flatnonzero(inside[:-1] & ~inside[1:]) + a)
        last = bool(inside[-1])
    if last:
        end.append(np.array([len(data)]))
    none = np.zeros(0, dtype=np.int64)
    return np.concatenate([none, *begin]), np.concatenate([none, *end])


def word_values(blob: bytes, begin: np.ndarray, end: np.ndarray, step: int = 1 << 18) -> np.ndarray:
    """A 64-bit value of each word: from its first and last eight bytes and length up to 16 bytes, an XXH3 hash beyond."""
    import xxhash

    out = np.empty(len(begin), dtype=U64)
    padded = blob + bytes(8)
    lanes = np.ndarray(shape=(len(blob) + 1,), dtype="<u8", buffer=padded, strides=(1,))
    for a in range(0, len(begin), step):
        lo, hi = begin[a : a + step], end[a : a + step]
        n = hi - lo
        head = lanes[lo] & (U64(0xFFFFFFFFFFFFFFFF) >> (U64(8) * (8 - np.minimum(n, 8)).astype(U64)))
        tail = np.where(n > 8, lanes[np.maximum(hi - 8, 0)], U64(0))
        value = mix(mix(head, 0xA0761D6478BD642F) * U64(0xE7037ED1A0B428DB) + tail + n.astype(U64) * U64(0x8EBC6AF09C88C6E3))
        for i in np.flatnonzero(n > 16).tolist():
            value[i] = xxhash.xxh3_64_intdigest(blob[lo[i] : hi[i]])
        out[a : a + step] = value
    return out


def same_bytes(blob: bytes, begin: np.ndarray, end: np.ndarray, value: np.ndarray, step: int = 1 << 16) -> bool:
    """Whether slices with equal values have equal bytes: each is compared with the first of its value."""
    order = np.argsort(value, kind="stable")
    begin, end = begin[order], end[order]
    sorted_value = value[order]
    new = np.ones(len(order), dtype=bool)
    new[1:] = sorted_value[1:] != sorted_value[:-1]
    first = np.flatnonzero(new)[np.cumsum(new) - 1]
    begin, end, first_begin, first_end = begin[~new], end[~new], begin[first[~new]], end[first[~new]]
    size = end - begin
    if not np.array_equal(size, first_end - first_begin):
        return False
    data = np.frombuffer(blob, dtype=np.uint8)
    long = size > 1024
    if any(blob[a : a + n] != blob[b : b + n] for a, b, n in zip(begin[long].tolist(), first_begin[long].tolist(), size[long].tolist(), strict=True)):
        return False
    begin, first_begin, size = begin[~long], first_begin[~long], size[~long]
    for a in range(0, len(begin), step):
        n = size[a : a + step]
        along = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
        if not np.array_equal(data[np.repeat(begin[a : a + step], n) + along], data[np.repeat(first_begin[a : a + step], n) + along]):
            return False
    return True


class Batch:
    """Documents as one flat array of words: ``start``/``stop`` are byte spans in ``raw``, ``values`` 64-bit values of the words,
    ``bound`` holds the word offset of each document (one more than documents), ``byte_bound`` its byte offset.
    """

    def __init__(self, texts: list[bytes]):
        self.raw = b"".join(texts) if len(texts) != 1 else texts[0]
        self.bytes = np.frombuffer(self.raw, dtype=np.uint8)
        lengths = np.fromiter((len(t) for t in texts), dtype=np.int64, count=len(texts))
        self.byte_bound = np.concatenate([[0], np.cumsum(lengths)])
        self.start, self.stop = word_spans(self.bytes)
        # a word ends where its document ends, even if the next document begins with a word
        cut = self.byte_bound[1:-1]
        cut = np.unique(cut[(cut > 0) & (cut < len(self.bytes))])
        at = np.searchsorted(self.start, cut, side="right") - 1
        inner = (at >= 0) & (self.start[at] < cut) & (self.stop[at] > cut) if len(self.start) else np.zeros(len(cut), dtype=bool)
        if inner.any():
            self.start, self.stop = np.sort(np.concatenate([self.start, cut[inner]])), np.sort(np.concatenate([self.stop, cut[inner]]))
        self.values = word_values(self.raw, self.start, self.stop)
        self.bound = np.searchsorted(self.start, self.byte_bound)

    def starts(self, width: int) -> np.ndarray:
        """Which words begin a whole window of ``width`` words inside one document (for the first n-width+1 words)."""
        n = len(self.values) - width + 1
        if n <= 0:
            return np.zeros(0, dtype=bool)
        # the last width-1 words of each document begin none
        delta = np.zeros(len(self.values) + 1, dtype=np.int32)
        lo = np.maximum(self.bound[1:] - width + 1, self.bound[:-1])
        np.add.at(delta, lo, 1)
        np.add.at(delta, self.bound[1:], -1)
        return (np.cumsum(delta[:-1]) == 0)[:n]


def covered(n: int, lo: np.ndarray, hi: np.ndarray, width: int) -> np.ndarray:
    """Tokens covered by windows of ``width`` that start in [lo, hi], of n."""
    delta = np.zeros(n + 1, dtype=np.int64)
    np.add.at(delta, lo, 1)
    np.add.at(delta, hi + width, -1)
    return np.cumsum(delta[:-1]) > 0
