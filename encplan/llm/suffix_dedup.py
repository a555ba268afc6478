"""Suffix-array dedup by depth-limited radix passes over bytes (operator 7).

Suffixes are ordered through ``width`` bytes only, by passes of eight bytes, most significant first.  A pass splits every open group by its next
digit and closes groups that lie in one document; after the last pass the groups are exactly the repeated windows, and all but those of a
group's smallest document are copies.  ``repeats`` brings the suffixes together by their smallest 24-byte string (which equal
suffixes share): first inside a block of documents, then, without what the block has already found, across blocks.  Suffixes without any 24-byte
string in a second document never travel.

Definitions: texts are UTF-8 bytes, null is empty; windows do not cross documents; shorter documents keep everything; of repeated rows with
one id none is smaller; null ids are smaller than all others; empty input gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .repeats import heads, ranges, remove_repeats
from .rolling import BYTE_VALUES, prefix_sums, window_hash

U64 = np.uint64


def copies_by_radix(data: np.ndarray, starts: np.ndarray, ids: np.ndarray, width: int) -> np.ndarray:
    """For each suffix start (of document ids[i]): whether a smaller document has the same ``width`` bytes. ``data`` must have 8 bytes behind
    the last window."""
    digits = np.ndarray(shape=(len(data) - 7,), dtype=">u8", buffer=data.data, strides=(1,))
    out = np.zeros(len(starts), dtype=bool)
    live, group, least = np.arange(len(starts)), np.zeros(len(starts), dtype=np.int64), ids
    for depth in range(0, width, 8):
        if not len(live):
            break
        digit = digits[starts[live] + depth].astype(U64)
        if width - depth < 8:
            digit >>= U64(8 * (8 - (width - depth)))
        if depth == 0:
            order = np.argsort(digit)
            live, digit = live[order], digit[order]
        else:
            # groups whose members all have the same digit stay as they are; only the others are sorted
            at = np.flatnonzero(heads(group))
            size = np.diff(np.append(at, len(group)))
            mixed = np.logical_or.reduceat(digit != np.repeat(digit[at], size), at)
            some = np.flatnonzero(np.repeat(mixed, size))
            order = some[np.lexsort((digit[some], group[some]))]
            live[some], digit[some] = live[order], digit[order]
        at = np.flatnonzero(heads(group, digit))
        size = np.diff(np.append(at, len(live)))
        owner = ids[live]
        least = np.minimum.reduceat(owner, at)
        open_ = least < np.maximum.reduceat(owner, at)
        keep = np.repeat(open_, size)
        live, group, least = live[keep], np.repeat(np.arange(len(at)), size)[keep], np.repeat(least, size)[keep]
    out[live] = ids[live] > least
    return out


class ByteTokens:
    """Bytes of a text, with eight more behind; ``first``/``stop``: the bytes of each document (or run)."""

    def __init__(self, blob: bytes, first: np.ndarray, stop: np.ndarray):
        self.blob, self.first, self.stop = blob + bytes(8), first, stop
        self.data = np.frombuffer(self.blob, dtype=np.uint8)

    def values(self, a: int, b: int) -> np.ndarray:
        return BYTE_VALUES[self.data[a:b]]


class Bytes:
    """The unit of operator 7 for ``repeats``."""

    def __init__(self, width: int):
        self.width = width

    def read(self, blob: bytes, lo: np.ndarray, hi: np.ndarray) -> ByteTokens:
        return ByteTokens(blob, lo, hi)

    def settle(self, tokens: ByteTokens, use: np.ndarray) -> None:
        pass

    def prepare(self, tokens: ByteTokens, at: np.ndarray, n: np.ndarray, owner: np.ndarray) -> None:
        pass

    def found(self, tokens: ByteTokens, at: np.ndarray, n: np.ndarray, owner: np.ndarray) -> np.ndarray:
        return self.copies(tokens, at, n, owner)

    def copies(self, tokens: ByteTokens, at: np.ndarray, n: np.ndarray, owner: np.ndarray) -> np.ndarray:
        return copies_by_radix(tokens.data, ranges(at, n), np.repeat(owner, n), self.width)

    def window_keys(self, tokens: ByteTokens, at: np.ndarray) -> np.ndarray:
        out = np.empty(len(at), dtype=U64)
        for a in range(0, len(at), 1 << 12):
            some = tokens.data[at[a : a + (1 << 12), None] + np.arange(self.width + 1)]  # the last byte only keeps windows apart
            out[a : a + (1 << 12)] = window_hash(prefix_sums(BYTE_VALUES[some].ravel()), self.width, 0x2545F491)[:: self.width + 1] >> U64(16)
        return out

    def content(self, tokens: ByteTokens, at: np.ndarray, n: np.ndarray) -> np.ndarray:
        return np.frombuffer(b"".join([tokens.blob[a:b] for a, b in zip(at.tolist(), (at + n + self.width - 1).tolist(), strict=True)]), dtype=np.uint8)

    def received(self, content: list[np.ndarray], n: np.ndarray) -> ByteTokens:
        stop = np.cumsum(n + self.width - 1)
        return ByteTokens(b"".join([c.tobytes() for c in content]), stop - n - self.width + 1, stop)

    def rest(self, text: bytes, mask_of):
        mask = mask_of(len(text))
        return len(text), mask, text if mask is None else np.frombuffer(text, dtype=np.uint8)[~mask].tobytes()


def dedup_bytes(docs: DataFrame, width: int = 50, first_digit: int = 24, id_col: str = "doc_id", text_col: str = "text", block_bytes: int | None = None, **how) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, spans (byte offsets removed), kept (bytes left)."""
    out = remove_repeats(docs, Bytes(width), min(first_digit, width), id_col, text_col, block_bytes, **how)
    return out.select("doc_id", F.col("n_tokens").alias("n_bytes"), "n_removed", "spans", "kept")
