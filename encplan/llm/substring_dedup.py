"""Substring dedup by level-wise doubling over words (operator 1).

A window of 13 words is a copy if a smaller document has it too.  Copies are found level by level: words that repeat in several documents, then
pairs of them, then 4, 8 and 13 words (the last level pairs two overlapping 8-word windows).  Only windows whose shorter parts
all repeat are candidates at the next length; it ends when none are left.  A level names its windows by the pair of names of their halves, so
equal names mean equal words.  ``repeats`` brings the candidates together: first inside a block of documents, then, without what the block has
already found, across blocks; windows without any 4-word part in a second document never travel.

Words get a 64-bit value first; where two words share a value their bytes are compared, and if ever two differ, words are named by their bytes.

Definitions: words are maximal runs without white space; null text has none; windows do not cross documents; a document shorter
than the width keeps everything; of repeated rows with one id none is smaller than the other; null ids are smaller than all others;
empty input gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .repeats import heads, ranges, remove_repeats
from .rolling import same_bytes, word_spans, word_values


def doubling_levels(width: int, first: int = 1) -> list[int]:
    """first, 2*first, 4*first ... and last the width itself."""
    out = [min(first, width)]
    while out[-1] < width:
        out.append(min(2 * out[-1], width))
    return out


def _name(keys: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(name of each key, whether several documents have it, the smallest of them)."""
    order = np.argsort(keys)
    at = np.flatnonzero(heads(keys[order]))
    size = np.diff(np.append(at, len(keys)))
    sorted_owner = owner[order]
    low, high = np.minimum.reduceat(sorted_owner, at), np.maximum.reduceat(sorted_owner, at)
    name, many, least = np.empty(len(keys), dtype=np.int64), np.empty(len(keys), dtype=bool), np.empty(len(keys), dtype=np.int64)
    name[order], many[order], least[order] = np.repeat(np.arange(len(at)), size), np.repeat(low < high, size), np.repeat(low, size)
    return name, many, least


def copies_by_doubling(values: np.ndarray, size: np.ndarray, ids: np.ndarray, width: int) -> np.ndarray:
    """``values``: the words of all runs in a row, run i has size[i] >= width of them and belongs to document ids[i].

    Returns, for every window start of every run, whether a smaller document has the same words.
    """
    upto = np.cumsum(size)
    starts = ranges(upto - size, size - width + 1)
    out = np.zeros(len(starts), dtype=bool)
    if not len(starts):
        return out
    owner = np.repeat(ids, size)
    name, many, least = _name(values, owner)
    live = np.arange(len(starts))
    levels = doubling_levels(width)
    for length, longer in zip(levels[:-1], levels[1:], strict=True):
        single = np.concatenate([[0], np.cumsum(~many)])
        at = starts[live]
        live = live[single[at + width - length + 1] == single[at]]  # all parts of this length repeat
        if not len(live):
            return out
        cover = np.zeros(len(values) + 1, dtype=np.int64)
        np.add.at(cover, starts[live], 1)
        np.add.at(cover, starts[live] + width - longer + 1, -1)
        use = np.flatnonzero(np.cumsum(cover[:-1]) > 0)
        pair = name[use] * (int(name.max()) + 1) + name[use + longer - length]
        name, many, low = np.zeros(len(values), dtype=np.int64), np.zeros(len(values), dtype=bool), np.zeros(len(values), dtype=np.int64)
        name[use], many[use], low[use] = _name(pair, owner[use])
        least = low
    out[live] = owner[starts[live]] > least[starts[live]]
    return out


class WordTokens:
    """Words of a text: spans and 64-bit values; ``first``/``stop``: the words of each document (or run)."""

    def __init__(self, blob: bytes, first=None, stop=None):
        self.blob, self.first, self.stop = blob, first, stop
        self.begin, self.end = word_spans(np.frombuffer(blob, dtype=np.uint8))
        self.value = word_values(blob, self.begin, self.end)
        self.spread = np.concatenate([[0], np.cumsum(self.end - self.begin)])  # bytes of the words before; once, not for each message

    def values(self, a: int, b: int) -> np.ndarray:
        return self.value[a:b]


class Words:
    """The unit of operator 1 for ``repeats``."""

    def __init__(self, width: int):
        self.width = width

    def read(self, blob: bytes, lo: np.ndarray, hi: np.ndarray) -> WordTokens:
        tokens = WordTokens(blob)
        tokens.first, tokens.stop = np.searchsorted(tokens.begin, lo), np.searchsorted(tokens.begin, hi)
        return tokens

    def settle(self, tokens: WordTokens, use: np.ndarray) -> None:
        """Makes sure that equal values mean equal words, among the words ``use``."""
        if len(use) and not same_bytes(tokens.blob, tokens.begin[use], tokens.end[use], tokens.value[use]):
            known: dict[bytes, int] = {}
            tokens.value[use] = [known.setdefault(tokens.blob[a:b], len(known)) for a, b in zip(tokens.begin[use].tolist(), tokens.end[use].tolist(), strict=True)]

    def prepare(self, tokens: WordTokens, at: np.ndarray, n: np.ndarray, owner: np.ndarray) -> None:
        """Finds the copies among a block's windows, all at once: neighbouring runs share their words."""
        order = np.argsort(at)
        at, n, owner = at[order], n[order], owner[order]
        new = np.ones(len(at), dtype=bool)
        new[1:] = (at[1:] != at[:-1] + n[:-1]) | (owner[1:] != owner[:-1])
        lo = np.flatnonzero(new)
        n = np.add.reduceat(n, lo) if len(lo) else n
        at, owner = at[lo], owner[lo]
        self.settle(tokens, np.unique(ranges(at, n + self.width - 1)))
        tokens.copy = np.zeros(len(tokens.value), dtype=bool)
        tokens.copy[ranges(at, n)] = self.copies(tokens, at, n, owner)

    def found(self, tokens: WordTokens, at: np.ndarray, n: np.ndarray, owner: np.ndarray) -> np.ndarray:
        return tokens.copy[ranges(at, n)]

    def copies(self, tokens: WordTokens, at: np.ndarray, n: np.ndarray, owner: np.ndarray) -> np.ndarray:
        size = n + self.width - 1
        return copies_by_doubling(tokens.value[ranges(at, size)], size, owner, self.width)

    def window_keys(self, tokens: WordTokens, at: np.ndarray) -> np.ndarray:
        """48-bit keys of single windows, from the bytes of their words."""
        import xxhash

        firsts, lasts = tokens.begin[at[:, None] + np.arange(self.width)], tokens.end[at[:, None] + np.arange(self.width)]
        plain = [b" ".join([tokens.blob[x:y] for x, y in zip(a, b, strict=True)]) for a, b in zip(firsts.tolist(), lasts.tolist(), strict=True)]
        return np.array([xxhash.xxh3_64_intdigest(p) >> 16 for p in plain], dtype=np.uint64)

    def content(self, tokens: WordTokens, at: np.ndarray, n: np.ndarray) -> np.ndarray:
        """The words of runs of n windows, as one text."""
        last = at + n + self.width - 2
        out = []
        wide = tokens.end[last] - tokens.begin[at] > 2 * (tokens.spread[last + 1] - tokens.spread[at]) + 2 * (last - at)
        for a, b, w, gaps in zip(at.tolist(), last.tolist(), range(len(at)), wide.tolist(), strict=True):
            if gaps:  # much white space between
                out.append(b" ".join([tokens.blob[x:y] for x, y in zip(tokens.begin[a : b + 1].tolist(), tokens.end[a : b + 1].tolist(), strict=True)]))
            else:
                out.append(tokens.blob[int(tokens.begin[a]) : int(tokens.end[b])])
        return np.frombuffer(b"\n".join(out), dtype=np.uint8)

    def received(self, content: list[np.ndarray], n: np.ndarray) -> WordTokens:
        tokens = WordTokens(b"\n".join([c.tobytes() for c in content]))
        tokens.stop = np.cumsum(n + self.width - 1)
        tokens.first = tokens.stop - n - self.width + 1
        return tokens

    def rest(self, text: bytes, mask_of):
        """(number of words, removed words or None, the words left, joined by a space)."""
        data = np.frombuffer(text, dtype=np.uint8)
        begin, end = word_spans(data)
        mask = mask_of(len(begin))
        if mask is not None:
            begin, end = begin[~mask], end[~mask]
        size = end - begin + 1
        total = int(size.sum()) - 1 if len(size) else 0
        out = np.full(total + 1, 0x20, dtype=np.uint8)
        for a in range(0, len(begin), 1 << 16):
            b, e, s = begin[a : a + (1 << 16)], end[a : a + (1 << 16)], size[a : a + (1 << 16)]
            if len(s):
                to = (np.cumsum(s) - s) + (0 if a == 0 else int(size[:a].sum()))
                out[ranges(to, s - 1)] = data[ranges(b, e - b)]
        return len(begin) if mask is None else len(mask), mask, out[:total].tobytes()


def dedup_words(docs: DataFrame, width: int = 13, first_level: int = 4, id_col: str = "doc_id", text_col: str = "text", block_bytes: int | None = None, **how) -> DataFrame:
    """Per document: doc_id, n_words, n_removed, spans (word offsets removed), kept (words left, joined by a space)."""
    out = remove_repeats(docs, Words(width), min(first_level, width), id_col, text_col, block_bytes, **how)
    return out.select("doc_id", F.col("n_tokens").alias("n_words"), "n_removed", "spans", F.col("kept").cast("string").alias("kept"))
