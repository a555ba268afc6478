"""Benchmark decontamination by rare n-gram seeds and Smith-Waterman alignment (operator 9).

1. Two-word sequences are counted over the whole corpus, by ``BUCKETS`` hash buckets: one scan, whatever the number of test items.
2. An item's seeds are its rarest two-word sequences, and as many of them as are needed to lose nothing.  A score of s needs s - 1 two-word sequences of the item
   (a run of r matches holds r - 1, and each further run costs an edit).  So a passage that reaches the threshold shares some T of the
   item's M sequences, and of any M - T + k it shares at least k.  The rarest M - T + k are the seeds, and k hits (k is 3, or T if that is less) make a document and an item a
   candidate pair.
3. Stretches of a candidate document that do not share T sequences with the item within the length a passage can have go, without loss.
4. What is left, widened by the item's length, is aligned with the item by Smith-Waterman over words (match +1, mismatch -1, gap -1).
   A pair counts if its best local score is at least ``threshold`` of the item's words.

An item so short that one matching word reaches the threshold (two words at 0.4) is looked for as a whole.

Items are the stated query set: they are read in blocks of at most ``block_bytes``, whose seeds travel with the plan, and each block is
joined with all documents in one scan.

Definitions: words are runs of letters, digits and non-ASCII bytes, ASCII lower-cased (punctuation separates); null texts are empty; an item
without words matches nothing; repeated rows are judged alike; repeated item rows count once per item id and text;
empty tables give an empty result; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, pick, slices, text_bytes
from .rolling import Batch, prefix_sums, window_hash

U64 = np.uint64


def _fold_table() -> bytes:
    return bytes(c + 32 if 0x41 <= c <= 0x5A else c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else 0x20 for c in range(256))


_FOLD = _fold_table()


def folded(text: bytes | None) -> bytes:
    return (text or b"").translate(_FOLD)


def align(item: np.ndarray, text: np.ndarray, match: int = 1, mismatch: int = -1, gap: int = -1) -> tuple[int, int, int]:
    """Best local score of two word arrays and the span [start, stop) of text it covers."""
    score, stop = _best(item, text, match, mismatch, gap)
    if score == 0:
        return 0, 0, 0
    # the same alignment found backwards from its end gives its start
    _, back = _best(item[::-1], text[:stop][::-1], match, mismatch, gap, anchored=score)
    return score, stop - back, stop


def _best(item, text, match, mismatch, gap, anchored: int | None = None) -> tuple[int, int]:
    ramp = -gap * np.arange(len(text) + 1, dtype=np.int64)
    row = np.zeros(len(text) + 1, dtype=np.int64)
    best, stop = 0, 0
    for w in item:
        new = np.zeros_like(row)
        new[1:] = np.maximum(0, np.maximum(row[:-1] + np.where(text == w, match, mismatch), row[1:] + gap))
        # gaps in the item: carry the best cell on the left, one gap cost a step
        row = np.maximum.accumulate(new + ramp) - ramp
        at = int(row.argmax())
        if row[at] > best:
            best, stop = int(row[at]), at
            if anchored is not None and best >= anchored:
                break
    return best, stop


BUCKETS = 1 << 18
HITS = 3


class Items:
    """A block of test items: words, two-word sequences, and seeds in order of their fingerprints."""

    def __init__(self, ids: list[int], texts: list[bytes], threshold: float, frequency: np.ndarray):
        self.ids, self.threshold = ids, threshold
        batch = Batch([folded(t) for t in texts]) if texts else None
        self.words = [batch.values[a:b] for a, b in zip(batch.bound[:-1], batch.bound[1:], strict=True)] if batch else []
        self.twos = [window_hash(prefix_sums(w), 2) for w in self.words]
        seed, owner, place = [], [], []
        self.need = np.ones(len(ids), dtype=np.int64)  # hits on seeds that make a candidate
        for i, (words, grams) in enumerate(zip(self.words, self.twos, strict=True)):
            least = shared_least(len(words), threshold)
            if not len(words):
                continue
            if least < 1:  # the whole item is the seed
                grams, rare = window_hash(prefix_sums(words), len(words)), np.zeros(1, dtype=np.int64)
            else:
                self.need[i] = min(HITS, least)
                rare = np.lexsort((grams, frequency[bucket_of(grams)]))[: len(grams) - least + int(self.need[i])]
            seed.append(grams[rare])
            owner.append(np.full(len(rare), i))
            place.append(rare)
        none = np.zeros(0, dtype=np.int64)
        self.seed, self.owner, self.place = np.concatenate([none.astype(U64), *seed]), np.concatenate([none, *owner]), np.concatenate([none, *place])
        order = np.argsort(self.seed, kind="stable")
        self.seed, self.owner, self.place = self.seed[order], self.owner[order], self.place[order]
        self.twos = [np.unique(g) for g in self.twos]
        short = {len(w) for w in self.words if len(w) and shared_least(len(w), threshold) < 1}
        self.widths = sorted({2} | short)

    def hits(self, batch: Batch) -> tuple[np.ndarray, np.ndarray]:
        """(word positions, place in the distinct seeds) where the documents have a seed."""
        at, got = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
        distinct = np.unique(self.seed)
        if len(batch.values) and len(distinct):
            sums = prefix_sums(batch.values)
            for width in self.widths:
                h = window_hash(sums, width)
                where = np.minimum(np.searchsorted(distinct, h), len(distinct) - 1)
                p = np.flatnonzero((distinct[where] == h) & batch.starts(width)[: len(h)])
                at.append(p)
                got.append(where[p])
        return np.concatenate(at), np.concatenate(got)


def shared_least(words: int, threshold: float) -> int:
    """Two-word sequences that a passage shares with an item of so many words if it reaches the threshold."""
    return int(np.ceil(threshold * words - 1e-9)) - 1


def bucket_of(grams: np.ndarray) -> np.ndarray:
    return (grams % U64(BUCKETS)).astype(np.int64)


def _pieces(it, target: int = 1 << 20):
    ids, texts, size = [], [], 0
    for batch in slices(it):
        for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
            ids.append(doc_id)
            texts.append(folded(text))
            size += len(texts[-1])
            if size >= target:
                yield ids, Batch(texts)
                ids, texts, size = [], [], 0
    if ids:
        yield ids, Batch(texts)


_COUNT = pa.schema([("bucket", pa.int64()), ("n", pa.int64())])
_MATCH = pa.schema([("doc_id", pa.int64()), ("item", pa.int64()), ("score", pa.int64()), ("item_words", pa.int64()), ("start_word", pa.int64()), ("stop_word", pa.int64())])


def _count(it):
    total = np.zeros(BUCKETS, dtype=np.int64)
    for _, batch in _pieces(it):
        grams = window_hash(prefix_sums(batch.values), 2)
        total += np.bincount(bucket_of(grams[batch.starts(2)[: len(grams)]]), minlength=BUCKETS)
    seen = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(total[seen])], schema=_COUNT)


def frequencies(rows: DataFrame) -> np.ndarray:
    """How often two-word sequences of each bucket occur in the corpus; at most ``BUCKETS`` rows come to the driver."""
    counted = rows.mapInArrow(_count, "bucket bigint, n bigint").groupBy("bucket").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(BUCKETS, dtype=np.int64)
    out[counted.column("bucket").to_numpy()] = counted.column("n").to_numpy()
    return out


def stretches(at: np.ndarray, reach: int) -> list[tuple[int, int]]:
    """Sorted positions grouped so that neighbours are at most ``reach`` apart: index ranges."""
    cut = np.flatnonzero(np.diff(at) > reach) + 1
    return list(zip(np.concatenate([[0], cut]).tolist(), np.append(cut, len(at)).tolist(), strict=True))


def _among(x: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Which entries of x are in the sorted, non-empty ``known``."""
    return known[np.minimum(np.searchsorted(known, x), len(known) - 1)] == x


def reachable(at: np.ndarray, words: int, threshold: float) -> list[tuple[int, int]]:
    """First and last of the sorted positions of two-word sequences, for each stretch whose alignment could reach the threshold."""
    least = max(shared_least(words, threshold), 1)
    if len(at) < least:
        return []
    # matches less edits must reach the threshold, so a passage has fewer than words * (2 - threshold) words: shorter than 2 * words
    first, last = at[: len(at) - least + 1], at[least - 1 :]
    near = last - first < 2 * words
    first, last = first[near], last[near]
    cut = np.flatnonzero(first[1:] - last[:-1] > 4 * words)
    return list(zip(first[np.append(0, cut + 1)].tolist(), last[np.append(cut, len(last) - 1)].tolist(), strict=True)) if len(first) else []


def _matcher(items: Items):
    distinct, left = np.unique(items.seed, return_index=True)
    right = np.append(left[1:], len(items.seed))

    def run(it):
        put = arrow_rows(_MATCH)
        for ids, batch in _pieces(it):
            at, where = items.hits(batch)
            if not len(at):
                continue
            count = right[where] - left[where]
            src = np.repeat(left[where] - np.cumsum(count) + count, count) + np.arange(int(count.sum()))
            owner, place, at = items.owner[src], items.place[src], np.repeat(at, count)
            doc = np.searchsorted(batch.bound, at, side="right") - 1
            # distinct sequences of the item that a document has: enough of them make a candidate
            order = np.lexsort((place, owner, doc))
            o, p, d = owner[order], place[order], doc[order]
            pair = np.ones(len(d), dtype=bool)
            pair[1:] = (d[1:] != d[:-1]) | (o[1:] != o[:-1])
            fresh = pair.copy()
            fresh[1:] |= p[1:] != p[:-1]
            begin = np.flatnonzero(pair)
            enough = np.add.reduceat(fresh.astype(np.int64), begin) >= items.need[o[begin]]
            keep = order[np.repeat(enough, np.diff(np.append(begin, len(d))))]
            owner, at, doc = owner[keep], at[keep], doc[keep]
            if not len(doc):
                continue
            twos = window_hash(prefix_sums(batch.values), 2)
            order = np.lexsort((at, owner, doc))
            owner, at, doc = owner[order], at[order], doc[order]
            new = np.flatnonzero(np.concatenate([[True], (doc[1:] != doc[:-1]) | (owner[1:] != owner[:-1])]))
            for a, b in zip(new.tolist(), np.append(new[1:], len(doc)).tolist(), strict=True):
                d, i = int(doc[a]), int(owner[a])
                words = items.words[i]
                lo, hi = int(batch.bound[d]), int(batch.bound[d + 1])
                best = (0, 0, 0)
                for x, y in stretches(at[a:b], 4 * len(words)):
                    left_end, right_end = max(lo, int(at[a + x]) - 2 * len(words)), min(hi, int(at[a + y - 1]) + 2 * len(words) + 1)
                    if shared_least(len(words), items.threshold) >= 1:
                        shared = left_end + np.flatnonzero(_among(twos[left_end : right_end - 1], items.twos[i]))
                        spans = reachable(shared, len(words), items.threshold)
                    else:
                        spans = [(left_end, right_end - 1)]
                    for first, last in spans:
                        begin_at, end = max(left_end, first - 2 * len(words)), min(right_end, last + 2 * len(words) + 2)
                        score, start, stop = align(words, batch.values[begin_at:end])
                        best = max(best, (score, -(start + begin_at - lo), -(stop + begin_at - lo)))
                if best[0] >= items.threshold * len(words) - 1e-9:
                    yield from put((ids[d], i, best[0], len(words), -best[1], -best[2]))
        yield from put(None)

    return run


def item_blocks(items: DataFrame, id_col: str, text_col: str, block_bytes: int):
    """The query set in blocks of bounded bytes, streamed through the driver."""
    rows = pick(items, item_id=id_col, text=text_col).where("item_id IS NOT NULL").distinct().orderBy("item_id", "text")
    ids, texts, size = [], [], 0
    for r in rows.select("item_id", F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text")).toLocalIterator():
        if ids and size + len(r.text) > block_bytes:
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(int(r.item_id))
        texts.append(bytes(r.text))
        size += len(r.text)
    if ids:
        yield ids, texts


def matches(docs: DataFrame, items: DataFrame, threshold: float = 0.4, block_bytes: int = 16 << 20, id_col: str = "doc_id", text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """Contaminated pairs: doc_id, item_id, score (share of the item's words), start_word, stop_word of the passage."""
    spark = docs.sparkSession
    rows = pick(docs, doc_id=id_col, text=text_col).withColumn("text", F.col("text").cast("binary"))
    out, frequency = None, None
    for ids, texts in item_blocks(items, item_id_col, item_text_col, block_bytes):
        frequency = frequencies(rows) if frequency is None else frequency
        block = Items(ids, texts, threshold, frequency)
        found = rows.mapInArrow(_matcher(block), "doc_id bigint, item bigint, score bigint, item_words bigint, start_word bigint, stop_word bigint")
        if len(ids) <= 256:
            found = found.withColumn("item_id", F.element_at(F.array(*(F.lit(i) for i in ids)), (F.col("item") + 1).cast("int")).cast("long"))
        else:
            table = spark.createDataFrame([(k, i) for k, i in enumerate(ids)], "item bigint, item_id bigint")
            found = found.join(F.broadcast(table), "item")
        found = found.select("doc_id", "item_id", (F.col("score") / F.col("item_words")).alias("score"), "start_word", "stop_word")
        out = found if out is None else out.unionAll(found)
    if out is None:
        return spark.createDataFrame([], "doc_id bigint, item_id bigint, score double, start_word bigint, stop_word bigint")
    return out


def drop_contaminated(docs: DataFrame, items: DataFrame, threshold: float = 0.4, block_bytes: int = 16 << 20, id_col: str = "doc_id", text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """The documents that align with no item; all columns, no join."""
    rows = pick(docs, doc_id=id_col, text=text_col).withColumn("text", F.col("text").cast("binary"))
    out, schema, frequency = docs, docs.schema, None
    for ids, texts in item_blocks(items, item_id_col, item_text_col, block_bytes):
        frequency = frequencies(rows) if frequency is None else frequency

        def run(it, match=_matcher(Items(ids, texts, threshold, frequency))):
            for batch in slices(it):
                texts = [text_bytes(t) for t in batch.column(text_col).to_pylist()]
                numbered = pa.RecordBatch.from_arrays([pa.array(range(len(texts)), pa.int64()), pa.array(texts, pa.binary())], names=["doc_id", "text"])
                bad = {i for found in match([numbered]) for i in found.column("doc_id").to_pylist()}
                yield batch.filter(pa.array([i not in bad for i in range(len(texts))]))

        out = out.mapInArrow(run, schema)
    return out
