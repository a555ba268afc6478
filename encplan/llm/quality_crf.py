"""Quality of documents by a linear-chain conditional random field over their lines (operator 5).

Every line gets the label good or bad.  A line's features are shape measures of its own and of the lines before and after it; the
chain's transition weights tie neighbours together.  Forward-backward gives each line's marginal; a document's quality is
their mean, weighted by line length, put on a probability scale by a one-variable logistic fit.

Training: document labels only.  Lines of good documents are good; lines of bad documents start bad and are relabelled by the
model's own marginals for some rounds (at least the worst line stays bad).  The sample is bounded: at most ``sample`` documents a class, in the order of the
md5 of their id, and of these those that fit into ``sample_bytes`` (the shortest, if none does).  Texts are learnt from whole, whatever their length; for the
gradient alone a chain is cut every ``CHAIN`` lines.

Scoring: lines are read in pieces of about 1 MiB, of which only three numbers a line are kept; chains of any length run in segments of ``SEGMENT`` lines side by
side (exact: a segment's effect is a 2 x 2 matrix), so that a text takes some 100 bytes a line and 2 * SEGMENT + lines / SEGMENT steps.

Definitions: null or empty text is one empty line; null or unknown labels are not learnt from; repeated rows get equal
scores; without labels of both classes every document scores the share of good labels (0.5 without any); empty input gives an empty
result; only id and text of a document are read, whatever else is there.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from .common import arrow_rows, pick, slices, text_bytes
from .rolling import Batch

_FOLDS, _HELD = 5, 0


def _byte_classes() -> np.ndarray:
    t = np.full(256, 7, dtype=np.uint8)  # 7: other signs
    t[0x80:] = 0  # letters beyond ASCII
    for lo, hi, c in ((0x61, 0x7A, 0), (0x41, 0x5A, 1), (0x30, 0x39, 2)):
        t[lo : hi + 1] = c
    t[[0x20, *range(0x09, 0x0E)]] = 3
    t[[ord(c) for c in ".,;:'\"-()?"]] = 4
    t[ord("!")] = 5
    t[ord("|")] = 6
    return t


_CLASS = _byte_classes()
N_OWN = 16
N_FEATURES = 3 * N_OWN


CHAIN = 48
SEGMENT = 256
_PIECE = 1 << 20
_COUNT = 14  # the feature that needs the whole document


def own_features(batch: Batch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(features, line lengths, document, fingerprint of the words) of the lines of a batch; lines end with a line feed or their document."""
    data, bound = batch.bytes, batch.byte_bound
    ends = np.flatnonzero(data == 0x0A)
    start = np.unique(np.concatenate([ends + 1, bound[:-1]])) if len(data) else bound[:-1]
    # an empty document still has one line; a line that would start at the next document's first byte belongs to that one
    empty = np.flatnonzero(bound[1:] == bound[:-1])
    start = start[start < len(data)]
    doc = np.searchsorted(bound, start, side="right") - 1
    start, doc = np.concatenate([start, bound[empty]]), np.concatenate([doc, empty])
    order = np.lexsort((start, doc))
    start, doc = start[order], doc[order]
    stop = np.minimum(np.append(start[1:], len(data)), bound[doc + 1])
    size = (stop - start).astype(np.float64)
    share = np.zeros((len(start), 8))
    full = np.flatnonzero(stop > start)
    for at in range(0, len(data), _PIECE):  # classes are counted in pieces: a line may be long
        line = full[np.searchsorted(start[full], np.arange(at, min(at + _PIECE, len(data))), side="right") - 1]
        lo = int(line[0])
        got = np.bincount((line - lo) * 8 + _CLASS[data[at : at + _PIECE]], minlength=8 * (int(line[-1]) - lo + 1))
        share[lo : int(line[-1]) + 1] += got.reshape(-1, 8)
    w0, w1 = np.searchsorted(batch.start, start), np.searchsorted(batch.start, stop)
    words = (w1 - w0).astype(np.float64)
    v = batch.values
    same = np.zeros(len(v) + 1, dtype=np.int64)
    if len(v) > 1:
        np.cumsum(v[1:] == v[:-1], out=same[2:])
    repeats = np.maximum(0.0, same[w1] - same[np.minimum(w0 + 1, w1)])
    tail = stop - 1 - (data[np.maximum(stop - 1, 0)] == 0x0A) if len(data) else start - 1
    last = np.where(tail >= start, data[np.maximum(tail, 0)] if len(data) else 0, 0)
    sums = np.concatenate([np.zeros(1, dtype=np.uint64), np.cumsum(v)])
    key = sums[w1] - sums[w0]
    some = np.maximum(size, 1.0)
    letters = np.maximum(share[:, 0] + share[:, 1], 1.0)
    own = np.column_stack(
        [
            np.ones(len(start)),
            np.log1p(size) / 8,
            share[:, 0] / some,
            share[:, 1] / letters,
            share[:, 2] / some,
            share[:, 3] / some,
            share[:, 4] / some,
            np.sqrt(share[:, 5] / some),
            np.sqrt(share[:, 6] / some),
            np.sqrt(share[:, 7] / some),
            np.sqrt(repeats / np.maximum(words, 1.0)),
            np.log1p(words) / 6,
            np.minimum(size / np.maximum(words, 1.0), 40.0) / 10,
            np.isin(last, [ord(c) for c in ".?!\"'"]).astype(float),
            np.zeros(len(start)),  # lines of the same words in the document: see line_table
            (words == 0).astype(float),
        ]
    )
    return own, np.maximum(size, 1.0), doc, key


def _pieces(texts: list[bytes]):
    """(document numbers, whole lines of them) in groups of about ``_PIECE`` bytes; a longer line stands alone."""
    numbers, some, size = [], [], 0
    for i, t in enumerate(texts):
        at = 0
        while at < len(t) or not t:
            stop = len(t)
            if stop - at > _PIECE:
                cut = t.rfind(b"\n", at, at + _PIECE)
                cut = t.find(b"\n", at + _PIECE) if cut < 0 else cut
                stop = len(t) if cut < 0 else cut + 1
            if some and size + stop - at > _PIECE:
                yield numbers, some
                numbers, some, size = [], [], 0
            numbers.append(i)
            some.append(t[at:stop])
            size += stop - at
            at = stop
            if not t:
                break
    if some:
        yield numbers, some


def line_table(texts: list[bytes], per: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(own features, or their product with ``per``; line lengths; first line of each document)."""
    parts = []
    for numbers, some in _pieces(texts):
        own, size, doc, key = own_features(Batch(some))
        blank = own[:, -1] > 0
        parts.append((own if per is None else own @ per, size, np.array(numbers)[doc], key, blank))
    table, size, doc, key, blank = (np.concatenate(p) for p in zip(*parts, strict=True))
    del parts
    _, inverse, count = np.unique(key ^ (doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), return_inverse=True, return_counts=True)
    again = np.where(blank, 0.0, np.log(count)[inverse])
    if per is None:
        table[:, _COUNT] = again
    else:
        table += again[:, None] * per[_COUNT]
    return table, size, np.searchsorted(doc, np.arange(len(texts)))


def _neighbours(table: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each line's row before and behind it in its document, zero at the ends."""
    before, after = np.zeros_like(table), np.zeros_like(table)
    before[1:], after[:-1] = table[:-1], table[1:]
    before[first], after[first[1:] - 1] = 0, 0
    return before, after


def line_features(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(features with those of both neighbours, line lengths, first line of each document)."""
    own, size, first = line_table(texts)
    return np.hstack([own, *_neighbours(own, first)]), size, first


class LineCRF:
    """Two labels (0 bad, 1 good); weights: emission of good against bad, and a 2 x 2 transition table."""

    def __init__(self, weights: np.ndarray | None = None, moves: np.ndarray | None = None):
        self.weights = np.zeros(N_FEATURES) if weights is None else weights
        self.moves = np.zeros((2, 2)) if moves is None else moves

    def marginals(self, x: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(probability of good for each line, pairwise probabilities to the next line, log of the partition sums).

        All documents step together, longest first, so a step touches only documents that are long enough.
        """
        n = np.diff(np.append(first, len(x)))
        order = np.argsort(-n, kind="stable")
        start, size = first[order], n[order]
        score = x @ self.weights
        emit = np.column_stack([np.zeros(len(x)), score])
        fore, back = np.empty((len(x), 2)), np.zeros((len(x), 2))
        fore[start] = emit[start]
        steps = int(size[0]) if len(size) else 0
        active = np.searchsorted(-size, -np.arange(1, steps + 1), side="right")  # documents with at least t lines
        for t in range(1, steps):
            at = start[: active[t]] + t
            fore[at] = emit[at] + np.logaddexp.reduce(fore[at - 1][:, :, None] + self.moves, axis=1)
        for t in range(steps - 2, -1, -1):
            at = start[: active[t + 1]] + t
            back[at] = np.logaddexp.reduce(self.moves + (emit[at + 1] + back[at + 1])[:, None, :], axis=2)
        total = np.logaddexp.reduce(fore + back, axis=1)
        good = np.exp(fore[:, 1] + back[:, 1] - total)
        inner = np.ones(len(x), dtype=bool)
        inner[first[1:] - 1] = False
        inner[-1:] = False
        at = np.flatnonzero(inner)
        pair = np.exp(fore[at][:, :, None] + self.moves + (emit[at + 1] + back[at + 1])[:, None, :] - total[at][:, None, None])
        return good, pair, total

    def good(self, emit: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Probability of good for each line, from the lines' scores alone: chains run as segments of at most ``SEGMENT`` lines side by side.

        With two labels a message is one number, the log-odds of good; what a segment does to an incoming message is the product of its lines' 2 x 2 matrices.
        """
        n = np.diff(np.append(first, len(emit)))
        count = -(-n // SEGMENT)
        begin_of = np.cumsum(count) - count  # first segment of each document
        inside = np.arange(int(count.sum())) - np.repeat(begin_of, count)
        start = np.repeat(first, count) + inside * SEGMENT
        size = np.minimum(np.repeat(n, count) - inside * SEGMENT, SEGMENT)
        move = np.exp(self.moves - self.moves.max())
        enter, leave = np.zeros(len(start)), np.zeros(len(start))  # log-odds that come in from the left and from the right
        long = np.flatnonzero(count > 1)
        if len(long):
            own = np.flatnonzero(np.repeat(count > 1, count))
            product = np.tile(np.eye(2), (len(own), 1, 1))
            for t in range(int(size[own].max())):
                on = np.flatnonzero(size[own] > t)
                e = emit[start[own[on]] + t]
                # the first line of a document has no move into it
                step = np.where(((t == 0) & (inside[own[on]] == 0))[:, None, None], np.eye(2), move) * np.exp(np.column_stack([-np.maximum(e, 0), np.minimum(e, 0)]))[:, None, :]
                new = product[on] @ step
                product[on] = new / new.max(axis=(1, 2), keepdims=True)
            of = np.full(len(start), -1)
            of[own] = np.arange(len(own))
            left, right = np.ones((len(long), 2)), np.ones((len(long), 2))
            for j in range(int(count[long].max()) - 1):
                on = np.flatnonzero(count[long] > j + 1)
                at, back = begin_of[long[on]] + j, begin_of[long[on]] + count[long[on]] - 1 - j
                v = (left[on][:, None, :] @ product[of[at]])[:, 0]
                left[on] = v / v.max(axis=1, keepdims=True)
                enter[at + 1] = np.log(np.maximum(left[on][:, 1], 1e-300)) - np.log(np.maximum(left[on][:, 0], 1e-300))
                v = (product[of[back]] @ right[on][:, :, None])[:, :, 0]
                right[on] = v / v.max(axis=1, keepdims=True)
                leave[back - 1] = np.log(np.maximum(right[on][:, 1], 1e-300)) - np.log(np.maximum(right[on][:, 0], 1e-300))
        m = self.moves
        carry = lambda r: np.logaddexp(m[0, 1], m[1, 1] + r) - np.logaddexp(m[0, 0], m[1, 0] + r)
        recall = lambda r: np.logaddexp(m[1, 0], m[1, 1] + r) - np.logaddexp(m[0, 0], m[0, 1] + r)
        order = np.argsort(-size, kind="stable")
        start, size, enter, leave, head = start[order], size[order], enter[order], leave[order], (inside == 0)[order]
        longest = int(size[0]) if len(size) else 0
        active = np.searchsorted(-size, -np.arange(1, longest + 1), side="right")  # segments with at least t lines
        fore, back = np.empty(len(emit)), np.empty(len(emit))
        fore[start] = emit[start] + np.where(head, 0.0, carry(enter))
        back[start + size - 1] = leave
        for t in range(1, longest):
            at = start[: active[t]] + t
            fore[at] = emit[at] + carry(fore[at - 1])
        for t in range(1, longest):
            at = (start + size)[: active[t]] - 1 - t
            back[at] = recall(emit[at + 1] + back[at + 1])
        return 1 / (1 + np.exp(-np.clip(fore + back, -700, 700)))

    def fit(self, x: np.ndarray, first: np.ndarray, y: np.ndarray, weight: np.ndarray, rounds: int = 120, rate: float = 0.2, ridge: float = 1e-3) -> None:
        """Adam on the weighted conditional log-likelihood; weight: one value per line (its document's)."""
        inner = np.ones(len(x), dtype=bool)
        inner[first[1:] - 1] = False
        inner[-1:] = False
        at = np.flatnonzero(inner)
        seen = np.zeros((2, 2))
        np.add.at(seen, (y[at], y[at + 1]), weight[at])
        n = weight.sum()
        theta = np.concatenate([self.weights, self.moves.ravel()])
        m, s = np.zeros_like(theta), np.zeros_like(theta)
        for t in range(1, rounds + 1):
            self.weights, self.moves = theta[:N_FEATURES], theta[N_FEATURES:].reshape(2, 2)
            good, pair, _ = self.marginals(x, first)
            g = np.concatenate([x.T @ (weight * (y - good)), (seen - (pair * weight[at][:, None, None]).sum(axis=0)).ravel()]) / n - ridge * theta
            m, s = 0.9 * m + 0.1 * g, 0.999 * s + 0.001 * g * g
            theta = theta + rate * (m / (1 - 0.9**t)) / (np.sqrt(s / (1 - 0.999**t)) + 1e-8)
        self.weights, self.moves = theta[:N_FEATURES], theta[N_FEATURES:].reshape(2, 2)


class QualityModel:
    def __init__(self, crf: LineCRF, scale: float, shift: float, constant: float | None = None):
        self.crf, self.scale, self.shift, self.constant = crf, scale, shift, constant

    def raw(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(length-weighted mean of the good marginals, number of lines) of each document."""
        part, size, first = line_table(texts, self.crf.weights.reshape(3, N_OWN).T)
        before, after = _neighbours(part[:, 1:], first)
        emit = part[:, 0] + before[:, 0] + after[:, 1]
        del part, before, after
        good = self.crf.good(emit, first)
        return np.add.reduceat(good * size, first) / np.add.reduceat(size, first), np.diff(np.append(first, len(emit)))

    def score(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(scores, numbers of lines), for groups of texts of about 1 MiB or single longer texts."""
        out, lines, a = [], [], 0
        while a < len(texts):
            b, held = a + 1, len(texts[a])
            while b < len(texts) and held + len(texts[b]) + 64 <= _PIECE:
                held += len(texts[b]) + 64
                b += 1
            mean, n = self.raw(texts[a:b])
            out.append(np.full(len(mean), self.constant) if self.constant is not None else 1 / (1 + np.exp(-np.clip(self.scale * mean + self.shift, -30, 30))))
            lines.append(n)
            a = b
        return np.concatenate([np.zeros(0), *out]), np.concatenate([np.zeros(0, dtype=np.int64), *lines])


def train(texts: list[bytes], labels: list[int], passes: int = 3) -> QualityModel:
    y = np.array(labels)
    if len(np.unique(y)) < 2:
        return QualityModel(LineCRF(), 0, 0, float(y.mean()) if len(y) else 0.5)
    x, size, first = line_features(texts)
    n = np.diff(np.append(first, len(x)))
    # chains of bounded length for the gradient; their features still see the neighbours on both sides
    chains = np.concatenate([np.arange(a, a + k, CHAIN) for a, k in zip(first.tolist(), n.tolist(), strict=True)])
    doc_y = np.repeat(y, n)
    balance = np.where(y == 1, 0.5 / (y == 1).mean(), 0.5 / (y == 0).mean())
    weight = np.repeat(balance / n, n) * len(y)
    line_y = doc_y.copy()
    crf = LineCRF()
    for _ in range(passes):
        crf.fit(x, chains, line_y, weight)
        good = crf.good(x @ crf.weights, first)
        worst = np.repeat(np.minimum.reduceat(good, first), n)
        line_y = np.where(doc_y == 1, 1, ((good > 0.5) & (good > worst)).astype(int))
    model = QualityModel(crf, 1, 0)
    good = crf.good(x @ crf.weights, first)
    mean = np.add.reduceat(good * size, first) / np.add.reduceat(size, first)
    # one-variable logistic fit by Newton steps, on the sample's balanced classes, with a small ridge
    a, b = 4.0, -2.0
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(a * mean + b, -30, 30)))
        w = balance * p * (1 - p) + 1e-9
        g = np.array([(balance * (y - p) * mean).sum() - 0.05 * a, (balance * (y - p)).sum()])
        h = np.array([[(w * mean * mean).sum() + 0.05, (w * mean).sum()], [(w * mean).sum(), w.sum() + 1e-6]])
        step = np.linalg.solve(h, g)
        a, b = a + step[0], b + step[1]
        if np.abs(step).max() < 1e-9:
            break
    model.scale, model.shift = float(a), float(b)
    return model


def held_out(doc_id):
    """One fold of five, by crc32 of the id as text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % _FOLDS == _HELD


def fit(docs: DataFrame, labels: DataFrame, sample: int = 2000, sample_bytes: int = 8 << 20, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> QualityModel:
    """Fit on labelled documents of the four learning folds: at most ``sample`` of each class, of at most ``sample_bytes`` together."""
    rows = pick(docs, doc_id=id_col, text=text_col).where(~held_out(F.col("doc_id")))
    known = pick(labels, doc_id=id_col, label=label_col).where(F.col("label").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg(F.min("label").cast("int").alias("label"))
    order = F.md5(F.col("doc_id").cast("string").cast("binary"))
    totals = {r.label: r.n for r in known.groupBy("label").agg(F.count("*").alias("n")).collect()}
    chosen = None
    for value in (0, 1):
        # ids are drawn from the labels alone: a share of the hash range first, so that sorting touches a bounded number of rows
        share = min(1.0, 4.0 * sample / max(totals.get(value, 0), 1))
        inside = F.conv(F.substring(order, 1, 8), 16, 10).cast("long") <= int(share * 0xFFFFFFFF)
        some = known.where((F.col("label") == value) & inside).orderBy(order).limit(sample).select("doc_id", "label")
        chosen = some if chosen is None else chosen.unionAll(some)
    size = F.coalesce(F.octet_length("text"), F.lit(0))
    # an id may have many rows: one of each text, the smallest texts of an id first, and never more than ``sample`` rows a class
    found = rows.select("doc_id", size.alias("size"), F.xxhash64("text").alias("mark")).join(F.broadcast(chosen), "doc_id").distinct()
    place = W.Window.partitionBy("label").orderBy(order, "size", "mark")
    listed = sorted(found.withColumn("at", F.row_number().over(place)).where(F.col("at") <= sample).collect(), key=lambda r: r.at)
    take, free = set(), {0: sample_bytes, 1: sample_bytes}
    for r in listed:
        if r.size <= free[r.label]:
            free[r.label] -= r.size
            take.add((r.doc_id, r.mark))
    for value in (0, 1):
        own = [r for r in listed if r.label == value]
        if own and free[value] == sample_bytes and not any((r.doc_id, r.mark) in take for r in own):
            r = min(own, key=lambda r: r.size)
            take.add((r.doc_id, r.mark))
    if not take:
        return train([], [])
    wanted = docs.sparkSession.createDataFrame([(i, m) for i, m in sorted(take)], "doc_id bigint, mark bigint")
    label = {r.doc_id: r.label for r in listed}
    got = rows.withColumn("mark", F.xxhash64("text")).join(F.broadcast(wanted), ["doc_id", "mark"]).select("doc_id", F.col("text").cast("binary").alias("text")).distinct().collect()
    pairs = sorted((label[r.doc_id], r.doc_id, bytes(r.text or b"")) for r in got)
    return train([t for _, _, t in pairs], [y for y, _, _ in pairs])


_SCORE = pa.schema([("doc_id", pa.int64()), ("score", pa.float64()), ("n_lines", pa.int64())])


def _scorer(model: QualityModel):
    def run(it):
        put = arrow_rows(_SCORE)
        for batch in slices(it, limit=2 * _PIECE):
            score, lines = model.score([t or b"" for t in batch.column("text").to_pylist()])
            for row in zip(batch.column("doc_id").to_pylist(), score.tolist(), lines.tolist(), strict=True):
                yield from put(row)
        yield from put(None)

    return run


def score(docs: DataFrame, model: QualityModel, threshold: float = 0.3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, held_out, score, predicted, n_lines."""
    rows = pick(docs, doc_id=id_col, text=text_col).withColumn("text", F.col("text").cast("binary"))
    out = rows.mapInArrow(_scorer(model), "doc_id bigint, score double, n_lines bigint")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"), "n_lines")


def keep_good(docs: DataFrame, model: QualityModel, threshold: float = 0.3, text_col: str = "text") -> DataFrame:
    """The documents the model does not reject; all columns, no join."""
    schema = docs.schema

    def run(it):
        for batch in slices(it, limit=2 * _PIECE):
            texts = [text_bytes(t) for t in batch.column(text_col).to_pylist()]
            if texts:
                yield batch.filter(pa.array(model.score(texts)[0] >= threshold))

    return docs.mapInArrow(run, schema)
