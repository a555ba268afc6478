"""Windows that repeat across documents: how operators 1 and 7 bring together the windows that their methods compare.

A window of ``width`` tokens of a document is a *copy* if the same tokens also start in a document with a smaller id.  What a token is and how
windows are compared is the operator's business (its ``unit``); this module only decides which windows can be left out and who meets whom:

1. *Survey.* Documents are dealt into blocks by id.  In each block, neighbouring windows that share their smallest k-gram
   form a run; equal windows have equal smallest k-grams.  A block sends each of its k-grams once.
2. *Prune.* A k-gram that lies in one document only can hold no copies; its windows go.  Nothing else is decided here.
3. *Compare in the block.* The unit orders the windows that are left, k-gram by k-gram, and finds those that a smaller document of the block has.
4. *Compare across blocks.* The first owners of the block's windows are sent with their tokens to the part of their k-gram, where the
   unit compares them in the same way.
5. *Finish.* Ranges of copies return to their block and are removed from the texts.

Skew: a block sends a window once, whatever its number of copies.  A k-gram with more than ``HOT`` different surroundings is split by window.
A k-gram that more than ``WIDE`` blocks hold first meets in up to ``SPREAD`` groups of blocks; what is left of each meets once more.
Size: a block has 4 MiB, more for inputs over some 30 GB (``block_size``), so that a message from a block to a part holds
some dozens of k-grams; there are never more messages than k-grams.  Recovery: every step is a deterministic function of its shuffle input (blocks and rows
are sorted before use).
"""

from __future__ import annotations

import struct
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, give_back, input_bytes, pick, placement, shuffle_width, slices
from .rolling import covered, prefix_sums, sliding_min, slice_hash, window_hash

U64 = np.uint64
HOT = 64
WIDE = 1024
SPREAD = 64
SLICES = 16
NULL_ID = np.iinfo(np.int64).min
_GRAMS = 1 << 48
_STEP = 1 << 17  # window starts handled at once
_CHUNK = 1 << 17  # windows handled at once


def _zstd():
    import zstandard

    return zstandard


def pack(*arrays: np.ndarray, level: int = 1) -> bytes:
    """Arrays as one compressed value; bytes of equal weight stand together, sorted integers are stored as differences."""
    out = [struct.pack("<B", len(arrays))]
    for a in arrays:
        a = np.ascontiguousarray(a)
        code = a.dtype.str.encode().ljust(4)
        rising = a.dtype.kind in "iu" and a.dtype.itemsize > 1 and len(a) > 1 and bool(np.all(a[1:] >= a[:-1]))
        if rising:
            a = np.concatenate([a[:1], np.diff(a)]).astype(a.dtype)
        body = a.view(np.uint8).reshape(-1, a.dtype.itemsize).T.tobytes() if len(a) else b""
        out.append(code + struct.pack("<BQ", rising, len(a)) + body)
    return _zstd().ZstdCompressor(level=level).compress(b"".join(out))


def unpack(data: bytes) -> list[np.ndarray]:
    raw = _zstd().ZstdDecompressor().decompress(data)
    at, out = 1, []
    for _ in range(raw[0]):
        dtype = np.dtype(raw[at : at + 4].decode().strip())
        rising, n = struct.unpack_from("<BQ", raw, at + 4)
        at += 13
        size = n * dtype.itemsize
        a = np.frombuffer(raw, np.uint8, size, at).reshape(dtype.itemsize, n).T.copy().view(dtype).ravel() if n else np.zeros(0, dtype)
        at += size
        out.append(np.cumsum(a, dtype=dtype) if rising else a)
    return out


def heads(*keys: np.ndarray) -> np.ndarray:
    """True where a new group of sorted keys begins."""
    new = np.ones(len(keys[0]), dtype=bool)
    if len(new) > 1:
        new[1:] = keys[0][1:] != keys[0][:-1]
        for k in keys[1:]:
            new[1:] |= k[1:] != k[:-1]
    return new


def ranges(begin: np.ndarray, size: np.ndarray) -> np.ndarray:
    """begin[0], begin[0]+1, ... (size[0] numbers), begin[1], ... in a row."""
    return np.repeat(begin - np.cumsum(size) + size, size) + np.arange(int(size.sum()))


def load(payloads: list[bytes]) -> tuple[np.ndarray, list[bytes]]:
    """Ids and texts of a block, in one order whatever the order of its payloads."""
    ids, texts = [], []
    for p in payloads:
        own, lengths, raw = unpack(p)
        cut = np.concatenate([[0], np.cumsum(lengths)])
        data = raw.tobytes()
        ids += own.tolist()
        texts += [data[a:b] for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
    order = sorted(range(len(ids)), key=lambda i: (ids[i], texts[i]))
    return np.array([ids[i] for i in order], dtype=np.int64), [texts[i] for i in order]


def joined(texts: list[bytes]) -> tuple[bytes, np.ndarray, np.ndarray]:
    """(all texts with a line feed between, first byte of each, end of each)."""
    size = np.fromiter((len(t) for t in texts), dtype=np.int64, count=len(texts))
    stop = np.cumsum(size + 1) - 1
    return b"\n".join(texts), stop - size, stop


class Block:
    """A block's tokens and its runs, sorted by k-gram. Rebuilt identically wherever it is needed."""

    def __init__(self, payloads: list[bytes], unit, k: int):
        self.unit, self.width = unit, unit.width
        self.ids, texts = load(payloads)
        self.tokens = unit.read(*joined(texts))
        del texts
        parts = [p for p in self._runs(k) if len(p[0])]
        at, n, key = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, U64))
        order = np.lexsort((at, key))
        self.at, self.n, self.key = at[order], n[order], key[order]
        self.doc = np.searchsorted(self.tokens.first, self.at, side="right") - 1
        self.owner = self.ids[self.doc] if len(self.at) else np.zeros(0, dtype=np.int64)
        gram = self.key >> U64(16)
        new = heads(gram) if len(gram) else np.zeros(0, dtype=bool)
        self.gram_of = np.cumsum(new) - 1  # of each run
        begin = np.flatnonzero(new)
        self.gram = gram[begin]
        if len(begin):
            self.plural = np.minimum.reduceat(self.owner, begin) < np.maximum.reduceat(self.owner, begin)
            self.kinds = np.add.reduceat(heads(self.key).astype(np.int64), begin)
            self.sign = (self.key[begin] & U64(0xFFFF)).astype(np.uint16)
        else:
            self.plural, self.kinds, self.sign = np.zeros(0, dtype=bool), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.uint16)

    def _runs(self, k: int):
        """(first window start, number of starts, k-gram << 16 | 16 bits of the surroundings) in slices of bounded size."""
        width, tokens = self.width, self.tokens
        last = tokens.stop - width + 1  # end of the window starts of each document
        docs = np.flatnonzero(last > tokens.first)
        lo, hi = tokens.first[docs], last[docs]
        top = int(hi[-1]) if len(hi) else 0
        for a in range(0, top, _STEP):
            b = min(a + _STEP, top)
            x, y = np.searchsorted(hi, a, side="right"), np.searchsorted(lo, b)
            if x >= y:
                continue
            delta = np.zeros(b - a + 1, dtype=np.int32)
            np.add.at(delta, np.maximum(lo[x:y], a) - a, 1)
            np.add.at(delta, np.minimum(hi[x:y], b) - a, -1)
            ok = np.cumsum(delta[:-1]) > 0
            sums = prefix_sums(tokens.values(a, b + width - 1))
            low = sliding_min(window_hash(sums, k), width - k + 1)
            change = np.empty(b - a, dtype=bool)
            change[0] = True
            np.not_equal(low[1:], low[:-1], out=change[1:])
            change[1:] |= ok[1:] != ok[:-1]
            change[lo[x:y][lo[x:y] > a] - a] = True
            start = np.flatnonzero(change)
            stop = np.append(start[1:], b - a)
            use = ok[start]
            start, stop = start[use], stop[use]
            around = slice_hash(sums, start, stop + width - 1, 0x51ED270B) & U64(0xFFFF)
            # the low 48 bits: a smallest value's high bits are mostly zero, and would crowd the first parts
            yield start + a, stop - start, (low[start] << U64(16)) | around


def part_of(gram: np.ndarray, parts: int) -> np.ndarray:
    """Parts by range of 48-bit values: sorted k-grams lie in sorted parts."""
    return ((gram >> U64(16)) * U64(parts) >> U64(32)).astype(np.int64)


def stretches(sorted_part: np.ndarray):
    """(value, first, stop) of each stretch of equal values."""
    if not len(sorted_part):
        return iter(())
    at = np.flatnonzero(heads(sorted_part))
    return zip(sorted_part[at].tolist(), at.tolist(), np.append(at[1:], len(sorted_part)).tolist(), strict=True)


_BLOCK = "block bigint, payload binary"
_SENT = "spot bigint, block bigint, kind int, target bigint, payload binary"
_BACK = "block bigint, target bigint, payload binary"
_SENT_PA = pa.schema([("spot", pa.int64()), ("block", pa.int64()), ("kind", pa.int32()), ("target", pa.int64()), ("payload", pa.binary())])
_BACK_PA = pa.schema([("block", pa.int64()), ("target", pa.int64()), ("payload", pa.binary())])
ITEMS, RANGES, SPREAD_ITEMS = 0, 1, 2
CANDIDATE, BY_WINDOW, BY_GROUP = 1, 2, 4


def _deal(blocks: int):
    keys = placement(blocks)

    def run(it):
        put = arrow_rows(pa.schema([("block", pa.int64()), ("payload", pa.binary())]))
        held: dict[int, list] = defaultdict(list)
        size = 0

        def flush():
            nonlocal size
            for b, rows in sorted(held.items()):
                data = pack(np.array([r[0] for r in rows], dtype=np.int64), np.array([len(r[1]) for r in rows], dtype=np.int64), np.frombuffer(b"".join(r[1] for r in rows), dtype=np.uint8))
                yield from put((int(keys[b]), data), len(data))
            held.clear()
            size = 0

        for batch in slices(it):
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                own = NULL_ID if doc_id is None else doc_id
                held[(own * 0x9E3779B97F4A7C15 & (1 << 64) - 1) * blocks >> 64].append((own, text or b""))
                size += len(text or b"") + 32
                if size > 32 << 20:
                    yield from flush()
        yield from flush()
        yield from put(None)

    return run


def _survey(unit, k: int, parts: int):
    keys = placement(parts)

    def run(it):
        put = arrow_rows(_SENT_PA)
        held: dict[int, list[bytes]] = defaultdict(list)
        for batch in it:
            for b, p in zip(batch.column("block").to_pylist(), batch.column("payload"), strict=True):
                held[b].append(p.as_py())
        while held:
            number, payloads = held.popitem()
            block = Block(payloads, unit, k)
            for p, a, b in stretches(part_of(block.gram, parts)):
                meta = np.minimum(block.kinds[a:b], 127).astype(np.uint8) | block.plural[a:b].astype(np.uint8) << 7
                data = pack((block.gram[a:b] >> U64(32)).astype(np.uint16), block.gram[a:b].astype(np.uint32), block.sign[a:b].astype(np.uint8), meta)
                yield from put((int(keys[p]), number, ITEMS, p, data), len(data) + 48)
        yield from put(None)
        give_back()

    return run


def _groups(it):
    """Rows of a partition by (kind, target); blocks in order, so that a repeated task sees the same input."""
    held: dict[tuple, list] = defaultdict(list)
    for batch in it:
        for block, kind, target, payload in zip(*(batch.column(c).to_pylist() for c in ("block", "kind", "target", "payload")), strict=True):
            held[kind, target].append((block, payload))
    for key in sorted(held):
        yield *key, sorted(held.pop(key))


def _prune(it, hot: int, wide: int):
    """For each k-gram of each block: 0 if only one document has it, else CANDIDATE and how its windows are to travel."""
    put = arrow_rows(_BACK_PA)
    for _, target, rows in _groups(it):
        cols = [unpack(r[1]) for r in rows]
        n = [len(c[0]) for c in cols]
        gram = np.concatenate([(c[0].astype(U64) << U64(32)) | c[1].astype(U64) for c in cols])
        sign, meta = np.concatenate([c[2] for c in cols]), np.concatenate([c[3] for c in cols])
        del cols
        order = np.lexsort((sign, gram))
        g, s, m = gram[order], sign[order], meta[order]
        at = np.flatnonzero(heads(g))
        held = np.diff(np.append(at, len(g)))
        several = (held > 1) | np.logical_or.reduceat(m >= 128, at)
        kinds = np.maximum(np.add.reduceat(heads(g, s).astype(np.int64), at), np.maximum.reduceat(m & 127, at))
        how = several * (CANDIDATE + BY_WINDOW * (kinds > hot) + BY_GROUP * (held > wide))
        code = np.empty(len(gram), dtype=np.uint8)
        code[order] = np.repeat(how, held)
        first = 0
        for (block, _), size in zip(rows, n, strict=True):
            own = code[first : first + size]
            first += size
            if own.any():
                data = pack(own)
                yield from put((block, target, data), len(data) + 48)
    yield from put(None)
    give_back()


def _chunks(group: np.ndarray, n: np.ndarray):
    """Index ranges of runs with about ``_CHUNK`` windows; a group (sorted) is never cut."""
    upto = np.concatenate([[0], np.cumsum(n)])
    begin = np.append(np.flatnonzero(heads(group)), len(group)) if len(group) else np.zeros(1, dtype=np.int64)
    a = 0
    while a < len(begin) - 1:
        b = max(int(np.searchsorted(upto[begin], upto[begin[a]] + _CHUNK, side="right")) - 1, a + 1)
        yield int(begin[a]), int(begin[b])
        a = b


def _expand(unit, k: int, parts: int):
    keys = placement(parts)

    def run(key, left: pa.Table, right: pa.Table) -> pa.Table:
        number = key[0].as_py()
        block = Block([p.as_py() for p in left.column("payload")], unit, k)
        code = np.zeros(len(block.gram), dtype=np.uint8)
        part = part_of(block.gram, parts)
        for p, data in zip(right.column("target").to_pylist(), right.column("payload"), strict=True):
            a, b = np.searchsorted(part, [p, p + 1])
            code[a:b] = unpack(data.as_py())[0]
        rows = []
        use = np.flatnonzero(code[block.gram_of] if len(block.gram_of) else block.gram_of)
        at, n, owner, gram, tokens = block.at[use], block.n[use], block.owner[use], block.gram_of[use], block.tokens
        unit.prepare(tokens, at, n, owner)
        copies, left = [], []
        for x, y in _chunks(gram, n):
            flags = unit.found(tokens, at[x:y], n[x:y], owner[x:y])
            place, run_of = ranges(at[x:y], n[x:y]), np.repeat(np.arange(x, y), n[x:y])
            fresh = np.ones(len(flags), dtype=bool)
            fresh[1:] = (run_of[1:] != run_of[:-1]) | (flags[1:] != flags[:-1])
            fresh |= ~flags & ((code[gram] & BY_WINDOW) > 0)[run_of]
            lo = np.flatnonzero(fresh)
            first, size, is_copy = place[lo], np.diff(np.append(lo, len(flags))), flags[lo]
            copies.append((first[is_copy], size[is_copy]))
            left.append((first[~is_copy], size[~is_copy], gram[run_of[lo[~is_copy]]]))
        if copies:
            first, size = (np.concatenate(c) for c in zip(*copies, strict=True))
            if len(first):
                order = np.argsort(first)
                first, size = first[order], size[order]
                doc = np.searchsorted(tokens.first, first, side="right") - 1
                new = np.ones(len(first), dtype=bool)
                new[1:] = (first[1:] != first[:-1] + size[:-1]) | (doc[1:] != doc[:-1])
                at_doc, lo = doc[new], first[new] - tokens.first[doc[new]]
                rows.append((int(keys[number % parts]), number, RANGES, 0, pack(at_doc, lo, lo + np.add.reduceat(size, np.flatnonzero(new)) - 1)))
        # what is left goes on: pieces of runs between copies, or single windows
        first, size, of = (np.concatenate(c) for c in zip(*left, strict=True)) if left else [np.zeros(0, dtype=np.int64)] * 3
        if len(first):
            how, key48 = code[of], block.gram[of]
            alone = (how & BY_WINDOW) > 0
            if alone.any():
                key48[alone] = unit.window_keys(tokens, first[alone])
            to = part_of(key48, parts)
            wide = (how & BY_GROUP) > 0
            slot = (key48 % U64(SLICES)).astype(np.uint8)
            order = np.lexsort((first, to, wide))
            first, size, to, wide, slot = first[order], size[order], to[order], wide[order], slot[order]
            for target, a, b in stretches(to * 2 + wide):
                target >>= 1
                kind, spot = (SPREAD_ITEMS, (target * SPREAD + number % SPREAD) * 0x9E3779B1 % parts) if wide[a] else (ITEMS, target)
                doc = np.searchsorted(tokens.first, first[a:b], side="right") - 1
                rows.append((int(keys[spot]), number, kind, target, pack(block.ids[doc], doc, first[a:b] - tokens.first[doc], size[a:b].astype(np.uint32), slot[a:b], unit.content(tokens, first[a:b], size[a:b]), level=3)))
        del block
        give_back()
        return pa.Table.from_arrays([pa.array([r[i] for r in rows], type=f.type) for i, f in enumerate(_SENT_PA)], schema=_SENT_PA)

    return run


def _resolve(unit, parts: int, last: bool):
    keys = placement(parts)

    def run(it):
        put = arrow_rows(_BACK_PA if last else _SENT_PA)
        send = (lambda block, data: put((block, 0, data), len(data) + 48)) if last else (lambda block, data: put((int(keys[block % parts]), block, RANGES, 0, data), len(data) + 48))
        for kind, target, rows in _groups(it):
            if kind == RANGES:
                for block, payload in rows:
                    yield from send(block, payload)
                continue
            work = [unpack(payload) for _, payload in rows]
            ids, doc, start, n, slot = (np.concatenate([w[i] for w in work]) for i in range(5))
            n = n.astype(np.int64)
            number = np.repeat(np.arange(len(work)), [len(w[0]) for w in work])
            tokens = unit.received([w[5] for w in work], n)
            del work
            order = np.argsort(slot, kind="stable")
            spans, fresh = [], np.zeros(len(n), dtype=bool)  # fresh: runs with a window that no smaller document here has
            for x, y in _chunks(slot[order], n[order]):
                some = order[x:y]
                unit.settle(tokens, ranges(tokens.first[some], n[some] + unit.width - 1))
                flags = unit.copies(tokens, tokens.first[some], n[some], ids[some])
                place, run_of = ranges(start[some], n[some]), np.repeat(some, n[some])
                fresh[some] = np.logical_or.reduceat(~flags, np.cumsum(n[some]) - n[some])
                turn = np.ones(len(flags), dtype=bool)
                turn[1:] = (run_of[1:] != run_of[:-1]) | (flags[1:] != flags[:-1])
                lo = np.flatnonzero(turn)
                size = np.diff(np.append(lo, len(flags)))
                lo, size = lo[flags[lo]], size[flags[lo]]
                spans.append((number[run_of[lo]], doc[run_of[lo]], place[lo], place[lo] + size - 1))
            which, doc_of, lo, hi = (np.concatenate(c) for c in zip(*spans, strict=True))
            order = np.lexsort((lo, doc_of, which))
            which, doc_of, lo, hi = which[order], doc_of[order], lo[order], hi[order]
            for w, a, b in stretches(which):
                yield from send(rows[w][0], pack(doc_of[a:b], lo[a:b], hi[a:b]))
            if kind == SPREAD_ITEMS:
                for w, (block, _) in enumerate(rows):
                    a, b = np.searchsorted(number, [w, w + 1])
                    runs = np.flatnonzero(fresh[a:b]) + a
                    if len(runs):
                        data = pack(ids[runs], doc[runs], start[runs], n[runs], slot[runs], unit.content(tokens, tokens.first[runs], n[runs]))
                        yield from put((int(keys[target]), block, ITEMS, target, data), len(data) + 48)
            del tokens
        yield from put(None)
        give_back()

    return run


_OUT = "doc_id bigint, n_tokens bigint, n_removed bigint, spans array<struct<start:bigint,stop:bigint>>, kept binary"
_OUT_PA = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_removed", pa.int64()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))), ("kept", pa.binary())])


def _finish(unit):
    def run(key, left: pa.Table, right: pa.Table) -> pa.Table:
        ids, texts = load([p.as_py() for p in left.column("payload")])
        got = [unpack(p.as_py()) for p in right.column("payload")]
        doc, lo, hi = (np.concatenate(x) for x in zip(*got, strict=True)) if got else [np.zeros(0, dtype=np.int64)] * 3
        order = np.argsort(doc, kind="stable")
        doc, lo, hi = doc[order], lo[order], hi[order]
        edge = np.searchsorted(doc, np.arange(len(texts) + 1))
        columns: list[list] = [[], [], [], [], []]
        for i, text in enumerate(texts):
            own = slice(edge[i], edge[i + 1])
            n, mask, kept = unit.rest(text, lambda n, own=own: covered(n, lo[own], hi[own], unit.width) if own.start < own.stop else None)
            spans = []
            if mask is not None:
                turn = np.flatnonzero(np.diff(np.concatenate([[0], mask.astype(np.int8), [0]])))
                spans = [{"start": x, "stop": y} for x, y in turn.reshape(-1, 2).tolist()]
            doc_id = int(ids[i])
            for c, v in zip(columns, (None if doc_id == NULL_ID else doc_id, n, 0 if mask is None else int(mask.sum()), spans, kept), strict=True):
                c.append(v)
        return pa.Table.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, _OUT_PA, strict=True)], schema=_OUT_PA)

    return run


def block_size(total: int) -> int:
    """Bytes of a block: 4 MiB, growing with the square root of inputs over some 30 GB (230 MB at 100 TB)."""
    return max(4 << 20, int((528 * total) ** 0.5))


def remove_repeats(docs: DataFrame, unit, k: int, id_col: str = "doc_id", text_col: str = "text", block_bytes: int | None = None, hot: int = HOT, wide: int = WIDE) -> DataFrame:
    """Per document: doc_id, n_tokens, n_removed, spans (token offsets that went), kept (the rest)."""
    if not 0 < k <= unit.width:
        raise ValueError("k must be between 1 and the width")
    rows = pick(docs, doc_id=id_col, text=text_col).withColumn("text", F.col("text").cast("binary"))
    size = block_bytes or block_size(input_bytes(rows))
    blocks, parts = shuffle_width(rows, size), shuffle_width(rows, 2 * size)
    dealt = rows.mapInArrow(_deal(blocks), _BLOCK).repartition(blocks, "block")
    grams = dealt.mapInArrow(_survey(unit, k, parts), _SENT).repartition(parts, "spot")
    codes = grams.mapInArrow(lambda it: _prune(it, hot, wide), _BACK).repartition(blocks, "block")
    sent = dealt.groupBy("block").cogroup(codes.groupBy("block")).applyInArrow(_expand(unit, k, parts), _SENT).repartition(parts, "spot")
    met = sent.mapInArrow(_resolve(unit, parts, last=False), _SENT).repartition(parts, "spot")
    found = met.mapInArrow(_resolve(unit, parts, last=True), _BACK).repartition(blocks, "block")
    return dealt.groupBy("block").cogroup(found.groupBy("block")).applyInArrow(_finish(unit), _OUT)
