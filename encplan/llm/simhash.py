"""SimHash near-duplicates with a Gray-order hierarchical index (operator 8).

Fingerprints at most ``distance`` bits apart are linked.  Distribution: with distance + 1 bit masks, two linked fingerprints agree on
one mask wholly, so each distinct fingerprint is sent once per mask, keyed by (mask, bits under it): the key is the top node of an index, a
bit pattern that all below share.  A top node with more than ``MOST`` fingerprints is split before anything is gathered: the bits
in which its members differ are dealt to distance + 1 finer masks, and so on; the bits that vary shrink by a third each time, so this ends.
In a partition each top node's fingerprints are sorted by Gray rank, and consecutive ones are grouped into nodes that hold only the bits
their children share beyond the parent's.  A search adds up differences on the way down and leaves a whole group as soon as
they exceed the distance.  Each task returns a spanning star of what it linked; stars are joined by ``components``.

Definitions: A-Z are lower-cased, words are runs without white space; fewer words than a shingle: the whole sequence is one
shingle; no words or null text: fingerprint zero, linked like any other; repeated rows share fingerprint and component; a null doc_id joins the
component of its fingerprint but never names it; empty input gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import anti_by_id, arrow_rows, pick, semi_by_id, shuffle_width, slices, stage
from .components import components

U64 = np.uint64
MOST = 512
FAN = 8
_NO_ID = np.iinfo(np.int64).max
_ASCII_LOWER = bytes(range(256)).lower()


def shingle_hashes(text: bytes, size: int = 3, seed: int = 42, piece: int = 1 << 16):
    """XXH64 of every shingle, repeats included, as uint64 arrays of bounded length."""
    from xxhash import xxh64_intdigest

    words = text.lower().split()
    if not words:
        return
    if len(words) <= size:
        yield np.array([xxh64_intdigest(b" ".join(words), seed)], dtype=U64)
        return
    for at in range(0, len(words) - size + 1, piece):
        some = words[at : at + piece + size - 1]
        line = b" ".join(some)
        lengths = np.fromiter(map(len, some), dtype=np.int64, count=len(some))
        stop = np.cumsum(lengths + 1) - 1
        start = (stop - lengths)[: len(some) - size + 1].tolist()
        yield np.array([xxh64_intdigest(line[a:b], seed) for a, b in zip(start, stop[size - 1 :].tolist(), strict=True)], dtype=U64)


def fingerprint(text: bytes, size: int = 3, seed: int = 42) -> int:
    """64-bit SimHash: a bit is 1 if more than half of the shingle hashes have it."""
    counts, n = np.zeros(64, dtype=np.int64), 0
    for hashes in shingle_hashes(text, size, seed):
        counts += np.unpackbits(hashes.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        n += len(hashes)
    bits = np.packbits((2 * counts > n).astype(np.uint8), bitorder="little")
    return int(bits.view("<u8")[0])


def gray_rank(x: np.ndarray) -> np.ndarray:
    """Position of each word in the reflected Gray order: neighbours in rank differ in one bit."""
    x = x.astype(U64, copy=True)
    for s in (1, 2, 4, 8, 16, 32):
        x ^= x >> U64(s)
    return x


class GrayIndex:
    """A forest over the groups of a partition; ``group`` must be sorted, one tree per group."""

    def __init__(self, group: np.ndarray, codes: np.ndarray, fan: int = FAN):
        order = np.lexsort((gray_rank(codes), group))
        self.order, self.codes, self.group = order, codes[order], group[order]
        owner, both, either = self.group, self.codes, self.codes
        # a level: (first child, end of children, bits all leaves below share, their values)
        self.levels = []
        while True:
            at = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
            size = np.diff(np.append(at, len(owner)))
            within = np.arange(len(owner)) - np.repeat(at, size)
            first = np.flatnonzero(within % fan == 0)
            both, either = np.bitwise_and.reduceat(both, first), np.bitwise_or.reduceat(either, first)
            mask = ~(both ^ either)
            self.levels.append((first, np.append(first[1:], len(owner)), mask, both & mask))
            owner = owner[first]
            if len(np.unique(owner)) == len(owner):
                break
        self.roots = owner  # group of each root

    def pairs(self, distance: int, block: int = 4096):
        """(i, j) positions in the caller's arrays, i before j, of codes in one group within the distance; in blocks of searches."""
        n = len(self.codes)
        root_of = np.searchsorted(self.roots, self.group)
        for at in range(0, n, block):
            query = np.arange(at, min(at + block, n))
            node = root_of[query]
            above = np.zeros(len(query), dtype=U64)
            far = np.zeros(len(query), dtype=np.int64)
            for first, end, mask, value in reversed(self.levels):
                own = mask[node] & ~above  # bits shared here and not yet counted above
                far = far + np.bitwise_count((self.codes[query] ^ value[node]) & own)
                near = far <= distance
                query, node, far, above = query[near], node[near], far[near], mask[node][near]
                count = end[node] - first[node]
                child = np.repeat(first[node] - np.concatenate([[0], np.cumsum(count)[:-1]]), count) + np.arange(count.sum())
                query, far, above, node = np.repeat(query, count), np.repeat(far, count), np.repeat(above, count), child
            far = far + np.bitwise_count((self.codes[query] ^ self.codes[node]) & ~above)
            hit = (far <= distance) & (query < node)
            yield self.order[query[hit]], self.order[node[hit]]


def merge(labels: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Union of label classes along pairs; a label is the smallest position of its class."""
    while True:
        la, lb = labels[a], labels[b]
        apart = la != lb
        if not apart.any():
            return labels
        a, b, la, lb = a[apart], b[apart], la[apart], lb[apart]
        low = np.minimum(la, lb)
        np.minimum.at(labels, la, low)
        np.minimum.at(labels, lb, low)
        while True:
            jump = labels[labels]
            if np.array_equal(jump, labels):
                break
            labels = jump


_PRINT = pa.schema([("doc_id", pa.int64()), ("code", pa.int64())])
_LINK = pa.schema([("u", pa.int64()), ("v", pa.int64())])


def _prints(size: int, seed: int):
    def run(it):
        put = arrow_rows(_PRINT)
        for batch in slices(it):
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                code = fingerprint(text or b"", size, seed)
                yield from put((doc_id, code - (1 << 64) if code >> 63 else code))
        yield from put(None)

    return run


def prints(docs: DataFrame, size: int = 3, seed: int = 42, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, code): the SimHash of each document as a signed bigint."""
    rows = pick(docs, doc_id=id_col, text=text_col).withColumn("text", F.col("text").cast("binary"))
    return rows.mapInArrow(_prints(size, seed), "doc_id bigint, code bigint")


def even_masks(parts: int, bits: int = (1 << 64) - 1) -> list[int]:
    """The set bits of ``bits`` dealt to ``parts`` masks in turn."""
    out = [0] * parts
    for n, b in enumerate(i for i in range(64) if bits >> i & 1):
        out[n % parts] |= 1 << b
    return out


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _refine(distance: int):
    """Rows of crowded top nodes, keyed anew by finer masks."""
    schema = pa.schema([("mask", pa.int64()), ("value", pa.int64()), ("code", pa.int64()), ("rep", pa.int64())])

    def run(it):
        known: dict[int, list[int]] = {}
        for batch in it:
            code = batch.column("code").to_numpy().view(U64)
            rep = batch.column("rep").to_numpy()
            vary = batch.column("vary").to_numpy().view(U64)
            for v in np.unique(vary).tolist():
                some = vary == v
                for part in known.setdefault(v, even_masks(distance + 1, v)):
                    mask = (~v & (1 << 64) - 1) | part
                    n = int(some.sum())
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(n, _signed(mask), dtype=np.int64)), pa.array((code[some] & U64(mask)).view(np.int64)), pa.array(code[some].view(np.int64)), pa.array(rep[some])], schema=schema)

    return run


def _link(distance: int):
    def run(it):
        cols = [[], [], [], []]
        for batch in it:
            for c, name in zip(cols, ("mask", "value", "code", "rep"), strict=True):
                c.append(batch.column(name).to_numpy())
        if not cols[0]:
            return
        mask, value, code, rep = (np.concatenate(c) for c in cols)
        order = np.lexsort((rep, value, mask))
        mask, value, code, rep = mask[order], value[order], code[order], rep[order]
        new = np.concatenate([[True], (mask[1:] != mask[:-1]) | (value[1:] != value[:-1])])
        size = np.diff(np.append(np.flatnonzero(new), len(new)))
        use = np.repeat(size > 1, size)
        if not use.any():
            return
        group, code, rep = (np.cumsum(new) - 1)[use], code[use].view(U64), rep[use]
        labels = np.arange(len(code))
        for a, b in GrayIndex(group, code).pairs(distance):
            labels = merge(labels, a, b)
        # sorted by rep inside a group: the smallest position has the smallest rep
        out = np.flatnonzero(labels != np.arange(len(labels)))
        for at in range(0, len(out), 100_000):
            some = out[at : at + 100_000]
            yield pa.RecordBatch.from_arrays([pa.array(rep[some]), pa.array(rep[labels[some]])], schema=_LINK)

    return run


def link(codes: DataFrame, distance: int = 2, most: int = MOST) -> DataFrame:
    """codes: distinct (code, rep). Spanning links (u, v) between the reps of codes within the distance."""
    spark = codes.sparkSession
    masks = F.array(*(F.lit(_signed(m)).cast("long") for m in even_masks(distance + 1)))
    rows = codes.select(F.explode(masks).alias("mask"), "code", "rep").select("mask", F.col("mask").bitwiseAND(F.col("code")).alias("value"), "code", "rep")
    width = shuffle_width(codes, 4 << 20)
    found, key = None, ["mask", "value"]
    while True:
        sizes = rows.groupBy(*key).agg(F.count("*").alias("n"), F.bit_and("code").alias("every"), F.bit_or("code").alias("some"))
        crowded = stage(sizes.where(F.col("n") > most).select(*key, F.col("some").bitwiseAND(F.bitwise_not("every")).alias("vary")), "crowded")
        none_left = crowded.isEmpty()
        calm = rows if none_left else rows.join(crowded.select(*key), key, "left_anti")
        # nodes with one fingerprint have nothing to link
        links = calm.select(*key, "code", "rep").repartition(width, *key).mapInArrow(_link(distance), "u bigint, v bigint")
        found = links if found is None else found.unionAll(links)
        if none_left:
            return found
        rows = stage(rows.join(crowded, key).select("code", "rep", "vary").mapInArrow(_refine(distance), "mask bigint, value bigint, code bigint, rep bigint").distinct(), "refined")


def near_components(docs: DataFrame, size: int = 3, distance: int = 2, seed: int = 42, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, code, component_id."""
    own = stage(prints(docs, size, seed, id_col, text_col), "prints")
    codes = stage(own.groupBy("code").agg(F.min(F.coalesce("doc_id", F.lit(_NO_ID))).alias("rep")), "codes")
    roots = components(link(codes, distance))
    named = codes.join(roots, codes.rep == roots.node, "left").select("code", F.coalesce("root", "rep").alias("component"))
    return own.join(named, "code", "left").select("doc_id", "code", F.when(F.col("component") != _NO_ID, F.col("component")).alias("component_id"))


def hex_code(code):
    """16 lower-case hex digits of a signed bigint column."""
    return F.lpad(F.lower(F.hex(code)), 16, "0")


# ---- near copies by similarity: candidates by wide SimHash in bands, doubtful pairs verified on their shingle sets ----

FIRST_WORDS, SECOND_WORDS, BANDS, BAND_BITS = 4, 32, 64, 12
STRIDES = (41, 97, 151, 203, 115, 59, 171, 13)  # odd: every bit is used before one is used again; a pass over the bits each
SHINGLE_KEY = 1 << 62  # keys from here on are shingles, smaller ones bands, negative ones cells of crowded bands
SHORT, SHORT_SLACK = 64, 0.15  # the estimate of small sets is biased: more room, and never sure
DOUBT = 0.12  # six standard errors of the second estimate
_WIDE = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("code", pa.binary()), ("prefix", pa.binary())])
_SET = pa.schema([("rep", pa.int64()), ("n", pa.int64()), ("shingles", pa.list_(pa.int64()))])
_FOUND = pa.schema([("u", pa.int64()), ("v", pa.int64()), ("sure", pa.bool_()), ("n", pa.int64()), ("code", pa.binary())])
_KEYED = pa.schema([("key", pa.int64()), ("rep", pa.int64()), ("n", pa.int64()), ("code", pa.binary())])
_CAND = pa.schema([("key", pa.int64()), ("rep", pa.int64())])


def shingle_set(text: bytes, size: int = 5) -> np.ndarray:
    """Sorted hashes of the distinct shingles."""
    parts = list(shingle_hashes(text, size))
    return np.unique(np.concatenate(parts)) if parts else np.zeros(0, dtype=U64)


def prefix(hashes: np.ndarray, least: float) -> np.ndarray:
    """The smallest hashes of a set: two sets with a similarity of ``least`` share at least ``least`` of the larger one, so also one of these."""
    return hashes[: len(hashes) - int(np.ceil(least * len(hashes) - 1e-9)) + 1]


def wide_fingerprint(hashes: np.ndarray, words: int) -> bytes:
    """SimHash of 64 * ``words`` bits over a set of shingle hashes."""
    from .rolling import mix

    out = np.zeros(words, dtype="<u8")
    for w in range(words):
        counts = np.zeros(64, dtype=np.int64)
        for at in range(0, len(hashes), 1 << 16):
            h = mix(hashes[at : at + (1 << 16)], 0x9E3779B97F4A7C15 * (w + 1))
            counts += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        out[w] = np.packbits((2 * counts > len(hashes)).astype(np.uint8), bitorder="little").view("<u8")[0]
    return out.tobytes()


def _wide(words: int, size: int, least: float):
    def run(it):
        put = arrow_rows(_WIDE)
        for batch in slices(it):
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                hashes = shingle_set(text or b"", size)
                code = wide_fingerprint(hashes, words)
                short = prefix(hashes, least).astype("<u8").tobytes() if words == FIRST_WORDS else b""
                yield from put((doc_id, len(hashes), code, short), len(code) + len(short) + 32)
        yield from put(None)

    return run


def _sets(size: int):
    def run(it):
        put = arrow_rows(_SET)
        for batch in slices(it):
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                hashes = shingle_set(text or b"", size)
                yield from put((doc_id, len(hashes), hashes.view(np.int64)), 8 * len(hashes) + 32)
        yield from put(None)

    return run


def band_values(code: list[bytes], bands: int, bits: int) -> np.ndarray:
    """(rows, bands): the bits of each band, from the first words of the codes."""
    planes = np.unpackbits(np.frombuffer(b"".join(c[: 8 * FIRST_WORDS] for c in code), dtype=np.uint8).reshape(len(code), -1), axis=1, bitorder="little")
    turn = np.arange(bands * bits)
    at = turn * np.take(STRIDES, turn // planes.shape[1], mode="wrap") % planes.shape[1]
    return (planes[:, at].reshape(len(code), bands, bits).astype(np.int64) << np.arange(bits)).sum(axis=2)


def _bands(bands: int, bits: int):
    """One row per band: the band's number and its bits are the shared pattern of a top node. Each set also gets a row for each shingle of
    its prefix: there meet the pairs that no band brings together, without loss."""

    def run(it):
        for batch in slices(it, 4096):
            rep, n, code = batch.column("rep"), batch.column("n"), batch.column("code")
            value = band_values(code.to_pylist(), bands, bits)
            for b in range(bands):
                yield pa.RecordBatch.from_arrays([pa.array((b << bits) + value[:, b]), rep, n, code], schema=_KEYED)
            short = [np.frombuffer(x, dtype="<u8") for x in batch.column("prefix").to_pylist()]
            row = np.repeat(np.arange(batch.num_rows), [len(x) for x in short])
            if len(row):
                key = np.concatenate(short) >> U64(2) | U64(SHINGLE_KEY)  # band keys are smaller
                yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), rep.take(row), n.take(row), code.take(row)], schema=_KEYED)

    return run


def similarity(bits_apart: np.ndarray, width: int, n_a: np.ndarray, n_b: np.ndarray) -> np.ndarray:
    """Jaccard similarity of two sets, estimated from their SimHash distance and sizes."""
    cosine = np.maximum(np.cos(np.pi * bits_apart / width), 0.0)
    shared = np.minimum(cosine * np.sqrt(n_a * n_b), np.minimum(n_a, n_b))
    return shared / np.maximum(n_a + n_b - shared, 1e-9)


def _groups(it, names):
    cols = [[] for _ in names]
    for batch in it:
        for c, name in zip(cols, names, strict=True):
            c.append(batch.column(name).to_numpy(zero_copy_only=False))
    if not cols[0]:
        return
    cols = [np.concatenate(c) for c in cols]
    order = np.lexsort((cols[1], cols[0]))
    cols = [c[order] for c in cols]
    new = np.flatnonzero(np.concatenate([[True], cols[0][1:] != cols[0][:-1]]))
    for a, b in zip(new.tolist(), np.append(new[1:], len(cols[0])).tolist(), strict=True):
        if b - a > 1:
            yield [c[a:b] for c in cols]


def _close_pairs(n: np.ndarray, code: np.ndarray, least: float, slack: float, block: int = 256):
    """Positions (i, j), i before j, whose sizes allow a similarity of ``least`` and whose estimate comes within ``slack`` of it (more for small
    sets), and whether it is as far above; in blocks of rows."""
    words = np.frombuffer(b"".join(code.tolist()), dtype="<u8").reshape(len(code), -1)
    for at in range(0, len(words), block):
        mine = words[at : at + block]
        for other in range(at, len(words), 4096):
            rest = words[other : other + 4096]
            apart = np.zeros((len(mine), len(rest)), dtype=np.int64)
            for w in range(words.shape[1]):
                apart += np.bitwise_count(mine[:, w, None] ^ rest[None, :, w])
            a, b = n[at : at + block, None].astype(float), n[None, other : other + 4096].astype(float)
            guess, low, high = similarity(apart, 64 * words.shape[1], a, b), np.minimum(a, b), np.maximum(a, b)
            near = (guess >= least - slack - SHORT_SLACK * (low < SHORT)) & (low >= least * high - 1e-6)
            i, j = np.nonzero(near)
            sure = (guess[i, j] >= least + slack) & (low[i, j] >= SHORT)
            i, j = i + at, j + other
            yield i[i < j], j[i < j], sure[i < j]


def _without_band(code: np.ndarray, i: np.ndarray, j: np.ndarray, bands: int, bits: int) -> np.ndarray:
    """Which pairs share no band: only these are looked at in shingle nodes."""
    if not len(i):
        return np.zeros(0, dtype=bool)
    at, place = np.unique(np.concatenate([i, j]), return_inverse=True)
    value = band_values(code[at].tolist(), bands, bits)
    out = np.zeros(len(i), dtype=bool)
    for a in range(0, len(i), 1 << 14):
        x, y = place[: len(i)][a : a + (1 << 14)], place[len(i) :][a : a + (1 << 14)]
        out[a : a + (1 << 14)] = ~(value[x] == value[y]).any(axis=1)
    return out


def _with_mates(least: float, slack: float, bands: int, bits: int):
    def run(it):
        put = arrow_rows(_CAND)
        for key, rep, n, code in _groups(it, ("key", "rep", "n", "code")):
            mate = np.zeros(len(rep), dtype=bool)
            for i, j, _ in _close_pairs(n, code, least, slack):
                if key[0] >= SHINGLE_KEY:
                    alone = _without_band(code, i, j, bands, bits)
                    i, j = i[alone], j[alone]
                mate[i] = mate[j] = True
            for r in rep[mate].tolist():
                yield from put((int(key[0]), r))
        yield from put(None)

    return run


def _near(least: float, bands: int, bits: int):
    """Stars of the pairs that are surely alike, and the members (u: node, v: rep) of doubtful pairs that no sure ones connect. A pair is
    looked at in the first band it shares, so that its sets travel once; in cells always, in shingle nodes if it shares no band."""

    def run(it):
        put = arrow_rows(_FOUND)
        for key, rep, n, code in _groups(it, ("key", "rep", "n", "code")):
            labels, doubtful = np.arange(len(rep)), []
            for i, j, sure in _close_pairs(n, code, least, DOUBT):
                if key[0] >= SHINGLE_KEY:
                    alone = _without_band(code, i, j, bands, bits)
                    i, j, sure = i[alone], j[alone], sure[alone]
                labels = merge(labels, i[sure], j[sure])
                doubtful.append((i[~sure], j[~sure]))
            for i in np.flatnonzero(labels != np.arange(len(rep))).tolist():
                yield from put((int(rep[i]), int(rep[labels[i]]), True, None, None))
            value = band_values(code.tolist(), bands, bits) if 0 <= key[0] < bands << bits else None
            member = np.zeros(len(rep), dtype=bool)
            for i, j in doubtful:
                apart = labels[i] != labels[j]
                i, j = i[apart], j[apart]
                for at in range(0, len(i), 1 << 16):
                    x, y = i[at : at + (1 << 16)], j[at : at + (1 << 16)]
                    if value is not None:
                        first = (value[x] == value[y]).argmax(axis=1) == key[0] >> bits
                        x, y = x[first], y[first]
                    member[x] = member[y] = True
            for i in np.flatnonzero(member).tolist():
                yield from put((int(key[0]), int(rep[i]), False, int(n[i]), code[i]), len(code[i]) + 64)
        yield from put(None)

    return run


def _verify(least: float):
    """Stars of the members of a node whose shingle sets are alike."""

    def run(it):
        put = arrow_rows(_LINK)
        for _, rep, n, code, sets in _groups(it, ("key", "rep", "n", "code", "shingles")):
            labels = np.arange(len(rep))
            for i, j, _ in _close_pairs(n, code, least, DOUBT):
                for a, b in zip(i.tolist(), j.tolist(), strict=True):
                    if labels[a] != labels[b]:
                        shared = len(np.intersect1d(sets[a], sets[b], assume_unique=True))
                        if shared / (len(sets[a]) + len(sets[b]) - shared) >= least:
                            low, high = sorted((labels[a], labels[b]))
                            labels[labels == high] = low
            for i in np.flatnonzero(labels != np.arange(len(rep))).tolist():
                yield from put((int(rep[i]), int(rep[labels[i]])))
        yield from put(None)

    return run


NODE = 2048


def bands_for(n: int) -> tuple[int, int]:
    """(bands, bits) for n different fingerprints: bits so that a node of unrelated ones has some 256 members, and as many bands as lose one pair in ten
    thousand at a similarity of 0.8, where about 15 % of the bits differ (64 bands of 12 bits up to a million fingerprints, 450 of 24 at four billion)."""
    bits = max(BAND_BITS, math.ceil(math.log2(max(n, 1) / 256)))
    return max(BANDS, math.ceil(math.log(1e-4) / math.log1p(-(0.85**bits)))), bits


def split_crowded(keyed: DataFrame, node: int = NODE) -> DataFrame:
    """Rows of nodes with more than ``node`` members, dealt to cells of member pairs: with g = members / node parts, a row goes to the g
    cells (i, j), i <= j, of its part, so every two members still meet in a cell and no cell holds more than about two parts.
    """
    # stored, so that its size is known when the join is planned: Spark broadcasts it below its limit only
    sizes = stage(keyed.groupBy("key").agg(F.count("*").alias("members")).where(F.col("members") > node), "crowded-nodes")
    parts = F.ceil(F.coalesce(F.col("members"), F.lit(1)) / F.lit(node)).cast("int")
    own = F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int")
    cells = F.transform(F.sequence(F.lit(0), F.col("parts") - 1), lambda j: F.least(j, F.col("own")) * F.col("parts") + F.greatest(j, F.col("own")))
    out = keyed.join(sizes, "key", "left").withColumn("parts", parts).withColumn("own", own).withColumn("cell", F.explode(cells))
    hashed = F.xxhash64("key", "cell")
    shingle, band = F.shiftrightunsigned(hashed, 2).bitwiseOR(F.lit(SHINGLE_KEY)), hashed.bitwiseOR(F.lit(-(1 << 63)))
    key = F.when(F.col("parts") == 1, F.col("key")).when(F.col("key") >= SHINGLE_KEY, shingle).otherwise(band)
    return out.select(key.alias("key"), *(c for c in keyed.columns if c != "key"))


def verified(members: DataFrame, rows: DataFrame, size: int, least: float, width: int) -> DataFrame:
    """Links (u, v) of members (key, rep, n, code) of a node whose shingle sets have a similarity of ``least`` or more; rows: (doc_id, text)."""
    ids = stage(members.select(F.col("rep").alias("doc_id")).distinct(), "doubtful-ids")
    # repeated rows count once; an id with several texts is alike if one of them is
    sets = semi_by_id(rows, ids, "doc_id").mapInArrow(_sets(size), "rep bigint, n bigint, shingles array<bigint>").drop("n").distinct()
    both = members.join(sets, "rep").select("key", "rep", "n", "code", "shingles")
    return both.repartition(width, "key").mapInArrow(_verify(least), "u bigint, v bigint")


def near_copy_groups(docs: DataFrame, size: int = 5, least: float = 0.8, slack: float = 0.3, node: int = NODE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per document: doc_id, component_id, for documents whose shingle sets have a similarity of ``least`` or more.

    This is banding with comparison of all pairs in a band's node, not the Gray-order index of ``link``.  First a 256-bit SimHash of every
    document, nodes by bands of its bits, and by the shingles of a prefix of its set, so that no pair misses a common node; documents that have a mate in their node within
    ``slack`` go on.  Then a 2048-bit SimHash of those only, in the same nodes: pairs six standard errors above the threshold are linked,
    as far below they are dropped, and all others are decided by their shingle sets.
    """
    rows = pick(docs, doc_id=id_col, text=text_col).where("doc_id IS NOT NULL").withColumn("text", F.col("text").cast("binary"))
    wide = "doc_id bigint, n bigint, code binary, prefix binary"
    own = stage(rows.mapInArrow(_wide(FIRST_WORDS, size, least), wide), "wide")
    codes = stage(own.groupBy("n", "code").agg(F.min("doc_id").alias("rep"), F.min("prefix").alias("prefix")), "wide-codes")
    width = shuffle_width(rows, 8 << 20)
    bands, bits = bands_for(codes.count())
    keyed = codes.select("rep", "n", "code", "prefix").mapInArrow(_bands(bands, bits), "key bigint, rep bigint, n bigint, code binary")
    keyed = split_crowded(keyed, node).repartition(width, "key")
    mates = stage(keyed.mapInArrow(_with_mates(least, slack, bands, bits), "key bigint, rep bigint"), "mates")
    chosen = semi_by_id(rows, mates.select(F.col("rep").alias("doc_id")).distinct(), "doc_id")
    second = chosen.mapInArrow(_wide(SECOND_WORDS, size, least), wide).withColumnRenamed("doc_id", "rep")
    found = mates.join(second, "rep").select("key", "rep", "n", "code").repartition(width, "key").mapInArrow(_near(least, bands, bits), "u bigint, v bigint, sure boolean, n bigint, code binary")
    found = stage(found, "found")
    doubtful = found.where("NOT sure").select(F.col("u").alias("key"), F.col("v").alias("rep"), "n", "code")
    links = found.where("sure").select("u", "v").unionAll(verified(doubtful, rows, size, least, width))
    roots = components(links)
    named = codes.join(roots, F.col("rep") == F.col("node"), "left").select("n", "code", F.coalesce("root", "rep").alias("component_id"))
    return own.join(named, ["n", "code"]).select("doc_id", "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """The documents without near copies of a smaller id; all columns. Rows without an id stay."""
    groups = near_copy_groups(docs, id_col=id_col, **options)
    extra = stage(groups.where("component_id <> doc_id").select(F.col("doc_id").alias(id_col)).distinct(), "extra")
    return anti_by_id(docs, extra, id_col)
