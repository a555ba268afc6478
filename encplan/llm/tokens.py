"""Token ids in shards with Elias-Fano document boundaries (operator 2).

A shard is one binary value: a header, the document ids, the boundaries of the documents as an Elias-Fano sequence, and the
concatenated ids as little-endian uint16 (or uint32 for large vocabularies).  Shards hold ascending document ids and are written in that
order; a shard's base offset is the sum of the earlier shards' totals, so no 64-bit offset table is kept: readers get offsets from
``EliasFano.select``, through a directory of one 32-bit position for 256 documents that is stored with the sequence.

Encoding: text is cut where a single space stands between two non-space bytes.  The byte-level BPE pre-tokeniser always
starts a token there, so a piece encodes the same alone as in its text; equal pieces of a worker are encoded once.  Pieces are found by
fingerprint and then compared byte by byte; a batch in which two differing pieces share a fingerprint is encoded without pieces, and so is a text
that holds the string of an added token (the library's default: the string becomes that token's id).

Definitions: null text is empty (only the end id); null doc ids come first; repeated rows stay repeated, ordered by id, then by hash of the text;
other columns are ignored, whatever their names; empty input gives an empty result.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from .common import arrow_rows, give_back, pick, shuffle_width, slices, small_batches, stage, text_bytes
from .rolling import BYTE_VALUES, prefix_sums, slice_hash

U64 = np.uint64
MAGIC = b"EFTOKEN2"
SHARD_BYTES = 8 << 20
REMEMBER = 1_000_000  # pieces of text a worker knows
PIECE_BYTES = 1 << 18  # of text encoded at once: its arrays take some fifty times as much
BATCH_ROWS = 1024  # that the JVM hands over at once: ten thousand whole texts are tens of MB, on both sides


class EliasFano:
    """A non-decreasing sequence of n integers below ``universe`` in about n * (2 + log2(universe / n)) bits, and 32 bits for ``SAMPLE`` of them.

    Low bits are packed; high bits are a unary bit vector.  ``places`` has the position of every ``SAMPLE``-th one in it: ``select(i)``
    starts there and counts ones in the stretch up to the next known position.
    """

    SAMPLE = 256

    def __init__(self, n: int, universe: int, low_bits: int, low: np.ndarray, high: np.ndarray, places: np.ndarray):
        self.n, self.universe, self.low_bits, self.low, self.high, self.places = n, universe, low_bits, low, high, places

    @classmethod
    def encode(cls, values) -> EliasFano:
        v = np.asarray(values, dtype=np.int64)
        n = len(v)
        if n and (v[0] < 0 or np.any(v[1:] < v[:-1])):
            raise ValueError("values must be non-negative and non-decreasing")
        universe = int(v[-1]) + 1 if n else 1
        low_bits = max(0, (universe // n).bit_length() - 1) if n else 0
        if low_bits:
            planes = ((v[:, None] >> np.arange(low_bits)) & 1).astype(np.uint8)
            low = np.packbits(planes.ravel(), bitorder="little")
        else:
            low = np.zeros(0, dtype=np.uint8)
        ones = (v >> low_bits) + np.arange(n)
        flags = np.zeros(int(ones[-1]) + 1 if n else 0, dtype=np.uint8)
        flags[ones] = 1
        return cls(n, universe, low_bits, low, np.packbits(flags, bitorder="little"), ones[:: cls.SAMPLE].astype("<u4"))

    def _low_of(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), dtype=np.int64)
        at = i[:, None] * self.low_bits + np.arange(self.low_bits)
        return (((self.low[at >> 3] >> (at & 7).astype(np.uint8)) & 1).astype(np.int64) << np.arange(self.low_bits)).sum(axis=1)

    def select(self, i: int) -> int:
        """The i-th value without decoding the rest."""
        if not 0 <= i < self.n:
            raise IndexError(i)
        place, left = int(self.places[i // self.SAMPLE]), i % self.SAMPLE
        if left:
            byte = place >> 3
            stop = (int(self.places[i // self.SAMPLE + 1]) >> 3) + 1 if i // self.SAMPLE + 1 < len(self.places) else len(self.high)
            bits = int(self.high[byte]) >> (place & 7) >> 1 << (place & 7) << 1  # ones behind the sampled one
            if bits.bit_count() < left:
                left -= bits.bit_count()
                upto = np.cumsum(np.bitwise_count(self.high[byte + 1 : stop]), dtype=np.int64)
                step = int(np.searchsorted(upto, left))
                left -= int(upto[step - 1]) if step else 0
                byte += 1 + step
                bits = int(self.high[byte])
            for _ in range(left - 1):
                bits &= bits - 1
            place = byte * 8 + (bits & -bits).bit_length() - 1
        at, low = i * self.low_bits, 0
        if self.low_bits:
            low = int.from_bytes(self.low[at >> 3 : (at + self.low_bits + 7) >> 3].tobytes(), "little") >> (at & 7) & (1 << self.low_bits) - 1
        return ((place - i) << self.low_bits) | low

    def all(self) -> np.ndarray:
        ones = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))[: self.n]
        i = np.arange(self.n)
        out = np.empty(self.n, dtype=np.int64)
        for at in range(0, self.n, 1 << 16):
            part = i[at : at + (1 << 16)]
            out[part] = ((ones[part] - part) << self.low_bits) | self._low_of(part)
        return out

    def to_bytes(self) -> bytes:
        return struct.pack("<QQBQQQ", self.n, self.universe, self.low_bits, len(self.low), len(self.high), len(self.places)) + self.low.tobytes() + self.high.tobytes() + self.places.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes, at: int = 0) -> tuple[EliasFano, int]:
        n, universe, low_bits, n_low, n_high, n_places = struct.unpack_from("<QQBQQQ", data, at)
        at += 41
        low = np.frombuffer(data, np.uint8, n_low, at)
        high = np.frombuffer(data, np.uint8, n_high, at + n_low)
        places = np.frombuffer(data, "<u4", n_places, at + n_low + n_high)
        return cls(n, universe, low_bits, low, high, places), at + n_low + n_high + 4 * n_places


def write_shard(doc_ids: list, counts: np.ndarray, ids: np.ndarray, width: int = 2) -> bytes:
    """doc_ids: int or None. counts: ids of each document."""
    known = np.array([d is not None for d in doc_ids], dtype=np.uint8)
    plain = np.array([d or 0 for d in doc_ids], dtype="<i8")
    ends = EliasFano.encode(np.concatenate([[0], np.cumsum(counts)])).to_bytes()
    return MAGIC + struct.pack("<BQQ", width, len(doc_ids), len(ids)) + np.packbits(known).tobytes() + plain.tobytes() + ends + ids.astype(f"<u{width}").tobytes()


def read_shard(data: bytes) -> tuple[list, EliasFano, np.ndarray]:
    """(document ids, boundaries, token ids)."""
    if data[:8] != MAGIC:
        raise ValueError("not a token shard")
    width, n, total = struct.unpack_from("<BQQ", data, 8)
    at = 25
    known = np.unpackbits(np.frombuffer(data, np.uint8, (n + 7) // 8, at), count=n)
    at += (n + 7) // 8
    plain = np.frombuffer(data, "<i8", n, at).tolist()
    ends, at = EliasFano.from_bytes(data, at + 8 * n)
    return [v if k else None for v, k in zip(plain, known, strict=True)], ends, np.frombuffer(data, f"<u{width}", total, at)


class PieceEncoder:
    """Texts to ids through the tokenizers library, each distinct piece once while it is remembered."""

    def __init__(self, path: str, remember: int = REMEMBER):
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.remember = remember
        # in a byte-level vocabulary each character of a token stands for one byte
        vocabulary = self.tokenizer.get_vocab()
        self.bytes_of = np.zeros(max(vocabulary.values()) + 1, dtype=np.int64)
        self.bytes_of[list(vocabulary.values())] = [len(k) for k in vocabulary]
        self.forget()

    def forget(self) -> None:
        """Known pieces: sorted fingerprints, and for each the entry with its place in the arrays of ids and of bytes. Arrays, not a dict: 36 bytes
        a piece and its own."""
        self.keys = np.zeros(0, dtype=U64)
        self.entry = np.zeros(0, dtype=np.int32)
        self.offset = np.zeros(1024, dtype=np.int64)
        self.length = np.zeros(1024, dtype=np.int32)
        self.ids = np.zeros(1 << 14, dtype=np.uint32)
        self.place, self.size = np.zeros(1024, dtype=np.int64), np.zeros(1024, dtype=np.int32)
        self.bytes = np.zeros(1 << 14, dtype=np.uint8)
        self.known = self.used = self.held = 0

    def _learn(self, ids: np.ndarray, counts: np.ndarray, pieces: list[bytes]) -> np.ndarray:
        """Store the ids and the bytes of new pieces; returns their entries."""
        n = len(counts)
        while self.known + n > len(self.offset):
            self.offset, self.length, self.place, self.size = (np.resize(a, 2 * len(a)) for a in (self.offset, self.length, self.place, self.size))
        raw = np.frombuffer(b"".join(pieces), dtype=np.uint8)
        while self.held + len(raw) > len(self.bytes):
            self.bytes = np.resize(self.bytes, 2 * len(self.bytes))
        sizes = np.fromiter((len(p) for p in pieces), dtype=np.int64, count=n)
        self.size[self.known : self.known + n] = sizes
        self.place[self.known : self.known + n] = self.held + np.cumsum(sizes) - sizes
        self.bytes[self.held : self.held + len(raw)] = raw
        self.held += len(raw)
        while self.used + len(ids) > len(self.ids):
            self.ids = np.resize(self.ids, 2 * len(self.ids))
        ends = self.used + np.cumsum(counts)
        entries = np.arange(self.known, self.known + n, dtype=np.int32)
        self.offset[entries], self.length[entries] = ends - counts, counts
        self.ids[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        self.known += n
        return entries

    def _learn_inner(self, pieces: list[bytes]) -> np.ndarray:
        """Pieces with a space in front and no white space behind: encoded in one go, then cut by their byte lengths."""
        out = []
        for at in range(0, len(pieces), 4096):
            some = pieces[at : at + 4096]
            got = self.tokenizer.encode_batch_fast([b"".join(some).decode("utf-8", "replace")], add_special_tokens=False)[0].ids
            ids = np.array(got, dtype=np.uint32)
            upto = np.cumsum(self.bytes_of[ids])
            ends = np.searchsorted(upto, np.cumsum([len(p) for p in some])) + 1
            out.append(self._learn(ids, np.diff(ends, prepend=0), some))
        return np.concatenate(out)

    def _learn_edge(self, pieces: list[bytes]) -> np.ndarray:
        """The first and last pieces of texts: each is encoded alone."""
        got = [e.ids for e in self.tokenizer.encode_batch_fast([p.decode("utf-8", "replace") for p in pieces], add_special_tokens=False)]
        return self._learn(np.array([i for x in got for i in x], dtype=np.uint32), np.array([len(x) for x in got], dtype=np.int64), pieces)

    def _entries(self, distinct: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(entry of each sorted fingerprint, whether it is known)."""
        if not len(self.keys):
            return np.zeros(len(distinct), dtype=np.int32), np.zeros(len(distinct), dtype=bool)
        at = np.minimum(np.searchsorted(self.keys, distinct), len(self.keys) - 1)
        return self.entry[at], self.keys[at] == distinct

    def _plain(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Every text by the library, whole."""
        got = [e.ids for e in self.tokenizer.encode_batch_fast([t.decode("utf-8", "replace") for t in texts], add_special_tokens=False)]
        return np.array([i for x in got for i in x], dtype=np.uint32), np.array([len(x) for x in got], dtype=np.int64)

    def encode(self, texts: list[bytes], longest: int = PIECE_BYTES) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in a row, number of ids of each). Texts over ``longest`` bytes are cut where a piece begins, so that memory stays bounded."""
        parts, owner, whole = [], [], []
        for i, t in enumerate(texts):
            if any(a in t for a in self.added):
                whole.append(i)
                parts.append(b"")
                owner.append(i)
                continue
            at = 0
            while len(t) - at > longest:
                cut = next((int(c[0]) + x for x in range(at + longest, len(t), longest) if len(c := np.flatnonzero(piece_starts(np.frombuffer(t[x - 3 : x + longest + 3], np.uint8))[3:-3]))), None)
                if cut is None:
                    break
                parts.append(t[at:cut])
                owner.append(i)
                at = cut
            parts.append(t[at:] if at else t)
            owner.append(i)
        ids, counts = [], []
        a = 0
        while a < len(parts):
            b, size = a + 1, len(parts[a])
            while b < len(parts) and size + len(parts[b]) <= 2 * longest:
                size += len(parts[b])
                b += 1
            x, n = self._encode(parts[a:b])
            ids.append(x)
            counts.append(n)
            a = b
        none = np.zeros(0, dtype=np.uint32)
        flat = np.concatenate([none, *ids])
        n = np.zeros(len(texts), dtype=np.int64)
        np.add.at(n, np.array(owner, dtype=np.int64), np.concatenate([np.zeros(0, dtype=np.int64), *counts]))
        if whole:
            extra, m = self._plain([texts[i] for i in whole])
            where = np.cumsum(n)[whole]
            flat = np.insert(flat, np.repeat(where, m), extra)
            n[whole] = m
        return flat, n

    def _encode(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        raw = b"".join(texts)
        bound = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
        if not raw:
            return np.zeros(0, dtype=np.uint32), np.zeros(len(texts), dtype=np.int64)
        data = np.frombuffer(raw, dtype=np.uint8)
        cut = piece_starts(data)
        cut[bound[:-1]] = True
        start = np.flatnonzero(cut[:-1])
        stop = np.append(start[1:], len(data))
        keys = slice_hash(prefix_sums(BYTE_VALUES[data]), start, stop)
        distinct, first, inverse = np.unique(keys, return_index=True, return_inverse=True)
        # pieces of one fingerprint must be equal: each is compared with the first of its kind, and that with what is known of it
        size, model = stop - start, start[first][inverse]
        if not (np.array_equal(size, size[first][inverse]) and np.array_equal(data[np.arange(len(data)) + np.repeat(model - start, size)], data)):
            return self._plain(texts)
        if self.known + len(distinct) > self.remember:
            self.forget()
        entry, known = self._entries(distinct)
        old, spots = entry[known], first[known]
        if not np.array_equal(self.size[old], size[spots]):
            return self._plain(texts)
        along = np.arange(int(size[spots].sum())) - np.repeat(np.cumsum(size[spots]) - size[spots], size[spots])
        if not np.array_equal(self.bytes[np.repeat(self.place[old], size[spots]) + along], data[np.repeat(start[spots], size[spots]) + along]):
            return self._plain(texts)
        fresh = np.flatnonzero(~known)
        if len(fresh):
            entry = entry.copy()
            where = first[fresh]
            edge = np.isin(start[where], bound) | np.isin(stop[where], bound)
            for chosen, learn in ((~edge, self._learn_inner), (edge, self._learn_edge)):
                if chosen.any():
                    spots = where[chosen]
                    entry[fresh[chosen]] = learn([raw[a:b] for a, b in zip(start[spots].tolist(), stop[spots].tolist(), strict=True)])
            place = np.searchsorted(self.keys, distinct[fresh])
            self.keys, self.entry = np.insert(self.keys, place, distinct[fresh]), np.insert(self.entry, place, entry[fresh])
        entry = entry[inverse]
        n = self.length[entry].astype(np.int64)
        total = np.concatenate([[0], np.cumsum(n)])
        source = np.repeat(self.offset[entry] - total[:-1], n) + np.arange(total[-1])
        piece_bound = np.searchsorted(start, bound)
        return self.ids[source], np.diff(total[piece_bound])


def piece_starts(data: np.ndarray) -> np.ndarray:
    """Where a piece may begin (one entry more than bytes): at a single space between two bytes that no script's white space has."""
    # any byte that may belong to white space of any script counts as white space here: fewer cuts, never a wrong one
    plain = ((data >= 0x21) & (data < 0x7F)) | ((data >= 0xC3) & (data <= 0xDF))
    letter = plain | ((data >= 0x80) & (data < 0xC0))
    cut = np.zeros(len(data) + 1, dtype=bool)
    cut[1:-2] = (data[1:-1] == 0x20) & plain[2:] & letter[:-2]
    if len(data) > 1:
        # a continuation byte before the space is fine only behind a two-byte letter
        at = np.flatnonzero(cut)
        back = data[at - 1]
        bad = (back >= 0x80) & ~((at >= 2) & (data[np.maximum(at - 2, 0)] >= 0xC3) & (data[np.maximum(at - 2, 0)] <= 0xDF))
        cut[at[bad]] = False
    return cut


_SHARD = pa.schema([("first_id", pa.int64()), ("part", pa.int64()), ("n_docs", pa.int64()), ("n_tokens", pa.int64()), ("data", pa.binary())])
_ROW = pa.schema([("doc_id", pa.int64()), ("local", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64()), ("first_id", pa.int64()), ("part", pa.int64()), ("n_in_part", pa.int64())])


_ENCODERS: dict[tuple[str, int], PieceEncoder] = {}


def encoder_for(path: str, remember: int = REMEMBER) -> PieceEncoder:
    """The process's encoder: a worker keeps what it has learnt from task to task. (A module-level function, so that it is shipped by
    name and finds this module's dictionary, not a copy of it.)"""
    if (path, remember) not in _ENCODERS:
        _ENCODERS[path, remember] = PieceEncoder(path, remember)
    return _ENCODERS[path, remember]


def _encoder(path: str, end_id: int, remember: int = REMEMBER, piece: int = PIECE_BYTES):
    def run(it):
        from pyspark import TaskContext

        encoder = encoder_for(path, remember)
        put = arrow_rows(_SHARD)
        task, serial = TaskContext.get().partitionId(), 0
        doc_ids, texts, size = [], [], 0
        done_ids, done_counts, done_tokens, done_size = [], [], [], 0

        def flush_texts():
            nonlocal doc_ids, texts, size, done_size
            ids, counts = encoder.encode(texts)
            ends = np.cumsum(counts)
            done_tokens.append(np.insert(ids, ends, end_id).astype(f"<u{encoder.width}"))
            done_counts.append(counts + 1)
            done_ids.extend(doc_ids)
            done_size += done_tokens[-1].nbytes
            doc_ids, texts, size = [], [], 0

        def flush_shard():
            nonlocal done_ids, done_counts, done_tokens, done_size, serial
            tokens = np.concatenate(done_tokens)
            data = write_shard(done_ids, np.concatenate(done_counts), tokens, encoder.width)
            row = (next((d for d in done_ids if d is not None), None), (task << 32) + serial, len(done_ids), len(tokens), data)
            serial += 1
            done_ids, done_counts, done_tokens, done_size = [], [], [], 0
            return put(row, len(data))

        for batch in slices(it):
            for doc_id, text in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                raw = text_bytes(text)
                doc_ids.append(doc_id)
                texts.append(raw)
                size += len(raw) + 64
                if size >= piece:
                    flush_texts()
                    if done_size >= SHARD_BYTES:
                        yield from flush_shard()
        if texts:
            flush_texts()
        if done_ids:
            yield from flush_shard()
        yield from put(None)
        give_back()

    return run


def _reader(it):
    put = arrow_rows(_ROW)
    for batch in slices(it, 2):
        for first_id, part, data in zip(batch.column("first_id").to_pylist(), batch.column("part").to_pylist(), batch.column("data"), strict=True):
            doc_ids, ends, ids = read_shard(data.as_py())
            start = ends.select(0)
            for i, doc_id in enumerate(doc_ids):
                stop = ends.select(i + 1)
                own = ids[start:stop].astype("<u4")
                yield from put((doc_id, start, len(own), zlib.crc32(own), first_id, part, len(ids)))
                start = stop
    yield from put(None)


def _ddl(schema: pa.Schema):
    from pyspark.sql.pandas.types import from_arrow_schema

    return from_arrow_schema(schema)


def write_shards(docs: DataFrame, tokenizer_path: str, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", bytes_each: int = 16 << 20, remember: int = REMEMBER) -> DataFrame:
    """Shards in ascending document order, as a table in shared storage: (first_id, part, n_docs, n_tokens, data).

    ``part`` orders the shards: range partition, then place inside it.  Texts cross the network once, before encoding.
    """
    rows = pick(docs, doc_id=id_col, text=text_col)
    parts = shuffle_width(rows, bytes_each)
    # rows of one id are told apart by their text, equal rows by where they were read, so that no id has to fit into one task
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text"), F.spark_partition_id()]
    ordered = rows.repartitionByRange(parts, *order).sortWithinPartitions(order[0], order[1], "text")
    with small_batches(docs.sparkSession, BATCH_ROWS):
        return stage(ordered.mapInArrow(_encoder(tokenizer_path, end_id, remember), _ddl(_SHARD)), "tokens")


def _before(column: str, *keys, by: str):
    """Sum of ``column`` over the rows before, among those of equal ``keys``."""
    return F.coalesce(F.sum(column).over(W.Window.partitionBy(*keys).orderBy(by).rowsBetween(W.Window.unboundedPreceding, -1)), F.lit(0))


def read_shards(shards: DataFrame) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, from the stored shards.

    Base offsets are running sums in three steps, so that no window holds all shards: over the shards of a writing task, over 4,096
    tasks, over groups of tasks.
    """
    sizes = shards.select("part", "n_tokens", F.shiftright("part", 32).alias("task"), F.shiftright("part", 44).alias("group"))
    tasks = sizes.groupBy("group", "task").agg(F.sum("n_tokens").alias("n"))
    groups = tasks.groupBy("group").agg(F.sum("n").alias("n"))
    of_group = groups.select("group", _before("n", by="group").alias("x"))
    of_task = tasks.join(of_group, "group").select("task", (F.col("x") + _before("n", "group", by="task")).alias("y"))
    base = sizes.join(of_task, "task").select("part", (F.col("y") + _before("n_tokens", "task", by="part")).alias("base"))
    rows = shards.select("first_id", "part", "data").mapInArrow(_reader, _ddl(_ROW))
    return rows.join(base, "part").select("doc_id", (F.col("base") + F.col("local")).alias("start"), "n_tokens", "ids_crc32", "part")
