"""The ten operators against plain versions, round trips and edge cases."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from encplan.llm import common, components, decontaminate, licenses, media, mixing, quality_crf, repeats, rolling, simhash, substring_dedup, suffix_dedup, tokens, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = -(10**18)


def plain_repeats(rows, unit, width):
    first, split, key = {}, [], tuple if unit == "word" else bytes
    for i, t in rows:
        i = LOW if i is None else i
        words = WORD.findall(t or "") if unit == "word" else (t or "").encode()
        split.append((i, words))
        for s in range(len(words) - width + 1):
            w = key(words[s : s + width])
            first[w] = min(first.get(w, i), i)
    out = []
    for i, words in split:
        gone = [False] * len(words)
        for s in range(len(words) - width + 1):
            if first[key(words[s : s + width])] < i:
                gone[s : s + width] = [True] * width
        kept = [w for w, g in zip(words, gone) if not g]
        out.append((None if i == LOW else i, len(words), sum(gone), " ".join(kept) if unit == "word" else bytes(kept)))
    return sorted(out, key=repr)


def documents():
    rng = random.Random(3)
    vocabulary = [f"w{i}" for i in range(40)]
    hot = " ".join(f"h{i}" for i in range(16))
    some = lambda n: " ".join(rng.choice(vocabulary) for _ in range(rng.randint(0, n)))
    rows = [(i, f"{some(30)} {hot} {some(30)}") for i in range(300)]
    rows += [(400 + i, "a " * rng.randint(5, 80)) for i in range(10)] + [(500 + i, "x" * rng.randint(30, 200)) for i in range(10)]
    rows += [(600, None), (601, ""), (None, rows[5][1]), (7, rows[7][1]), (602, "é ü 日本 " * 30), (603, "日本 é ü " * 30), (604, " \t\n ")]
    return rows


def removed(df, unit, **how):
    if unit == "word":
        return sorted([(r.doc_id, r.n_words, r.n_removed, r.kept) for r in substring_dedup.dedup_words(df, 13, **how).collect()], key=repr)
    return sorted([(r.doc_id, r.n_bytes, r.n_removed, bytes(r.kept)) for r in suffix_dedup.dedup_bytes(df, 50, **how).collect()], key=repr)


@pytest.mark.parametrize("unit", ["word", "byte"])
@pytest.mark.parametrize("how", [{}, {"hot": 2, "wide": 1 << 30}, {"hot": 1 << 30, "wide": 1}, {"hot": 2, "wide": 1}])
def test_repeated_windows_match_plain_version(spark, unit, how):
    """Whatever way the windows travel (by k-gram, by window, through groups of blocks), the result is the plain one."""
    rows = documents()
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS block", "'x' AS payload")
    assert removed(df, unit, block_bytes=1 << 14, **how) == plain_repeats(rows, unit, 13 if unit == "word" else 50)


@pytest.mark.parametrize("unit", ["word", "byte"])
def test_long_texts_and_colliding_words(spark, unit):
    """A text over several steps of the survey; words of 1,024 letters that polynomial hashes cannot tell apart."""
    rng = random.Random(12)
    long = " ".join(f"l{rng.randrange(10**6)}" for _ in range(90_000 if unit == "byte" else 290_000))
    bits = [bin(i).count("1") & 1 for i in range(1024)]
    a, b = "".join("ab"[x] for x in bits), "".join("ba"[x] for x in bits)
    same = " ".join(f"s{i}" for i in range(12))
    rows = [(1, long), (2, "x " + long[300_000:420_000] + " y"), (3, f"{same} {a}"), (4, f"{same} {b}"), (5, f"{same} {a}"), (6, "v" * 70_000 + " " + "u" * 40), (7, "  \n" * 30_000 + "v" * 70_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert removed(df, unit, block_bytes=1 << 16) == plain_repeats(rows, unit, 13 if unit == "word" else 50)


def one_block(rows, unit, k):
    texts = [(t or "").encode() for _, t in rows]
    return repeats.Block([repeats.pack(np.array([i or 0 for i, _ in rows], dtype=np.int64), np.array([len(t) for t in texts]), np.frombuffer(b"".join(texts), dtype=np.uint8))], unit, k)


def test_all_copies_are_found_by_levels_and_by_passes():
    """Nothing but the two methods says that a window is a copy: the pruned windows hold none, and the methods find all the others."""
    rows = documents()
    for unit, k in ((substring_dedup.Words(13), 4), (suffix_dedup.Bytes(50), 20)):
        block = one_block(rows, unit, k)
        unit.prepare(block.tokens, block.at, block.n, block.owner)
        flags = unit.found(block.tokens, block.at, block.n, block.owner)
        first, split, total = {}, [], 0
        for i, t in rows:
            tokens = WORD.findall(t or "") if k == 4 else (t or "").encode()
            windows = [tuple(tokens[s : s + unit.width]) for s in range(len(tokens) - unit.width + 1)]
            split.append((i or 0, windows))
            for w in windows:
                first[w] = min(first.get(w, i or 0), i or 0)
        total = sum(first[w] < i for i, windows in split for w in windows)
        print(f"{type(unit).__name__}: {int(flags.sum())} of {total} copies found by the method")
        assert int(flags.sum()) == total > 1000
        pruned = ~block.plural[block.gram_of]
        assert not flags[np.repeat(pruned, block.n)].any() and (block.kinds > repeats.HOT).any()


def test_words_that_share_a_value_are_told_apart_by_bytes():
    rows = [(i, " ".join(f"{'pq'[i % 2]}{j}" for j in range(15))) for i in range(4)]
    unit = substring_dedup.Words(13)
    block = one_block(rows, unit, 4)
    block.tokens.value = np.zeros_like(block.tokens.value)
    at, n, owner = block.tokens.first, np.full(4, 3), np.arange(4)
    unit.settle(block.tokens, np.arange(60))
    assert unit.copies(block.tokens, at, n, owner).tolist() == [False] * 6 + [True] * 6


def test_solvers_agree_with_sets():
    rng = np.random.default_rng(5)
    data = rng.integers(0, 3, 4000).astype(np.uint8)
    starts = np.arange(0, 3900)
    ids = starts // 130
    for width in (1, 2, 7, 8, 9, 13, 16, 21):
        first = {}
        for s, i in zip(starts, ids):
            k = bytes(data[s : s + width])
            first[k] = min(first.get(k, i), i)
        want = np.array([first[bytes(data[s : s + width])] < i for s, i in zip(starts, ids)])
        assert (suffix_dedup.copies_by_radix(np.concatenate([data, np.zeros(8, dtype=np.uint8)]), starts, ids, width) == want).all()
        own = np.concatenate([data[s : s + width] for s in starts]).astype(np.uint64)
        assert (substring_dedup.copies_by_doubling(own, np.full(len(starts), width), ids, width) == want).all()
    assert substring_dedup.doubling_levels(13) == [1, 2, 4, 8, 13] and substring_dedup.doubling_levels(16) == [1, 2, 4, 8, 16]


def test_packing_round_trip():
    arrays = [np.arange(10), np.zeros(0, dtype=np.uint8), np.array([5, -3, 2**62]), np.array([2**63], dtype=np.uint64), np.array([1, 300], dtype=np.uint16)]
    for a, b in zip(arrays, repeats.unpack(repeats.pack(*arrays)), strict=True):
        assert a.dtype == b.dtype and (a == b).all()


def test_elias_fano():
    for n in (0, 1, 5, 1000, 3000):
        v = np.sort(np.random.default_rng(n).integers(0, 10**6, n))
        ef, _ = tokens.EliasFano.from_bytes(tokens.EliasFano.encode(v).to_bytes())
        assert (ef.all() == v).all() and all(ef.select(i) == v[i] for i in range(n))
    assert len(tokens.EliasFano.encode(np.arange(0, 10**6, 7)).to_bytes()) < 10**6 / 7 * 8 / 8 * 1.2
    with pytest.raises(ValueError):
        tokens.EliasFano.encode([3, 1])


def test_pieces_encode_as_whole_texts():
    P = pytest.importorskip("encplan._tokenizer_assets")
    from tokenizers import Tokenizer

    path = P.path("byte_bpe_50k.json")
    plain = Tokenizer.from_file(path)
    rng = random.Random(1)
    parts = [" ", "  ", "\n", "a", "é", "ü", "'s", " the", "中", "1", "\t", "x y", "ñ", "😀", "!", "\u0085", " ́", "<|endoftext|>", "½ ", "ª", "ß b"]
    texts = ["", *("".join(rng.choice(parts) for _ in range(rng.randint(0, 40))) for _ in range(2000))]
    ids, counts = tokens.PieceEncoder(path, remember=3000).encode([t.encode() for t in texts])
    ends = np.cumsum(counts)
    got = [ids[a:b].tolist() for a, b in zip(ends - counts, ends)]
    assert got == [e.ids for e in plain.encode_batch(texts, add_special_tokens=False)]
    # long texts are cut into parts, with and without places to cut
    long = ["".join(rng.choice(parts[:-4] + ["word one", " and", " more"]) for _ in range(3000)), "x" * 5000, " a" * 4000, "see <|endoftext|> here " * 400, ""]
    ids, counts = tokens.PieceEncoder(path).encode([t.encode() for t in long], longest=300)
    ends = np.cumsum(counts)
    assert [ids[a:b].tolist() for a, b in zip(ends - counts, ends)] == [e.ids for e in plain.encode_batch(long, add_special_tokens=False)]


def test_token_shards_of_special_strings_and_colliding_words(spark):
    """Added tokens in texts as the library takes them; words of 1,024 letters that share a polynomial hash; a text over 1 MiB."""
    P = pytest.importorskip("encplan._tokenizer_assets")
    from tokenizers import Tokenizer

    path = P.path("byte_bpe_50k.json")
    bits = [bin(i).count("1") & 1 for i in range(1024)]
    a, b = "".join("ab"[x] for x in bits), "".join("ba"[x] for x in bits)
    rng = random.Random(2)
    rows = [(1, "see <|endoftext|> here"), (2, f"x {a} x"), (3, f"x {b} x"), (4, f"x {a} x {b} x"), (5, " ".join(f"w{rng.randrange(999)}é" for _ in range(250_000))), (6, "<|endoftext|>")]
    rows += [(None, "same")] * 3 + [(7, f"t{i}") for i in range(5)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS part", "'x' AS data", "2 AS start", "3 AS n_tokens")
    got = sorted(tokens.read_shards(tokens.write_shards(df, path)).collect(), key=lambda r: r.start)
    plain, at, left = Tokenizer.from_file(path), 0, [(i, t) for i, t in rows]
    assert [r.doc_id for r in got] == sorted((i for i, _ in rows), key=lambda i: (i is not None, i or 0))
    for r in got:
        assert r.start == at
        at += r.n_tokens
        want = [(i, t) for i, t in left if i == r.doc_id and zlib.crc32(np.array([*plain.encode(t, add_special_tokens=False).ids, 0], dtype="<u4").tobytes()) == r.ids_crc32]
        left.remove(want[0])
    assert not left


def test_token_shards(spark):
    P = pytest.importorskip("encplan._tokenizer_assets")
    from tokenizers import Tokenizer

    path = P.path("byte_bpe_50k.json")
    rows = [(5, "one two three"), (None, "null id"), (3, None), (3, ""), (9, "hello world " * 500), (1, "é")]
    got = sorted((r for r in tokens.read_shards(tokens.write_shards(spark.createDataFrame(rows, "doc_id long, text string"), path)).collect()), key=lambda r: r.start)
    plain, at = Tokenizer.from_file(path), 0
    for r, (i, t) in zip(got, sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or "")), strict=True):
        ids = np.array([*plain.encode(t or "", add_special_tokens=False).ids, 0], dtype="<u4")
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (i, at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


def plain_mulaw(byte):
    """G.711 by the sample."""
    byte = ~byte & 0xFF
    size = ((((byte & 15) << 3) + 0x84) << (byte >> 4 & 7)) - 0x84
    return -size if byte & 0x80 else size


def plain_alaw(byte):
    byte ^= 0x55
    size, segment = (byte & 15) << 4, byte >> 4 & 7
    size += 8 if segment == 0 else 0x108
    size <<= max(segment - 1, 0)
    return size if byte & 0x80 else -size


def plain_adpcm(block):
    """IMA ADPCM by the nibble."""
    value, index = int.from_bytes(block[:2], "little", signed=True), min(block[2], 88)
    out = [value]
    for byte in block[4:]:
        for nibble in (byte & 15, byte >> 4):
            step = int(media.ima_steps()[index])
            diff = (step >> 3) + (step if nibble & 4 else 0) + (step >> 1 if nibble & 2 else 0) + (step >> 2 if nibble & 1 else 0)
            value = max(-32768, min(32767, value - diff if nibble & 8 else value + diff))
            index = max(0, min(88, index + (-1, -1, -1, -1, 2, 4, 6, 8)[nibble & 7]))
            out.append(value)
    return out


def plain_features(samples):
    mu = [plain_mulaw(b) for b in samples]
    ad = [v for at in range(0, len(samples), 64) for v in plain_adpcm(samples[at : at + 64])]
    mean = lambda x: sum(map(abs, x)) // len(x)
    turns = sum((x < 0) != (y < 0) for x, y in zip(mu, mu[1:]))
    return f"mulaw_level={mean(mu)};alaw_level={mean([plain_alaw(b) for b in samples])};adpcm_level={mean(ad)};peak={max(map(abs, mu))};crossings={turns};seconds={len(mu) // 8000}"


def test_media_features_match_decoders_by_the_sample(spark):
    rng = random.Random(4)
    files = [bytes(rng.randrange(256) for _ in range(64 * rng.randint(1, 9))) for _ in range(40)] + [bytes([0x80, 0x00] * 32) * 40, bytes(64)]
    want = [plain_features(f) for f in files]
    for piece in (64, 640, 1 << 20):
        assert media.measure(files, piece) == want
    assert [plain_mulaw(b) for b in range(256)] == media.MULAW_PCM.tolist() and [plain_alaw(b) for b in range(256)] == media.ALAW_PCM.tolist()
    pcm = [plain_mulaw(b) for b in files[0]]
    lower = np.frombuffer(media.resampled_bytes(files[0], media.MULAW, 1, 2, piece=64), "<i2").tolist()
    assert lower == [(a + b) // 2 for a, b in zip(pcm[::2], pcm[1::2])]
    for up, down in ((2, 1), (3, 2), (3, 4)):
        plain = [(pcm[i * down // up] * (up - i * down % up) + pcm[min(i * down // up + 1, len(pcm) - 1)] * (i * down % up)) // up for i in range(len(pcm) * up // down)]
        for piece in (48, 1 << 20):
            assert np.frombuffer(media.resampled_bytes(files[0], media.MULAW, up, down, piece), "<i2").tolist() == plain
    rows = [(1, "a" * ((1 << 20) + 5)), (2, "zé " * 400_000), (None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS n_bytes", "'x' AS media", "2 AS feature", "3 AS wave")
    for r in media.digest(df).collect():
        raw = (dict(rows)[r.doc_id] or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        assert (r.n_bytes, r.payload_sha256) == (len(raw), hashlib.sha256(payload).hexdigest())
        assert r.feature.startswith(plain_features(payload) if len(payload) < 1000 else media.measure([payload], 1 << 24)[0])


def test_audio_tables_and_files():
    assert media.MULAW_PCM[0xFF] == 0 and media.MULAW_PCM[0x00] == -32124 and media.MULAW_PCM[0x80] == 32124
    assert media.ALAW_PCM[0xD5] == 8 and media.ALAW_PCM[0x55] == -8 and media.ALAW_PCM[0xAA] == 32256
    tone = (8000 * np.sin(np.arange(4000) / 9)).astype(np.int16)
    decoded = media.adpcm_decode(media.adpcm_encode(tone)).ravel()[: len(tone)]
    assert np.abs(decoded.astype(int) - tone).mean() < 300
    assert media.read_wave(media.wave_file(b"abc", media.MULAW))[2] == b"abc"
    assert media.resample(np.array([0, 10], dtype=np.int16)).tolist() == [0, 5, 10, 10]


def test_media_round_trip(spark):
    rows = [(1, "hello"), (2, None), (3, ""), (4, "x" * 64), (5, "é" * 100), (6, "hello")]
    got = {r.doc_id: r for r in media.digest(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows:
        raw = (t or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        r = got[i]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
    assert got[1].feature == got[6].feature and got[1].media_sha256 == got[6].media_sha256
    assert got[4].wave_bytes == 44 + 64 and got[4].feature.endswith(f";pcm_rate=4000;pcm_level={abs(plain_mulaw(ord('x')))}")
    waves = media.resampled_pcm(media.store(spark.createDataFrame(rows, "doc_id long, text string"))).collect()
    assert all(media.read_wave(bytes(w.wave))[:2] == (media.PCM, 16000) for w in waves)


def test_warc(spark):
    long = "<p>" + "x" * 200
    rows = [(3, "http://a/", long), (1, "http://b/", long), (2, None, None), (5, "u", "short"), (4, "v", "short"), (None, "w", "z" * 150), (9, "http://a/\r\nX: y", long + "é")]
    got = {r.page_id: r for r in warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i, _, h in rows:
        raw = (h or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(raw), hashlib.sha256(raw).hexdigest())
    assert (got[3].record_type, got[3].refers_to) == ("revisit", 1)
    assert all(got[i].record_type == "response" and got[i].refers_to is None for i in (1, 2, 4, 5, 9, None))


def test_monolithic_archive_becomes_members():
    records = [warc.build_record(i, f"http://x/{i}", bytes([65 + i]) * (1000 * i)) for i in range(5)]
    import gzip

    data, index = warc.normalise_archive(gzip.compress(b"".join(records)))
    assert len(index) == 5 and gzip.decompress(data) == b"".join(records)
    for i, (offset, length, name) in enumerate(index):
        head, http, payload = warc.read_member(data, offset, length)
        assert head["warc-record-id"] == name == warc.record_id(i) and payload == bytes([65 + i]) * (1000 * i)
    with pytest.raises(ValueError):
        list(warc.split_stream([records[1][:-10]]))


def plain_components(codes, distance):
    label = list(range(len(codes)))

    def root(x):
        while label[x] != x:
            x = label[x]
        return x

    a = np.array(codes, dtype=np.uint64)
    for i in range(len(a)):
        for j in np.flatnonzero(np.bitwise_count(a[i + 1 :] ^ a[i]) <= distance):
            x, y = root(i), root(i + 1 + int(j))
            label[max(x, y)] = min(x, y)
    return [root(i) for i in range(len(a))]


def clustered_codes():
    rng, codes = random.Random(5), set()
    for _ in range(25):
        centre, weak = rng.getrandbits(64), [rng.randrange(64) for _ in range(12)]
        for _ in range(rng.choice([1, 2, 40])):
            x = centre
            for b in weak:
                x ^= (rng.random() < 0.25) << b
            codes.add(x)
    codes |= {rng.getrandbits(64) for _ in range(100)} | {0}
    out = sorted(codes)
    rng.shuffle(out)
    return out


@pytest.mark.parametrize("most", [512, 8])
def test_gray_index_links(spark, most):
    codes = clustered_codes()
    df = spark.createDataFrame([(simhash._signed(c), i) for i, c in enumerate(codes)], "code long, rep long")
    root = {r.node: r.root for r in components.components(simhash.link(df, 2, most)).collect()}
    assert [root.get(i, i) for i in range(len(codes))] == plain_components(codes, 2)


def test_gray_index_finds_all_pairs():
    codes = np.array(clustered_codes(), dtype=np.uint64)
    group = np.sort(np.arange(len(codes)) % 3)
    found = {tuple(sorted(p)) for a, b in simhash.GrayIndex(group, codes).pairs(3, block=50) for p in zip(a.tolist(), b.tolist())}
    want = {(i, j) for i in range(len(codes)) for j in range(i + 1, len(codes)) if group[i] == group[j] and bin(int(codes[i] ^ codes[j])).count("1") <= 3}
    assert found == want


def test_simhash_contract(spark):
    import xxhash

    def plain(t):
        words = [w for w in re.split("[\x20\x09-\x0d]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")) if w]
        shingles = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
        hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
        return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))

    rows = [(4, "A b C d É e"), (2, "a b c d É e"), (9, None), (7, " "), (3, "one two"), (8, "word " * 300), (None, "one two")]
    got = {r.doc_id: r for r in simhash.near_components(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows:
        assert got[i].code & (2**64 - 1) == plain(t)
    assert got[4].component_id == 2 and got[9].component_id == 7 and got[None].component_id == 3


def test_near_copies(spark):
    rng = random.Random(2)
    rows, groups = [], []
    for g in range(25):
        words = [f"v{rng.randrange(3000)}" for _ in range(300)]
        base = len(rows)
        rows.append((base, " ".join(words)))
        for _ in range(2):
            copy = list(words)
            for k in rng.sample(range(300), 3):
                copy[k] = f"q{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(copy)))
        other = list(words)
        for k in range(0, 300, 8):
            other[k] = f"z{rng.randrange(10**6)}"
        rows.append((len(rows), " ".join(other)))
        groups += [base, base, base, base + 3]
    rows += [(1000, rows[0][1]), (None, rows[0][1])]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "'s' AS source")
    got = {r.doc_id: r.component_id for r in simhash.near_copy_groups(df).collect()}
    assert [got[i] for i in range(len(groups))] == groups and got[1000] == 0
    tight = {r.doc_id: r.component_id for r in simhash.near_copy_groups(df, node=2).collect()}
    assert tight == got
    kept = simhash.keep_one(df)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect() if r.doc_id is not None) == sorted(set(groups)) and kept.where("doc_id IS NULL").count() == 1


def test_near_copies_at_the_threshold(spark):
    """450 shingles with the last 50 replaced: exactly 0.8; short texts on both sides of it."""
    rng = random.Random(3)
    some = lambda n: [f"n{rng.randrange(10**9)}" for _ in range(n)]
    rows, want = [], []

    def pair(a, b, alike):
        base = len(rows)
        rows.extend([(base, " ".join(a)), (base + 1, " ".join(b))])
        want.extend([base, base if alike else base + 1])

    for _ in range(30):
        a = some(454)
        pair(a, a[:-50] + some(50), True)
        pair(a := some(454), a[:-51] + some(51), False)
        pair(a := some(9), a + some(1), True)
        pair(a := some(10), a + some(1), True)
        pair(a := some(8), a + some(1), True)
        pair(a := some(12), a[:-1] + some(1), False)
    got = {r.doc_id: r.component_id for r in simhash.near_copy_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert [got[i] for i in range(len(rows))] == want


def test_components_of_long_chains(spark):
    links = [(i, i + 1) for i in range(200)] + [(500, 501), (501, 500), (7, 7)] + [(1000, 1000 + i) for i in range(1, 300)]
    root = {r.node: r.root for r in components.components(spark.createDataFrame(links, "u long, v long")).collect()}
    assert all(root[i] == 0 for i in range(1, 201)) and root[501] == 500 and all(root[1000 + i] == 1000 for i in range(1, 300)) and 0 not in root
    assert components.components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_line_crf_learns_and_handles_empty_texts(spark):
    rng = random.Random(4)
    good = lambda: "\n".join(" ".join(rng.choice(["the", "sea", "was", "calm", "and", "wide"]) for _ in range(9)).capitalize() + "." for _ in range(rng.randint(1, 6)))
    bad = lambda: "\n".join(" | ".join(rng.choice(["aa", "bb", "cc"]) for _ in range(9)) + " $$$ ###" for _ in range(rng.randint(1, 6)))
    rows = [(i, good() if i % 3 else bad()) for i in range(400)] + [(1000, None), (1001, ""), (None, "x"), (1002, "\n\n\n"), (1003, "w " * 50_000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(bool(i % 3))) for i in range(400)] + [(None, 1), (5000, None)], "doc_id long, quality int")
    model = quality_crf.fit(docs, labels, sample=100)
    out = {r.doc_id: r for r in quality_crf.score(docs, model).collect()}
    assert len(out) == len(rows) and all(0 <= r.score <= 1 for r in out.values())
    assert all(out[i].predicted == bool(i % 3) for i in range(400)) and all(out[i].held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i in range(400))
    kept = quality_crf.keep_good(docs.where("doc_id < 400"), model)
    assert {r.doc_id for r in kept.collect()} == {i for i in range(400) if i % 3}
    assert quality_crf.fit(docs, labels.where("quality = 1")).constant == 1.0 and quality_crf.fit(docs, labels.limit(0)).constant == 0.5


def test_crf_marginals_match_enumeration():
    from itertools import product

    rng = np.random.default_rng(1)
    crf = quality_crf.LineCRF(rng.normal(size=quality_crf.N_FEATURES), rng.normal(size=(2, 2)))
    x, first = rng.normal(size=(9, quality_crf.N_FEATURES)) / 5, np.array([0, 4, 5])
    good, _, _ = crf.marginals(x, first)
    for a, b in ((0, 4), (4, 5), (5, 9)):
        total, ones = 0.0, np.zeros(b - a)
        for labels in product((0, 1), repeat=b - a):
            e = sum(x[a + t] @ crf.weights for t in range(b - a) if labels[t]) + sum(crf.moves[labels[t], labels[t + 1]] for t in range(b - a - 1))
            total += np.exp(e)
            ones += np.exp(e) * np.array(labels)
        assert np.allclose(good[a:b], ones / total)


def test_segments_give_the_chains_marginals():
    rng = np.random.default_rng(2)
    crf = quality_crf.LineCRF(rng.normal(size=quality_crf.N_FEATURES), 2 * rng.normal(size=(2, 2)))
    x, first = rng.normal(size=(2400, quality_crf.N_FEATURES)), np.array([0, 1, 256, 513, 600, 2399])
    assert np.allclose(crf.marginals(x, first)[0], crf.good(x @ crf.weights, first), atol=1e-9)


def test_line_features_do_not_depend_on_pieces(monkeypatch):
    rng = random.Random(3)
    texts = ["\n".join("x y zz! A1 |".split()[rng.randrange(5)] * rng.randint(0, 9) for _ in range(rng.randint(0, 30))).encode() for _ in range(50)] + [b"", b"\n", b"\n\n\n", b"a" * 500, b"q\n" * 400]
    whole = quality_crf.line_features(texts)
    for piece in (16, 100):
        monkeypatch.setattr(quality_crf, "_PIECE", piece)
        assert all(np.allclose(a, b) for a, b in zip(quality_crf.line_features(texts), whole, strict=True))
    monkeypatch.undo()
    model = quality_crf.QualityModel(quality_crf.LineCRF(np.random.default_rng(4).normal(size=quality_crf.N_FEATURES), np.eye(2)), 3.0, -1.0)
    x, size, first = whole
    good = model.crf.marginals(x, first)[0]
    mean = np.add.reduceat(good * size, first) / np.add.reduceat(size, first)
    score, lines = model.score(texts)
    assert np.allclose(score, 1 / (1 + np.exp(1 - 3 * mean))) and lines.sum() == len(x)


def test_training_reads_long_texts_and_loses_no_class(spark):
    good, bad = "the sea was calm and wide.\n" * 900, "aa | bb | cc $$$ ###\n" * 1200
    docs = spark.createDataFrame([(i, good if i % 2 else bad) for i in range(40)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, quality int")
    for budget in (8 << 20, 100):
        model = quality_crf.fit(docs, labels, sample_bytes=budget)
        assert model.constant is None and all(r.predicted == r.doc_id % 2 for r in quality_crf.score(docs, model).collect())


def test_memory_of_a_long_text_is_bounded():
    """A text of 64 MB, and one of two million empty lines."""
    import resource

    model = quality_crf.QualityModel(quality_crf.LineCRF(np.full(quality_crf.N_FEATURES, 0.01), np.eye(2)), 1.0, 0.0)
    model.score([b"a line of text\n" * 1000])
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    score, lines = model.score([b"some words of a line that goes on until it is about as long as lines are.\n" * 860_000, b"\n" * 2_000_000])
    assert lines.tolist() == [860_000, 2_000_000] and resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 700 << 10


def test_license_scan(spark):
    rows = [
        (1, "src/LICENSE", "Permission is hereby granted, free of charge, to any person\nobtaining a copy of this software and associated documentation files"),
        (2, "src/a/b/main.py", "print(1)"),
        (3, "src/a/NOTICE", "# Licensed under the Apache License, Version 2.0"),
        (4, "other/x.py", "nothing here"),
        (5, "src/x.py", None),
        (6, None, "Released under the MIT License."),
        (7, "top.txt", "the license of the bird"),
    ]
    got = {r.doc_id: r for r in licenses.scan(spark.createDataFrame(rows, "doc_id long, path string, text string")).collect()}
    assert (got[1].license, got[3].license, got[6].license, got[7].license) == ("MIT", "Apache-2.0", "MIT", None)
    assert (got[2].effective_license, got[2].inherited_from) == ("Apache-2.0", "src/a")
    assert (got[5].effective_license, got[5].inherited_from) == ("MIT", "src") and got[4].effective_license is None


MIT_FILE = """MIT License

Copyright (c) 2031 Some Body. All rights reserved.

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.
"""


def test_licence_files_tags_and_negative_ids(spark):
    one_line = " ".join(MIT_FILE.split("\n\n")[2].split())
    rows = [(1, "a/LICENSE", MIT_FILE), (2, "b/x.py", one_line), (3, "c/x.py", "# SPDX-License-Identifier: MIT\nimport os"), (4, "d/x.py", "// SPDX-License-Identifier: Apache-2.0"), (5, "e/x.py", "SPDX-License-Identifier: Sleepycat"), (6, "f/x", "Copyright X. All rights reserved."), (7, "g/x", "GNU GENERAL PUBLIC LICENSE\n  Version 3, 29 June 2007\n\nPreamble")]
    rows += [(100 + i, f"z/{i}", f"plain text of a bird number {i}") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, path string, text string").selectExpr("*", "'x' AS license", "1 AS score", "'d' AS directory", "'n' AS name")
    got = {r.doc_id: r.license for r in licenses.scan(df).collect()}
    assert [got[i] for i in range(1, 8)] == ["MIT", "MIT", "MIT", "Apache-2.0", None, "Proprietary", "GPL-3.0"] and all(got[100 + i] is None for i in range(60))
    from encplan.llm import queries

    folder = str(spark.conf.get("spark.checkpoint.dir", None) or "/tmp") + "/licence-table"
    spark.createDataFrame([(-3, "en", "s", "x"), (-8, "en", None, None), (None, None, None, MIT_FILE)], "doc_id long, lang string, source string, text string").write.mode("overwrite").parquet(f"{folder}/documents.parquet")
    assert queries.op6_license_scan(spark, folder).count() == 3


def test_licence_scores_match_plain_tfidf():
    """Every part against every template by dictionaries; the heavy words lose nothing at any threshold."""
    import math

    rng = random.Random(5)
    pool = [w for some in licenses.TEMPLATES.values() for t in some for w in t.split()] + ["bird", "sea", "x"] * 40
    files = ["\n".join(" ".join(rng.choice(pool) for _ in range(rng.randint(0, 9))) for _ in range(rng.randint(1, 7))) for _ in range(60)]
    for name, some in licenses.TEMPLATES.items():
        for t in some:
            words = t.split()
            for k in range(0, len(words), 3):
                if rng.random() < 0.4:
                    words[k] = "other"
            files.append("x\n\n# " + " ".join(words) + "\n" + rng.choice(files))
    split = lambda t: re.findall("[a-z0-9]+", t.lower())
    grams = lambda t: (w := split(t)) + list(zip(w, w[1:]))
    names = [(n, t, "") for n, some in licenses.TEMPLATES.items() for t in some] + [(n, "SPDX-License-Identifier: " + n, " ".join(split(n))) for n in licenses.TEMPLATES if n != "Proprietary"]
    known = {g for _, t, _ in names for g in grams(t)}
    held = [set(grams(f)) for f in files]
    idf = {g: math.log((1 + len(files)) / (1 + sum(g in h for h in held))) + 1 for g in known}
    other = (math.log1p(len(files)) + 1) / 2

    def vector(t):
        out = {}
        for g in grams(t):
            out[g] = out.get(g, 0) + idf.get(g, 0)
        return out, sum(g not in known for g in grams(t)) * other**2

    def plain(text, threshold):
        lines, found = text.split("\n"), []
        some = [text, *(" ".join(lines[a:b]) for a in range(len(lines)) for b in range(a + 1, a + 4)), *(" ".join(p.split("\n")) for p in re.split(r"\n(?:\s*\n)+|\n\s*\n", text))]
        for part in some:
            v, extra = vector(part)
            own = math.sqrt(sum(x * x for x in v.values()) + extra)
            for n, t, need in names:
                w, _ = vector(t)
                c = round(sum(x * w.get(g, 0) for g, x in v.items()) / own / math.sqrt(sum(x * x for x in w.values())), 9) if own else 0
                if c >= threshold and f" {need} " in f" {' '.join(split(part))} " or c >= threshold and not need:
                    found.append((n == "Proprietary", -c, n))
        return (-min(found)[1], min(found)[2]) if found else (0.0, None)

    counts = {(" ".join(g) if isinstance(g, tuple) else g).encode(): sum(g in h for h in held) for g in known}
    for threshold in (0.75, 0.45):
        space = licenses.TemplateSpace().weigh(counts, len(files), threshold)
        got = [space.scan(f.encode()) for f in files]
        want = [plain(f, threshold) for f in files]
        assert [g[1] for g in got] == [w[1] for w in want] and np.allclose([g[0] for g in got], [w[0] for w in want], atol=2e-9) and sum(w[1] is not None for w in want) > 15


def test_alignment_matches_plain_dynamic_program():
    rng = random.Random(8)
    for _ in range(60):
        a, b = ([rng.randrange(4) for _ in range(rng.randint(1, 14))] for _ in range(2))
        best = 0
        h = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                h[i][j] = max(0, h[i - 1][j - 1] + (1 if a[i - 1] == b[j - 1] else -1), h[i - 1][j] - 1, h[i][j - 1] - 1)
                best = max(best, h[i][j])
        score, start, stop = decontaminate.align(np.array(a, dtype=np.uint64), np.array(b, dtype=np.uint64))
        assert score == best and 0 <= start <= stop <= len(b)


def test_decontamination(spark):
    rng = random.Random(6)
    some = lambda n: [f"w{rng.randrange(5000)}" for _ in range(n)]
    items = [(i, some(30)) for i in range(20)]
    docs, want = [], set()
    for d in range(120):
        words = some(150)
        if d % 3 == 0:
            i = 0 if d % 2 else d % 20
            passage = list(items[i][1])
            if d % 9 == 0:
                for k in (4, 11, 19):
                    passage[k] = "edited"
                del passage[25]
            words[60:60] = [w.upper() + "," if d % 4 == 0 else w for w in passage]
            want.add((d, i))
        docs.append((d, " ".join(words)))
    docs += [(500, None), (501, ""), (502, "w1")]
    frame = spark.createDataFrame(docs, "doc_id long, text string").selectExpr("*", "'e' AS item_id")
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items] + [(90, None), (91, ""), (None, "x y z")], "item_id long, text string")
    for block in (4 << 20, 200):
        got = decontaminate.matches(frame, bench, block_bytes=block).collect()
        assert {(r.doc_id, r.item_id) for r in got} == want and all(r.stop_word - r.start_word >= 28 for r in got)
    clean = decontaminate.drop_contaminated(frame, bench)
    assert clean.columns == frame.columns and {r.doc_id for r in clean.collect()} == {d for d, _ in docs} - {d for d, _ in want}
    assert decontaminate.matches(frame, bench.limit(0)).count() == 0


def test_decontamination_of_single_edited_and_partial_copies(spark):
    """Items that leaked once: most of their n-grams are in no document, and the rest must be enough."""
    rng = random.Random(11)
    some = lambda n: [f"w{rng.randrange(9000)}" for _ in range(n)]
    items = [some(rng.choice((30, 40, 55))) for _ in range(90)]
    docs, want = [], {}
    for i, item in enumerate(items):
        passage = list(item)
        if i % 3 == 2:  # a part
            passage = passage[len(item) // 4 : len(item) // 4 + len(item) // 2]
        else:  # words replaced: 15 or 25 of 100
            for k in rng.sample(range(len(item)), len(item) * (15, 25)[i % 3] // 100):
                passage[k] = f"edit{k}"
        words = some(60) + passage + some(60)
        docs.append((i, " ".join(words)))
        code = {w: n for n, w in enumerate(dict.fromkeys([*words, *item]))}
        score = decontaminate.align(*(np.array([code[w] for w in x], dtype=np.uint64) for x in (item, words)))[0] / len(item)
        if score >= 0.4:
            want[i] = score
    assert len(want) > 75
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(items)], "item_id long, text string")
    got = decontaminate.matches(frame, bench).collect()
    assert {(r.doc_id, r.item_id): r.score for r in got} == {(i, i): s for i, s in want.items()}


def test_every_alignment_over_the_threshold_is_found(spark):
    """All documents with all items by a plain program: no pair that reaches the threshold is missed, none is added, at any threshold."""
    rng = random.Random(21)
    some = lambda n: [f"w{min(rng.randrange(60), rng.randrange(60))}" for _ in range(n)]
    items = [(i, some(rng.choice((3, 5, 8, 20, 33)))) for i in range(25)]
    docs = []
    for d in range(90):
        words = some(rng.randint(0, 60))
        if d % 2:
            passage = list(rng.choice(items)[1])
            for _ in range(rng.randrange(1 + len(passage))):
                k = rng.randrange(len(passage))
                passage[k : k + 1] = rng.choice(([], ["new"], [passage[k], "put"], [passage[k]]))
                passage = passage or ["new"]
            words[len(words) // 2 : len(words) // 2] = passage
        docs.append((d, words))
    frame = spark.createDataFrame([(d, " ".join(w)) for d, w in docs], "doc_id long, text string")
    bench = spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id long, text string")
    code = {f"w{i}": i for i in range(60)} | {"new": 90, "put": 91}
    scores = {(d, i): decontaminate.align(np.array([code[x] for x in w]), np.array([code[x] for x in t]))[0] / len(w) for d, t in docs for i, w in items if t}
    for threshold in (0.4, 0.75, 1.0):
        got = {(r.doc_id, r.item_id): r.score for r in decontaminate.matches(frame, bench, threshold).collect()}
        assert got == {k: s for k, s in scores.items() if s >= threshold} and got


def test_given_benchmark_against_all_pairs(spark):
    """The smallest tables: 200 documents with 40 items, all pairs aligned."""
    from encplan.llm.common import table

    docs, bench = (table(spark, "/root/testdata/sf0.001", n) for n in ("documents", "benchmark"))
    names: dict[bytes, int] = {}
    split = lambda t: np.array([names.setdefault(w, len(names)) for w in decontaminate.folded((t or "").encode()).split()], dtype=np.int64)
    texts, items = [(r.doc_id, split(r.text)) for r in docs.collect()], [(r.item_id, split(r.text)) for r in bench.collect()]
    want = set()
    for d, t in texts:
        for i, w in items:
            if len(np.intersect1d(t, w)) >= 0.4 * len(np.unique(w)) * 0.5 and len(t) and decontaminate._best(w, t, 1, -1, -1)[0] >= 0.4 * len(w):
                want.add((d, i))
    assert {(r.doc_id, r.item_id) for r in decontaminate.matches(docs, bench).collect()} == want and want


def test_bands_grow_with_the_corpus():
    assert simhash.bands_for(0) == simhash.bands_for(10**6) == (64, 12)
    for n in (10**7, 10**9, 10**11):
        bands, bits = simhash.bands_for(n)
        assert n / 2**bits <= 256 and (1 - 0.85**bits) ** bands <= 1e-4


def test_recall_of_inexact_near_copies(spark):
    """Copies with edits all over, of 20 to 900 words: of the pairs that are 0.8 alike by their true shingle sets, and no exact copies, 0.9 must share a group."""
    rng = random.Random(31)
    rows, sets = [], []
    for _ in range(60):
        words = [f"r{rng.randrange(10**6)}" for _ in range(rng.choice((20, 60, 150, 400, 900)))]
        for _ in range(4):
            copy = list(words)
            for k in rng.sample(range(len(copy)), max(1, int(len(copy) * rng.choice((0.004, 0.008, 0.012, 0.018))))):
                copy[k] = f"s{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(copy)))
            sets.append({tuple(copy[k : k + 5]) for k in range(len(copy) - 4)})
    got = {r.doc_id: r.component_id for r in simhash.near_copy_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    pairs = [(i, j) for g in range(0, len(rows), 4) for i in range(g, g + 4) for j in range(i + 1, g + 4) if sets[i] != sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    found = sum(got[i] == got[j] for i, j in pairs)
    print(f"near copies: {found} of {len(pairs)} inexact pairs found")
    assert len(pairs) > 80 and found >= 0.9 * len(pairs)
    assert all(len({i // 4 for i in got if got[i] == c}) == 1 for c in set(got.values()))


def test_clashing_columns(spark):
    """Extra columns named like the operators' own, for every operator and every stage that keeps columns."""
    rows = [(i, f"text of number {i}\nwith lines {i % 3}", f"s{i % 3}", "en") for i in range(30)] + [(None, None, None, None), (3, "", "s1", "en")]
    own = ("part", "data", "media", "n_bytes", "feature", "wave", "score", "label", "n_lines", "path", "license", "directory", "code", "rep", "component_id", "block", "payload", "size", "hash", "target", "_h", "_z", "mark", "item", "bucket")
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string").selectExpr("*", *(f"'x' AS {c}" for c in own))
    P = pytest.importorskip("encplan._tokenizer_assets")
    labels = spark.createDataFrame([(i, i % 2, "y") for i in range(30)], "doc_id long, quality int, text string")
    model = quality_crf.fit(docs, labels)
    bench = spark.createDataFrame([(1, "some words that no document has", "z")], "item_id long, text string, doc_id string")
    for frame in (
        tokens.read_shards(tokens.write_shards(docs, P.path("byte_bpe_50k.json"))),
        media.digest(docs),
        quality_crf.score(docs, model),
        licenses.scan(docs),
        simhash.near_components(docs),
        simhash.near_copy_groups(docs.where("doc_id IS NOT NULL")),
        substring_dedup.dedup_words(docs),
        suffix_dedup.dedup_bytes(docs),
        mixing.mix(docs),
    ):
        assert frame.count() in (31, 32)
    assert warc.round_trip(docs.selectExpr("doc_id AS page_id", "source AS url", "text AS html", "data", "part", "payload")).count() == 32
    assert decontaminate.matches(docs, bench).count() == 0
    for kept in (quality_crf.keep_good(docs, model), simhash.keep_one(docs), decontaminate.drop_contaminated(docs, bench), mixing.take(docs.drop("size", "hash", "target"))):
        assert kept.columns[:4] == docs.columns[:4] and kept.count() > 0


def test_mixing(spark):
    rng = random.Random(9)
    rows = [(i, "w " * rng.randint(0, 40), "abcde"[min(4, int(rng.expovariate(1)))] if i % 50 else None) for i in range(3000)] + [(9000, None, "empty"), (None, "a b c", "a"), (5, "x y", "a")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").selectExpr("*", "1 AS size", "2 AS hash", "3 AS target")
    got = mixing.mix(df).collect()
    sizes, taken, targets = {}, {}, {}
    for r in got:
        assert r.taken <= 2 * r.size
        sizes[r.source] = sizes.get(r.source, 0) + r.size
        taken[r.source] = taken.get(r.source, 0) + r.taken
        targets[r.source] = r.target
    assert abs(sum(targets.values()) - 1.5 * sum(sizes.values())) < 1e-6
    order = sorted((s for s in sizes if s is not None)) + [None]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    open_ = [s for s in sizes if targets[s] < 2 * sizes[s] - 1e-9]
    assert len({round(targets[s] / weight[s], 6) for s in open_}) <= 1
    for s in sizes:
        assert abs(taken[s] - targets[s]) <= 40
    again = {(r.doc_id, r.size): r.taken for r in mixing.mix(df.repartition(7)).collect()}
    assert again == {(r.doc_id, r.size): r.taken for r in got}
    mixed = mixing.take(df)
    assert mixed.columns == df.columns and mixed.count() == sum(r.copies for r in got)


def test_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, source string")
    assert substring_dedup.dedup_words(docs).count() == 0 and suffix_dedup.dedup_bytes(docs).count() == 0
    assert media.digest(docs).count() == 0 and simhash.near_components(docs).count() == 0 and simhash.near_copy_groups(docs).count() == 0
    assert mixing.mix(docs).count() == 0 and mixing.take(docs).count() == 0
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0
    assert licenses.scan(spark.createDataFrame([], "doc_id long, path string, text string")).count() == 0
    model = quality_crf.fit(docs, spark.createDataFrame([], "doc_id long, quality int"))
    assert quality_crf.score(docs, model).count() == 0
    assert decontaminate.matches(docs, spark.createDataFrame([(1, "a b c d")], "item_id long, text string")).count() == 0
    P = pytest.importorskip("encplan._tokenizer_assets")
    assert tokens.read_shards(tokens.write_shards(docs, P.path("byte_bpe_50k.json"))).count() == 0


def test_placement_is_sparks(spark):
    from pyspark.sql import functions as F

    keys = common.placement(7).tolist()
    got = spark.createDataFrame([(k, i) for i, k in enumerate(keys)], "k long, i int").select("i", F.pmod(F.hash("k"), F.lit(7)).alias("p")).collect()
    assert all(r.i == r.p for r in got)


def test_bucket_joins(spark):
    df = spark.createDataFrame([(i if i % 5 else None, i) for i in range(100)], "doc_id long, x int")
    ids = spark.createDataFrame([(i,) for i in range(0, 100, 7)], "doc_id long")
    assert {r.x for r in common.semi_by_id(df, ids, "doc_id").collect()} == {i for i in range(100) if i % 5 and i % 7 == 0}
    assert {r.x for r in common.anti_by_id(df, ids, "doc_id").collect()} == {i for i in range(100) if not (i % 5 and i % 7 == 0)}


def test_word_batch_bounds():
    batch = rolling.Batch([b"ab cd", b"ef", b"", b" x\ty "])
    assert batch.bound.tolist() == [0, 2, 3, 3, 5]
    assert [batch.raw[a:b] for a, b in zip(batch.start, batch.stop)] == [b"ab", b"cd", b"ef", b"x", b"y"]
