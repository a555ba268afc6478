"""The pipeline against a plain version of each stage on the smallest tables."""

import re
import zlib

import numpy as np
import pytest


def test_stages_and_run(spark, sf):
    pytest.importorskip("encplan._tokenizer_assets")
    import corpus_pipeline as C
    from encplan.llm import decontaminate, quality_crf
    from encplan.llm.common import stage, table

    docs = table(spark, sf, "documents")
    columns = docs.columns
    kept = {}
    for name, step in C.STAGES[:-1]:
        before = {r.doc_id: r for r in docs.collect()}
        docs = stage(step(spark, docs, sf), "test")
        assert docs.columns == columns
        rows = docs.collect()
        assert all(before[r.doc_id] == r for r in rows)
        kept[name] = (before, rows)
    before, rows = kept["quality classifier"]
    model = quality_crf.fit(table(spark, sf, "documents"), table(spark, sf, "labels"))
    ids = sorted(before)
    score, _ = model.score([(before[i].text or "").encode() for i in ids])
    assert {r.doc_id for r in rows} == {i for i, s in zip(ids, score) if s >= 0.3}
    # near copies: by true similarity of five-word shingles
    before, rows = kept["simhash near-dedup"]
    sets = {}
    for i, r in before.items():
        w = r.text.encode().lower().split()
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4)))
    left = {r.doc_id for r in rows}
    similar = lambda a, b: len(sets[a] & sets[b]) / max(len(sets[a] | sets[b]), 1)
    ids = sorted(before)
    for n, i in enumerate(ids):
        best = max([similar(i, j) for j in ids[:n]] + [0])
        if best >= 0.8:
            assert i not in left
        if max([similar(i, j) for j in ids if j != i]) < 0.8:
            assert i in left
    before, rows = kept["benchmark decontamination"]
    names = {}
    split = lambda t: np.array([names.setdefault(w, len(names)) for w in decontaminate.folded((t or "").encode()).split()], dtype=np.int64)
    items = [split(r.text) for r in table(spark, sf, "benchmark").collect()]
    held = {i for i, r in before.items() if any(decontaminate._best(w, t, 1, -1, -1)[0] >= 0.4 * len(w) for t in [split(r.text)] for w in items)}
    assert {r.doc_id for r in rows} == set(before) - held and held
    final = C.run(spark, sf).collect()
    mixed = kept["source mixing"][1]
    assert len(final) == len(mixed)
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(C.tokenizer_path())
    want = sorted((r.doc_id, len(e := [*plain.encode(r.text, add_special_tokens=False).ids, 0]), zlib.crc32(np.array(e, dtype="<u4").tobytes())) for r in mixed)
    assert sorted((r.doc_id, r.n_tokens, r.ids_crc32) for r in final) == want
    ordered = sorted(final, key=lambda r: r.start)
    assert [r.start for r in ordered] == [0, *np.cumsum([r.n_tokens for r in ordered])[:-1].tolist()]


def test_every_operator_has_a_query():
    from encplan.llm.queries import QUERIES, SQL

    assert {int(re.match(r"op(\d+)_", n)[1]) for n in QUERIES} == set(range(1, 11)) and set(SQL) <= set(QUERIES)
