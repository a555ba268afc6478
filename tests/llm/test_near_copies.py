"""The pipeline's near-copy stage: pairs of large sets that share no band are found by their shingles."""

import random

from encplan.llm import simhash


def test_large_near_copies_without_a_common_band(spark, monkeypatch):
    monkeypatch.setattr(simhash, "bands_for", lambda n: (1, 60))  # a band that no two of these share
    rng, docs, pairs = random.Random(5), [], set()
    for k in range(12):
        words = [f"w{rng.randrange(10**6)}" for _ in range(300)]
        other = list(words)
        for at in (40, 120, 200):
            other[at] = f"x{rng.randrange(10**6)}"
        docs += [(2 * k, " ".join(words)), (2 * k + 1, " ".join(other))]
        pairs.add((2 * k, 2 * k + 1))
    codes = [simhash.wide_fingerprint(simhash.shingle_set(t.encode()), simhash.FIRST_WORDS) for _, t in docs]
    value = simhash.band_values(codes, 1, 60)[:, 0]
    assert sum(value[a] != value[b] for a, b in pairs) > 6
    frame = spark.createDataFrame(docs, "doc_id bigint, text string")
    for node in (2048, 1):  # with crowded nodes, too
        got = {r.doc_id: r.component_id for r in simhash.near_copy_groups(frame, node=node).collect()}
        assert got == {d: d - d % 2 for d, _ in docs}
