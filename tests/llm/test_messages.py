"""Operator 1: what a block pays for a message does not grow with the block."""

import random

import numpy as np
import pyarrow as pa

from encplan.llm import repeats, substring_dedup


class Counted:
    """numpy, with the numbers it has added up."""

    def __init__(self):
        self.summed = 0

    def __getattr__(self, name):
        return getattr(np, name)

    def cumsum(self, x, *a, **b):
        self.summed += len(x)
        return np.cumsum(x, *a, **b)


def test_a_block_is_not_summed_up_for_each_part(monkeypatch):
    rng = random.Random(3)
    shared = [" ".join(f"w{rng.randrange(500)}" for _ in range(30)) for _ in range(200)]
    texts = ["   \n  ".join(rng.choice(shared) for _ in range(20)).encode() for _ in range(60)]
    payload = repeats.pack(np.arange(60), np.array([len(t) for t in texts]), np.frombuffer(b"".join(texts), dtype=np.uint8))
    unit, k, cost, runs = substring_dedup.Words(13), 4, {}, {}
    block = repeats.Block([payload], unit, k)
    left = pa.table({"payload": pa.array([payload], pa.binary())})
    for parts in (2, 400):
        part = repeats.part_of(block.gram, parts)
        codes = [(p, repeats.pack(np.full(b - a, repeats.CANDIDATE, dtype=np.uint8))) for p, a, b in repeats.stretches(part)]
        right = pa.table({"target": [p for p, _ in codes], "payload": pa.array([c for _, c in codes], pa.binary())})
        monkeypatch.setattr(substring_dedup, "np", counted := Counted())
        out = repeats._expand(unit, k, parts)((pa.scalar(0),), left, right)
        monkeypatch.setattr(substring_dedup, "np", np)
        cost[parts] = counted.summed
        sent = [repeats.unpack(r["payload"]) for r in out.to_pylist() if r["kind"] == repeats.ITEMS]
        runs[parts] = sorted((int(d), int(s), int(n)) for x in sent for d, s, n in zip(x[1], x[2], x[3], strict=True))
        assert parts == 2 or len(sent) > 100
    assert runs[2] == runs[400]
    assert cost[400] <= cost[2] + len(block.tokens.value)
