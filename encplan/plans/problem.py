"""The plan problem: disjoint groups that cover the encoders, each with an approach, at least total cost.

A group of one is CASE or a separate join; a larger group is one composite join.  The order of groups does not matter.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from math import inf

from pyspark.sql import DataFrame, SparkSession

from ..spec import EncoderSpec, PipelineGraph


@dataclass(frozen=True)
class Group:
    members: tuple[str, ...]
    approach: str
    cost: float = 0.0


@dataclass(frozen=True)
class TranslationPlan:
    groups: tuple[Group, ...]
    strategy: str = ""
    seconds: float = 0.0
    evaluated: int = 0

    @property
    def cost(self) -> float:
        return sum(g.cost for g in self.groups)

    def key(self):
        """Order of preference among equal costs: fewer groups, then names."""
        return (len(self.groups), tuple(sorted((g.members, g.approach) for g in self.groups)))

    def of(self, approach: str) -> list[Group]:
        return [g for g in self.groups if g.approach == approach]

    def to_df(self, spark: SparkSession, graph: PipelineGraph | None = None) -> DataFrame:
        nuv = {e.name: e.nuv for e in graph.encoders} if graph else {}
        rows = []
        for i, g in enumerate(sorted(self.groups, key=lambda g: g.members)):
            n = 1
            for m in g.members:
                n *= nuv.get(m, 1)
            rows.append((i, g.approach, ",".join(g.members), n, float(g.cost)))
        return spark.createDataFrame(rows, "group_id int, approach string, encoders string, nuv_product bigint, cost double")


class PlanProblem:
    """Encoders as bits of a mask; costs are asked once per group and remembered."""

    def __init__(self, encoders: list[EncoderSpec] | tuple[EncoderSpec, ...], case_cost: Callable, join_cost: Callable, composable: Callable | None = None):
        from ..operators.eligibility import composable as default

        self.encoders = list(encoders)
        self.n = len(self.encoders)
        self._case, self._join = case_cost, join_cost
        self.open = sum(1 << i for i, e in enumerate(self.encoders) if not (composable or default)(e))
        self.cost_calls = 0
        self._known: dict[tuple[int, str], float] = {}

    def members(self, mask: int) -> tuple[str, ...]:
        return tuple(e.name for i, e in enumerate(self.encoders) if mask >> i & 1)

    def _ask(self, mask: int, approach: str) -> float:
        if (mask, approach) not in self._known:
            self.cost_calls += 1
            some = [e for i, e in enumerate(self.encoders) if mask >> i & 1]
            self._known[mask, approach] = self._case(some[0]) if approach == "case" else self._join(some)
        return self._known[mask, approach]

    def case(self, i: int) -> float:
        return self._ask(1 << i, "case")

    def separate(self, i: int) -> float:
        return self._ask(1 << i, "separate")

    def composite(self, mask: int) -> float:
        """Infinite if a member may meet an unseen key or the product is over capacity."""
        return inf if mask & self.open else self._ask(mask, "composite")

    def best(self, mask: int) -> tuple[float, str]:
        """Cheapest way for one group."""
        if mask & (mask - 1):
            return self.composite(mask), "composite"
        i = mask.bit_length() - 1
        case, join = self.case(i), self.separate(i)
        return (case, "case") if case <= join else (join, "separate")

    def plan(self, masks, strategy: str, seconds: float = 0.0, evaluated: int = 0) -> TranslationPlan:
        """masks: (mask, approach or None for the cheapest)."""
        groups = []
        for mask, approach in masks:
            if approach is None:
                cost, approach = self.best(mask)
            else:
                i = mask.bit_length() - 1
                cost = self.composite(mask) if approach == "composite" else self.case(i) if approach == "case" else self.separate(i)
            groups.append(Group(self.members(mask), approach, cost))
        return TranslationPlan(tuple(sorted(groups, key=lambda g: g.members)), strategy, seconds, evaluated)


def bell(n: int) -> int:
    """Partitions of n things, by the triangle in which each row starts with the last entry of the one before."""
    row = [1]
    for _ in range(n):
        nxt = [row[-1]]
        for x in row:
            nxt.append(nxt[-1] + x)
        row = nxt
    return row[0]


def candidates(n: int) -> int:
    """Plans of n encoders: choose those that stay CASE, partition the rest; that is one partition of n + 1 things."""
    return bell(n + 1)


def partitions(mask: int) -> Iterator[list[int]]:
    """Partitions of a mask's bits into groups."""
    if not mask:
        yield []
        return
    low = mask & -mask
    rest = mask ^ low
    part = rest
    while True:
        for others in partitions(rest ^ part):
            yield [low | part, *others]
        if not part:
            return
        part = (part - 1) & rest


def compose(n: int) -> Iterator[tuple[int, list[int]]]:
    """The two-step construction: (encoders that stay CASE, a partition of those that are joined)."""
    full = (1 << n) - 1
    for case in range(full + 1):
        for groups in partitions(full ^ case):
            yield case, groups
