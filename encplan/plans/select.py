"""Strategies that choose a translation plan: exhaustive, subset dynamic programming (two forms), no-composite, greedy, adaptive, fixed."""

from __future__ import annotations

import time
from bisect import insort

from .problem import PlanProblem, TranslationPlan, compose

DP_MAX = 16
DP_BELOW = 6


class Deadline(RuntimeError):
    pass


def exhaustive(p: PlanProblem, deadline_s: float = 3600.0) -> TranslationPlan:
    """Every designation with every partition of the joined encoders."""
    began, best, n = time.perf_counter(), None, 0
    for case, groups in compose(p.n):
        n += 1
        if n % 1024 == 0 and time.perf_counter() - began > deadline_s:
            raise Deadline(f"{n} plans in {deadline_s} s")
        masks = [(1 << i, "case") for i in range(p.n) if case >> i & 1] + [(g, "composite" if g & (g - 1) else "separate") for g in groups]
        total = sum(p.case(m.bit_length() - 1) if a == "case" else p.separate(m.bit_length() - 1) if a == "separate" else p.composite(m) for m, a in masks)
        if best is None or total <= best[0]:
            found = p.plan(masks, "exhaustive")
            if best is None or (total, found.key()) < (best[0], best[1].key()):
                best = (total, found)
    found = best[1] if best else p.plan([], "exhaustive")
    return TranslationPlan(found.groups, "exhaustive", time.perf_counter() - began, n)


def _limit(p: PlanProblem, deadline_s: float | None) -> None:
    if p.n > DP_MAX and deadline_s is None:
        raise ValueError(f"{p.n} encoders: subset planning without a deadline is limited to {DP_MAX}, use the greedy")


def _late(began: float, deadline_s: float | None, mask: int) -> None:
    if deadline_s is not None and time.perf_counter() - began > deadline_s:
        raise Deadline(f"{mask} subsets in {deadline_s} s")


def by_group(p: PlanProblem, deadline_s: float | None = None) -> TranslationPlan:
    """best[S] = cheapest group that holds S's lowest encoder, plus best of what is left."""
    _limit(p, deadline_s)
    began, evaluated = time.perf_counter(), 0
    best: list[tuple[float, int]] = [(0.0, 0)]
    for mask in range(1, 1 << p.n):
        _late(began, deadline_s, mask)
        low = mask & -mask
        rest = mask ^ low
        part, found = rest, None
        while True:
            group = low | part
            cost = p.best(group)[0] + best[mask ^ group][0]
            evaluated += 1
            if found is None or cost < found[0] or (cost == found[0] and bin(group).count("1") > bin(found[1]).count("1")):
                found = (cost, group)
            if not part:
                break
            part = (part - 1) & rest
        best.append(found)
    masks, mask = [], (1 << p.n) - 1
    while mask:
        masks.append((best[mask][1], None))
        mask ^= best[mask][1]
    return p.plan(masks, "dp", time.perf_counter() - began, evaluated)


def by_split(p: PlanProblem, deadline_s: float | None = None) -> TranslationPlan:
    """best[S] = S as one group, or the best of two parts; the part with S's lowest encoder is enumerated, so no split is seen twice."""
    _limit(p, deadline_s)
    began, evaluated = time.perf_counter(), 0
    best: list[tuple[float, int]] = [(0.0, 0)]
    for mask in range(1, 1 << p.n):
        _late(began, deadline_s, mask)
        cost, split = p.best(mask)[0], 0
        low = mask & -mask
        rest = mask ^ low
        part = (rest - 1) & rest if rest else 0
        while rest:
            left = low | part
            evaluated += 1
            both = best[left][0] + best[mask ^ left][0]
            if both < cost:
                cost, split = both, left
            if not part:
                break
            part = (part - 1) & rest
        best.append((cost, split))

    def leaves(mask: int) -> list:
        if not mask:
            return []
        split = best[mask][1]
        return leaves(split) + leaves(mask ^ split) if split else [(mask, None)]

    return p.plan(leaves((1 << p.n) - 1), "dp_split", time.perf_counter() - began, evaluated)


def local_only(p: PlanProblem) -> TranslationPlan:
    """The cheaper of CASE and separate join for each encoder; no composites."""
    began = time.perf_counter()
    return p.plan([(1 << i, None) for i in range(p.n)], "local", time.perf_counter() - began, 2 * p.n)


def greedy(p: PlanProblem, revisit_case: bool = False) -> TranslationPlan:
    """Designate each encoder, then merge the two smallest join groups while that lowers the cost.

    Groups wait in order of their number of combined keys: a small product is cheap to build and to probe.  The first merge that does not
    pay ends the search.  ``revisit_case`` then tries to pull each CASE encoder into the smallest group (not in the original method).
    """
    began, evaluated = time.perf_counter(), 0
    nuv = [max(e.nuv, 1) for e in p.encoders]
    cases, alone, queue = [], [], []
    for i in range(p.n):
        evaluated += 2
        if p.best(1 << i)[1] == "case":
            cases.append(1 << i)
        elif p.open >> i & 1:
            alone.append(1 << i)
        else:
            insort(queue, (nuv[i], 1 << i))
    cost = lambda m: p.composite(m) if m & (m - 1) else p.separate(m.bit_length() - 1)
    while len(queue) > 1:
        (a, x), (b, y) = queue[:2]
        evaluated += 1
        if p.composite(x | y) >= cost(x) + cost(y):
            break
        del queue[:2]
        insort(queue, (a * b, x | y))
    if revisit_case and queue:
        for mask in list(cases):
            size, group = queue[0]
            i = mask.bit_length() - 1
            evaluated += 1
            if p.composite(mask | group) < p.case(i) + cost(group):
                cases.remove(mask)
                del queue[0]
                insort(queue, (size * nuv[i], mask | group))
    masks = [(m, "case") for m in cases] + [(m, "separate") for m in alone] + [(m, "composite" if m & (m - 1) else "separate") for _, m in queue]
    return p.plan(masks, "greedy", time.perf_counter() - began, evaluated)


def adaptive(p: PlanProblem, dp_below: int = DP_BELOW) -> TranslationPlan:
    """Exact for few encoders, greedy for many."""
    return by_group(p) if p.n < dp_below else greedy(p)


def fixed(p: PlanProblem, approach: str) -> TranslationPlan:
    """All encoders the same way: case, separate, array or map."""
    from .problem import Group

    groups = tuple(Group((e.name,), approach, p.case(i) if approach == "case" else p.separate(i)) for i, e in enumerate(p.encoders))
    return TranslationPlan(groups, f"all_{approach}")


def single_composite(p: PlanProblem) -> TranslationPlan:
    """One product of all; encoders that may meet unseen keys stay separate joins."""
    full = (1 << p.n) - 1
    closed = full & ~p.open
    masks = [(1 << i, "separate") for i in range(p.n) if p.open >> i & 1]
    if closed:
        masks.append((closed, "composite" if closed & (closed - 1) else "separate"))
    return p.plan(masks, "single_composite")


STRATEGIES = {"exhaustive": exhaustive, "dp": by_group, "dp_split": by_split, "local": local_only, "greedy": greedy, "adaptive": adaptive}


class PlanCache:
    """Chosen plans by (graph, order of magnitude of the rows, engine profile): repeated runs do not choose again."""

    def __init__(self):
        self._plans: dict = {}
        self.hits = 0

    @staticmethod
    def key(graph, rows: float, profile: str = "default"):
        import hashlib

        names = "|".join(f"{e.name}:{e.kind}:{e.key}:{e.nuv}:{e.width}:{e.closed}" for e in graph.encoders)
        return hashlib.sha256(f"{graph.name}|{names}".encode()).hexdigest(), int(max(rows, 1)).bit_length() // 3, profile

    def get(self, graph, rows: float, choose, profile: str = "default") -> TranslationPlan:
        key = self.key(graph, rows, profile)
        if key in self._plans:
            self.hits += 1
        else:
            self._plans[key] = choose()
        return self._plans[key]
