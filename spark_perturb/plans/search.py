"""Carving, ordering and merging: how a histogram becomes a split. Plain Python; no step looks at rows."""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass, field

from spark_perturb.functions import params

_EPS = 1e-12
Histogram = dict[int, int]


def protected_values(hist: Histogram, prior_cap: float) -> set[int]:
    """Values whose share of all rows is at most ``prior_cap``."""
    total = sum(hist.values())
    return {c for c, f in hist.items() if f <= prior_cap * total + _EPS * total}


def attained_cap(hist: Histogram, protected: set[int]) -> float:
    """Largest share of a protected value; 0 if none occurs."""
    return max((f for c, f in hist.items() if c in protected), default=0) / max(1, sum(hist.values()))


def is_balanced(hist: Histogram, theta: int, protected: set[int]) -> bool:
    """No protected value has more than one row in ``theta``."""
    return all(f * theta <= sum(hist.values()) for c, f in hist.items() if c in protected)


def spread_level(hist: Histogram, protected: set[int]) -> int:
    """The largest ``theta`` for which the table is balanced; 0 if it holds no protected value."""
    top = max((f for c, f in hist.items() if c in protected), default=0)
    return sum(hist.values()) // top if top else 0


def carve_blocks(hist: Histogram, theta: int, protected: set[int] | None = None, remainder: str = "single") -> list[Histogram]:
    """Balanced blocks with few values each.

    Each block takes the same number of rows, as many as leave the rest balanced, of the ``theta`` most frequent
    protected values left; with fewer protected values than that, rows of the most frequent other values fill it up.
    When nothing more can be taken, or only unprotected rows are left, the rest is the last block (``single``) or one
    block for each value (``per_value``). Equal frequencies: the smaller code first.
    """
    if theta < 1:
        return [dict(hist)] if hist else []
    keep = set(hist) if protected is None else protected
    live = [(-f, c) for c, f in hist.items() if f and c in keep]
    other = [(-f, c) for c, f in hist.items() if f and c not in keep]
    heapq.heapify(live)
    heapq.heapify(other)
    rows = sum(hist.values())
    blocks: list[Histogram] = []
    while live:
        top = [heapq.heappop(live) for _ in range(min(theta, len(live)))]
        following = -live[0][0] if live else 0
        height = min(-top[-1][0], rows // theta - following)
        lack = (theta - len(top)) * height
        if height <= 0 or lack > -sum(f for f, _ in other):
            for item in top:
                heapq.heappush(live, item)
            break
        block = {c: height for _, c in top}
        for f, c in top:
            if f + height < 0:
                heapq.heappush(live, (f + height, c))
        while lack > 0:
            f, c = heapq.heappop(other)
            take = min(lack, -f)
            block[c] = take
            lack -= take
            if f + take < 0:
                heapq.heappush(other, (f + take, c))
        rows -= sum(block.values())
        blocks.append(block)
    rest = {c: -f for f, c in sorted(live + other, key=lambda x: x[1])}
    if rest:
        blocks += [rest] if remainder == "single" else [{c: f} for c, f in rest.items()]
    return blocks


def overlap(blocks: list[Histogram]) -> dict[tuple[int, int], int]:
    """Entries (i, j, sum of products of counts) of the symmetric overlap matrix, without zeros."""
    at: dict[int, list[int]] = {}
    for i, b in enumerate(blocks):
        for c in b:
            at.setdefault(c, []).append(i)
    out: dict[tuple[int, int], int] = {}
    for c, holders in at.items():
        for i in holders:
            for j in holders:
                out[i, j] = out.get((i, j), 0) + blocks[i][c] * blocks[j][c]
    return out


def order_blocks(blocks: list[Histogram], reverse: bool = True) -> list[int]:
    """A sequence in which neighbours share values: breadth first from blocks of few neighbours, low degrees first,
    reversed. Seeds with equally many neighbours: the larger index; neighbours: by degree, then index."""
    near: list[set[int]] = [set() for _ in blocks]
    for i, j in overlap(blocks):
        if i != j:
            near[i].add(j)
    seen: set[int] = set()
    out: list[int] = []
    for seed in sorted(range(len(blocks)), key=lambda i: (len(near[i]), -i)):
        if seed in seen:
            continue
        seen.add(seed)
        queue = [seed]
        for i in queue:
            new = sorted(near[i] - seen, key=lambda j: (len(near[j]), j))
            seen.update(new)
            queue.extend(new)
        out += queue
    return out[::-1] if reverse else out


def band_stats(order: list[int], blocks: list[Histogram]) -> dict[str, int]:
    """Bandwidth, envelope and shared values of neighbours of an order."""
    place = {b: k for k, b in enumerate(order)}
    pairs = [(place[i], place[j]) for i, j in overlap(blocks) if i != j]
    first = {k: min([k, *(j for i, j in pairs if i == k)]) for k in range(len(order))}
    return {
        "bandwidth": max((abs(i - j) for i, j in pairs), default=0),
        "envelope": sum(k - f for k, f in first.items()),
        "shared": sum(len(blocks[a].keys() & blocks[b].keys()) for a, b in zip(order, order[1:], strict=False)),
    }


def run_error(n: int, m: int, top: int, post_cap: float, delta: float) -> float:
    """Error bound of a sub-table whose most frequent protected value has ``top`` rows; infinite if its share reaches
    the posterior cap. Without protected rows nothing needs noise and the limit of the bound holds."""
    if not top:
        return params.confidence_factor(delta) / math.sqrt(n)
    attained = top / n
    if attained >= post_cap - _EPS:
        return math.inf
    return params.error_bound(n, m, params.max_amp(attained, post_cap), delta)


def merge_blocks(blocks: list[Histogram], order: list[int], protected: set[int], post_cap: float, delta: float = 0.05, max_run: int | None = None) -> tuple[list[list[int]], float, int]:
    """(runs of the order, their bound, cells): the runs whose size-weighted error is least, by dynamic programming
    over the places of the cuts. A run's counts grow block by block, so a cell costs the block's own values."""
    total = sum(sum(b.values()) for b in blocks)
    t = len(order)
    best, cut = [0.0] + [math.inf] * t, [0] * (t + 1)
    cells = 0
    for end_from in range(t):  # runs that begin here
        if math.isinf(best[end_from]):
            continue
        counts: Histogram = {}
        n = top = 0
        for k in range(end_from, t if max_run is None else min(t, end_from + max_run)):
            cells += 1
            for c, f in blocks[order[k]].items():
                counts[c] = counts.get(c, 0) + f
                n += f
                if c in protected:
                    top = max(top, counts[c])
            cost = best[end_from] + n / total * run_error(n, len(counts), top, post_cap, delta)
            if cost < best[k + 1] - 1e-15:
                best[k + 1], cut[k + 1] = cost, end_from
    if t and math.isinf(best[t]):
        raise ValueError("no feasible split: some run's protected share reaches the posterior cap whatever the cuts")
    runs, end = [], t
    while end:
        runs.append(order[cut[end] : end])
        end = cut[end]
    return runs[::-1], best[t], cells


def split_bound(parts: list[Histogram], protected: set[int], post_cap: float, delta: float = 0.05) -> float:
    """Size-weighted error bound of sub-tables of these counts; infinite if one is infeasible."""
    total = sum(sum(p.values()) for p in parts)
    return sum(n / total * run_error(n, len(p), max((f for c, f in p.items() if c in protected), default=0), post_cap, delta) for p in parts if (n := sum(p.values())))


def pooled(blocks: list[Histogram], run: list[int]) -> Histogram:
    counts: Histogram = {}
    for b in run:
        for c, f in blocks[b].items():
            counts[c] = counts.get(c, 0) + f
    return counts


def exhaustive_cut(blocks: list[Histogram], order: list[int], protected: set[int], post_cap: float, delta: float = 0.05, most: int = 12) -> tuple[int, float] | None:
    """(sub-tables, bound) of the best of all cuts of the order into runs; None beyond ``most`` blocks."""
    t = len(order)
    if not 0 < t <= most:
        return None
    best = (0, math.inf)
    for mask in range(1 << (t - 1)):
        at = [0, *(k + 1 for k in range(t - 1) if mask >> k & 1), t]
        found = split_bound([pooled(blocks, order[a:b]) for a, b in zip(at, at[1:], strict=False)], protected, post_cap, delta)
        if found < best[1]:
            best = (len(at) - 1, found)
    return best


def exhaustive_partition(blocks: list[Histogram], protected: set[int], post_cap: float, delta: float = 0.05, most: int = 8) -> tuple[int, float] | None:
    """(sub-tables, bound) of the best of all partitions of the blocks, in any order; None beyond ``most`` blocks."""
    if not 0 < len(blocks) <= most:
        return None
    best = (0, math.inf)

    def place(k: int, parts: list[list[int]]) -> None:
        nonlocal best
        if k == len(blocks):
            found = split_bound([pooled(blocks, p) for p in parts], protected, post_cap, delta)
            if found < best[1]:
                best = (len(parts), found)
            return
        for p in parts:
            p.append(k)
            place(k + 1, parts)
            p.pop()
        place(k + 1, [*parts, [k]])

    place(0, [])
    return best


@dataclass
class SubTable:
    """A sub-table's parameters. amp is infinite and keep 1 where it holds no protected value."""

    sub_id: int
    counts: Histogram
    attained: float
    amp: float
    keep: float
    swap: float

    @property
    def n(self) -> int:
        return sum(self.counts.values())

    @property
    def domain(self) -> list[int]:
        return sorted(self.counts)


def sub_table(sub_id: int, counts: Histogram, protected: set[int], post_cap: float) -> SubTable:
    """Parameters from a sub-table's counts: attained cap, ratio, keep and swap probability."""
    attained = attained_cap(counts, protected)
    if attained == 0:
        return SubTable(sub_id, counts, 0.0, math.inf, 1.0, 0.0)
    if attained >= post_cap:
        raise ValueError(f"sub-table {sub_id}: attained share {attained:.6g} is not below the posterior cap {post_cap:.6g}")
    amp, m = params.max_amp(attained, post_cap), len(counts)
    return SubTable(sub_id, counts, attained, amp, params.solve_keep(m, amp), params.solve_swap(m, amp))


@dataclass
class SplitPlan:
    """A split and what it was made for. ``counts`` and ``attained`` are private; see ``sources.export_public_plan``."""

    subs: list[SubTable]
    blocks: list[Histogram]
    order: list[int]
    runs: list[list[int]]
    protected: set[int]
    prior_cap: float
    post_cap: float
    delta: float
    theta: int = 0
    stats: dict = field(default_factory=dict)

    @property
    def bound(self) -> float:
        """Size-weighted error bound of the split."""
        total = sum(s.n for s in self.subs)
        return sum(s.n / total * run_error(s.n, len(s.counts), round(s.attained * s.n), self.post_cap, self.delta) for s in self.subs)

    def quotas(self) -> list[tuple[int, int, int, int, int]]:
        """(code, block, sub_id, lo, hi): which ranks of a value's rows go to which block."""
        sub = {b: k for k, run in enumerate(self.runs) for b in run}
        at: Histogram = {}
        out = []
        for b, counts in enumerate(self.blocks):
            for c, f in counts.items():
                lo = at.get(c, 0)
                at[c] = lo + f
                out.append((c, b, sub[b], lo, lo + f))
        return out


def plan_split(hist: Histogram, prior_cap: float, post_cap: float, delta: float = 0.05, order: str = "banded", merge: str = "best", remainder: str = "single", max_run: int | None = None, target: str = "value") -> SplitPlan:
    """The three phases. ``order`` is banded, unreversed or none; ``merge`` is best, none, single or equal:K (ablations).

    Only caps on single values are supported (``target="value"``): a split protects no wider predicate."""
    if target != "value":
        raise ValueError("a split protects single values only; publish over the whole domain for other predicates")
    if not 0 < prior_cap < post_cap < 1:
        raise ValueError("caps must satisfy 0 < prior < posterior < 1")
    hist = {c: f for c, f in hist.items() if f > 0}
    protected = protected_values(hist, prior_cap)
    theta = spread_level(hist, protected)
    blocks = carve_blocks(hist, theta, protected, remainder)
    sequence = {"banded": lambda: order_blocks(blocks), "unreversed": lambda: order_blocks(blocks, False), "none": lambda: list(range(len(blocks)))}[order]()
    cells = 0
    if merge == "best":
        runs, _, cells = merge_blocks(blocks, sequence, protected, post_cap, delta, max_run)
    elif merge == "none":
        runs = [[b] for b in sequence]
    elif merge == "single":
        runs = [sequence] if sequence else []
    else:
        k = int(merge.split(":")[1])
        size = -(-len(sequence) // k)
        runs = [sequence[i : i + size] for i in range(0, len(sequence), size)]
    subs = []
    for k, run in enumerate(runs):
        counts: Histogram = {}
        for b in run:
            for c, f in blocks[b].items():
                counts[c] = counts.get(c, 0) + f
        subs.append(sub_table(k, counts, protected, post_cap))
    stats = {"blocks": len(blocks), "cells": cells, "entries": sum(map(len, blocks))}
    return SplitPlan(subs, blocks, sequence, runs, protected, prior_cap, post_cap, delta, theta, stats)


def whole_plan(hist: Histogram, prior_cap: float, post_cap: float, delta: float = 0.05, prior_mode: str = "attained") -> SplitPlan:
    """One sub-table. ``attained`` takes the largest protected share as the prior, ``stated`` the cap itself."""
    protected = protected_values(hist, prior_cap)
    one = sub_table(0, dict(hist), protected, post_cap)
    if prior_mode == "stated":
        amp, m = params.max_amp(prior_cap, post_cap), len(hist)
        one = SubTable(0, dict(hist), prior_cap, amp, params.solve_keep(m, amp), params.solve_swap(m, amp))
    return SplitPlan([one], [dict(hist)], [0], [[0]], protected, prior_cap, post_cap, delta)


def suppression_cap(hist: Histogram, diversity: int) -> int:
    """The largest count c such that, with every value cut to c, no value has over one row in ``diversity``; found by
    bisection, since the eligible counts are those up to a limit."""
    lo, hi = 0, max(hist.values(), default=0)
    while lo < hi:
        c = (lo + hi + 1) // 2
        if diversity * min(c, max(hist.values())) <= sum(min(f, c) for f in hist.values()):
            lo = c
        else:
            hi = c - 1
    return lo
