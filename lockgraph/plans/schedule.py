"""Rounds over blocks that do not fit at once: cost, grouping, policies, profiling.

Everything here works on a row per block, on the driver.
"""

from __future__ import annotations

import heapq
import random
from dataclasses import dataclass, field
from itertools import permutations


@dataclass(frozen=True)
class BlockCost:
    """Seconds to load, seconds to compute, memory."""

    block: int
    io: float
    cpu: float
    mem: float = 1.0


def round_cost(order: list[BlockCost]) -> float:
    """First load, then the longer of computing one and loading the next, then the last computation."""
    if not order:
        return 0.0
    overlap = sum(max(nxt.io, now.cpu) for now, nxt in zip(order, order[1:], strict=False))
    return order[0].io + overlap + order[-1].cpu


def feasible(order: list[BlockCost], budget: float) -> bool:
    """A block and its successor are in memory together."""
    return all(b.mem <= budget for b in order) and all(a.mem + b.mem <= budget for a, b in zip(order, order[1:], strict=False))


def optimal_order(blocks: list[BlockCost], budget: float) -> tuple[float, list[BlockCost]] | None:
    """By trying all orders; a yardstick for a handful of blocks."""
    best = None
    for order in permutations(blocks):
        if feasible(list(order), budget) and (best is None or round_cost(list(order)) < best[0]):
            best = (round_cost(list(order)), list(order))
    return best


def classify_round(blocks: list[BlockCost]) -> str:
    return "cpu" if sum(b.cpu for b in blocks) > sum(b.io for b in blocks) else "io"


def grow_group(weights: dict[tuple[int, int], int], pending: set[int], sizes: dict[int, float], budget: float, start: int) -> list[int]:
    """From ``start``, add the pending block with the largest shared weight to the group until none fits.

    A lazy heap holds the sums; entries that a later addition raised are passed over.
    """
    around: dict[int, list[tuple[int, int]]] = {}
    for (a, b), w in weights.items():
        around.setdefault(a, []).append((b, w))
        around.setdefault(b, []).append((a, w))
    group, used, gain, heap = [start], sizes[start], {}, []
    left = set(pending) - {start}

    def reach(block: int) -> None:
        for other, w in around.get(block, ()):
            if other in left:
                gain[other] = gain.get(other, 0) + w
                heapq.heappush(heap, (-gain[other], other))

    reach(start)
    while heap:
        weight, block = heapq.heappop(heap)
        if block not in left or -weight != gain[block]:
            continue
        left.discard(block)
        if used + sizes[block] <= budget:
            group.append(block)
            used += sizes[block]
            reach(block)
    return group


def make_groups(weights: dict[tuple[int, int], int], sizes: dict[int, float], budget: float, policy: str = "shared", seed: int = 42) -> list[list[int]]:
    """All blocks in groups: by shared weight, at random (``rand``) or one by one (``static``)."""
    if policy == "static":
        return [[b] for b in sorted(sizes)]
    pending, groups = set(sizes), []
    order = sorted(sizes)
    random.Random(seed).shuffle(order)
    while pending:
        if policy == "rand":
            group, used = [], 0.0
            for b in [b for b in order if b in pending]:
                if not group or used + sizes[b] <= budget:
                    group.append(b)
                    used += sizes[b]
        else:
            group = grow_group(weights, pending, sizes, budget, min(pending, key=lambda b: (sizes[b], b)))
        groups.append(group)
        pending -= set(group)
    return groups


@dataclass
class Simulation:
    """What a policy did: makespan, groups in the order they ran, idle seconds of the CPU."""

    makespan: float = 0.0
    groups: list[list[int]] = field(default_factory=list)
    idle: float = 0.0


def simulate(blocks: list[BlockCost], weights: dict[tuple[int, int], int], budget: float, prefetch: float, policy: str = "cpu") -> Simulation:
    """One loader, one CPU: blocks are loaded into the prefetch area while a group computes.

    ``cpu``: an empty area takes the smallest pending block first and then those
    that share most with it; an idle CPU takes all that is loaded.  ``io``: loading
    never stops while there is room; the CPU waits for two blocks (or the last
    one), and the area grows whenever computing ends before it is full.
    """
    by, pending, out = {b.block: b for b in blocks}, {b.block for b in blocks}, Simulation()
    area: list[int] = []
    used, now, loaded_at, busy_until = 0.0, 0.0, 0.0, 0.0
    limit = prefetch
    while pending or area:
        # Load while the CPU is busy and the area has room.
        while pending:
            if not area:
                nxt = min(pending, key=lambda b: (by[b].mem, b))
            else:
                shared = {b: sum(weights.get((min(a, b), max(a, b)), 0) for a in area) for b in pending}
                nxt = max(pending, key=lambda b: (shared[b], -by[b].mem, -b))
            if area and used + by[nxt].mem > limit:
                break
            start = max(loaded_at, now)
            wait_for = policy == "io" and len(area) < 2
            if area and start >= busy_until and not wait_for:
                break
            loaded_at = start + by[nxt].io
            area.append(nxt)
            used += by[nxt].mem
            pending.discard(nxt)
        began = max(busy_until, loaded_at)
        out.idle += began - busy_until
        if policy == "io" and used < limit and pending:
            limit = min(budget, limit * 1.25)
        busy_until = began + sum(by[b].cpu for b in area)
        now = began
        out.groups.append(area)
        area, used = [], 0.0
    out.makespan = busy_until
    return out


def quotient_rounds(weights: dict[tuple[int, int], int], groups: list[list[int]]) -> int:
    """Rounds of min-label exchange between groups until nothing changes, one more to see that: each group
    works out its own inside at once, and labels that meet in a group are one from then on."""
    group_of = {b: i for i, g in enumerate(groups) for b in g}
    links = {(group_of[a], group_of[b]) for a, b in weights if group_of[a] != group_of[b]}
    label, rounds = list(range(len(groups))), 1
    while True:
        hooks: dict[int, int] = {}
        for a, b in links:
            lo, hi = sorted((label[a], label[b]))
            if lo != hi:
                hooks[hi] = min(lo, hooks.get(hi, lo))
        rounds += 1
        if not hooks:
            return rounds
        label = [hooks.get(v, v) for v in label]


def area_cost(groups: list[list[int]], by: dict[int, BlockCost], prefetch: float) -> float:
    """One round's cost when the next group can be loaded ahead only as far as the prefetch area holds it."""
    io, cpu, mem = ([sum(getattr(by[b], name) for b in g) for g in groups] for name in ("io", "cpu", "mem"))
    ahead = [i * min(1.0, prefetch / m) if m else i for i, m in zip(io, mem, strict=True)]
    cost = io[0] if io else 0.0
    for k in range(len(groups)):
        nxt = k + 1 < len(groups)
        cost += max(cpu[k], ahead[k + 1]) + io[k + 1] - ahead[k + 1] if nxt else cpu[k]
    return cost


def sweep_prefetch(blocks: list[BlockCost], weights: dict[tuple[int, int], int], budget: float, steps: int = 8) -> list[tuple[float, float]]:
    """(share of the budget for prefetching, cost of a whole run).

    What is not for prefetching holds the group that computes: a small area
    loads little ahead, a large one leaves room for small groups only, which take
    more rounds.  Both ends follow from that; nothing is set for them.
    """
    by = {b.block: b for b in blocks}
    sizes = {b.block: b.mem for b in blocks}
    out = []
    for i in range(steps + 1):
        share = i / steps
        groups = make_groups(weights, sizes, budget * (1 - share), "shared")  # a block over the room runs alone
        # A lone block over its room borrows from the prefetch area.
        held = max(sum(sizes[b] for b in g) for g in groups) if groups else 0.0
        area = max(0.0, min(budget * share, budget - held))
        out.append((share, quotient_rounds(weights, groups) * area_cost(groups, by, area)))
    return out


@dataclass
class Profiler:
    """Tells CPU-bound from I/O-bound rounds, and memory from sizes: logistic and least squares."""

    weights: object = None
    scale: object = None
    memory: object = None

    def fit(self, features: list[list[float]], cpu_bound: list[bool], memory: list[float], steps: int = 4000, rate: float = 0.5) -> "Profiler":
        import numpy as np

        x = np.asarray(features, dtype=float)
        self.scale = (x.mean(axis=0), x.std(axis=0) + 1e-12)
        z = np.c_[(x - self.scale[0]) / self.scale[1], np.ones(len(x))]
        y, w = np.asarray(cpu_bound, dtype=float), np.zeros(z.shape[1])
        for _ in range(steps):
            w -= rate * (z.T @ (1 / (1 + np.exp(-z @ w)) - y) / len(y) + 1e-4 * w)
        self.weights = w
        self.memory = np.linalg.lstsq(z, np.asarray(memory, dtype=float), rcond=None)[0]
        return self

    def predict(self, features: list[list[float]]) -> tuple[list[bool], list[float]]:
        import numpy as np

        z = np.c_[(np.asarray(features, dtype=float) - self.scale[0]) / self.scale[1], np.ones(len(features))]
        return (z @ self.weights > 0).tolist(), (z @ self.memory).tolist()


@dataclass
class AdaptiveScheduler:
    """A prediction opens a run; what rounds take corrects it."""

    bound: str = "io"
    cpu_seconds: float = 0.0
    io_seconds: float = 0.0
    decay: float = 0.5

    def observe(self, io: float, cpu: float) -> str:
        self.io_seconds = self.decay * self.io_seconds + io
        self.cpu_seconds = self.decay * self.cpu_seconds + cpu
        self.bound = "cpu" if self.cpu_seconds > self.io_seconds else "io"
        return self.bound


def money_cost(nodes: int, seconds: float, price_per_hour: float) -> float:
    return nodes * seconds / 3600 * price_per_hour


def amortisation(preprocessing: float, ours: float, theirs: float, their_preprocessing: float = 0.0) -> float:
    """Queries after which preprocessing has paid for itself."""
    return float("inf") if theirs <= ours else max(0.0, (preprocessing - their_preprocessing) / (theirs - ours))


def speedup(sequential: float, parallel: float) -> float:
    return sequential / parallel


def is_scalable(sequential: float, parallel: float, cores: int, least: float) -> bool:
    return speedup(sequential, parallel) / cores >= least
