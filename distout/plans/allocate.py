"""Parts to slots with near-equal cost sums."""

from __future__ import annotations

import heapq
from collections.abc import Sequence


def allocate(costs: Sequence[float], k: int, how: str = "lpt") -> list[int]:
    """Slot of every part. 'lpt': costs descending onto the least loaded slot; 'differencing': largest
    differencing; 'exact': least makespan by branch and bound (up to 12 parts); 'hash' and 'round_robin' ignore costs."""
    if k < 1:
        raise ValueError("at least one slot is needed")
    return {"lpt": _lpt, "differencing": _differencing, "exact": _exact, "hash": _hash, "round_robin": lambda c, k: [i % k for i in range(len(c))]}[how](costs, k)


def makespan(costs: Sequence[float], slots: Sequence[int]) -> float:
    sums: dict[int, float] = {}
    for c, s in zip(costs, slots):
        sums[s] = sums.get(s, 0.0) + c
    return max(sums.values(), default=0.0)


def _hash(costs, k):
    return [((i * 0x9E3779B1 & 0xFFFFFFFF) >> 7) % k for i in range(len(costs))]


def _lpt(costs, k):
    load = [(0.0, s) for s in range(k)]
    out = [0] * len(costs)
    for i in sorted(range(len(costs)), key=lambda i: (-costs[i], i)):
        total, s = heapq.heappop(load)
        out[i] = s
        heapq.heappush(load, (total + costs[i], s))
    return out


def _differencing(costs, k):
    heap = []
    for i, c in enumerate(costs):
        sums = [0.0] * (k - 1) + [float(c)]
        heap.append((-float(c), i, sums, [[] for _ in range(k - 1)] + [[i]]))
    heapq.heapify(heap)
    serial = len(heap)
    while len(heap) > 1:
        _, _, s1, g1 = heapq.heappop(heap)
        _, _, s2, g2 = heapq.heappop(heap)
        joined = sorted(((a + b, x + y) for a, b, x, y in zip(s1, reversed(s2), g1, reversed(g2))), key=lambda t: t[0])
        low = joined[0][0]
        sums = [a - low for a, _ in joined]
        heapq.heappush(heap, (-(sums[-1] - sums[0]), serial, sums, [g for _, g in joined]))
        serial += 1
    out = [0] * len(costs)
    if heap:
        for s, group in enumerate(heap[0][3]):
            for i in group:
                out[i] = s
    return out


def _exact(costs, k):
    if len(costs) > 12:
        raise ValueError("exact allocation is for 12 parts at most")
    order = sorted(range(len(costs)), key=lambda i: -costs[i])
    best = _lpt(costs, k)
    limit = makespan(costs, best)
    load, slots = [0.0] * k, [0] * len(costs)

    def place(at):
        nonlocal best, limit
        if at == len(order):
            if max(load) < limit - 1e-12:
                best, limit = slots.copy(), max(load)
            return
        i, tried = order[at], set()
        for s in range(k):
            if load[s] in tried or load[s] + costs[i] >= limit:
                continue
            tried.add(load[s])
            load[s] += costs[i]
            slots[i] = s
            place(at + 1)
            load[s] -= costs[i]

    place(0)
    return best
