"""Heap searches over one group's edges. They run inside grouped maps only, on slices whose size the planner bounds."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from heapq import heapify, heappop, heappush, heapreplace
from time import perf_counter_ns

import numpy as np

Edge = tuple[int, int, int]  # target, cost, hops


def adjacency(src, dst, cost, hops=None) -> dict[int, list[Edge]]:
    out: dict[int, list[Edge]] = {}
    for s, d, c, h in zip(src, dst, cost, hops if hops is not None else [1] * len(src), strict=True):
        out.setdefault(s, []).append((d, c, h))
    return out


def sweep(edges: dict[int, list[Edge]], start: int, wanted: Iterable[int] | None = None) -> tuple[dict[int, tuple[int, int]], dict[int, int], int]:
    """Best (cost, hops) from start to all nodes (or until all wanted are settled), predecessors (of equal paths the lowest), nodes settled."""
    best, pred, done = {start: (0, 0)}, {}, set()
    left = set(wanted) if wanted is not None else None
    queue = [(0, 0, start)]
    while queue:
        c, h, u = heappop(queue)
        if u in done:
            continue
        done.add(u)
        if left is not None:
            left.discard(u)
            if not left:
                break
        for v, w, k in edges.get(u, ()):
            new = (c + w, h + k)
            if v in done:
                continue
            old = best.get(v, (1 << 62, 0))
            if new < old:
                best[v], pred[v] = new, u
                heappush(queue, (*new, v))
            elif new == old and u < pred.get(v, u):
                pred[v] = u
    return {u: best[u] for u in done}, pred, len(done)


def settle(edges: dict[int, list[Edge]], known: dict[int, int], fresh: Iterable[int]) -> dict[int, int]:
    """Costs that improve on the known ones, by paths that begin at the fresh nodes."""
    better: dict[int, int] = {}
    queue = [(known[u], u) for u in fresh]
    heapify(queue)
    while queue:
        c, u = heappop(queue)
        if c > better.get(u, known.get(u, c)):
            continue
        for v, w, _ in edges.get(u, ()):
            new = c + w
            if new < better.get(v, known.get(v, 1 << 62)):
                better[v] = new
                heappush(queue, (new, v))
    return better


def lined_up(src, dst, cost, more=()) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int], list[int]]:
    """Nodes (of the links, and more) in rising order; the places of each link's two ends and its cost, by the first end; where the links of each place begin."""
    names, places = np.unique(np.concatenate([np.asarray(c, np.int64) for c in (src, dst, more)]), return_inverse=True)
    u, v = places[: len(src)], places[len(src) : 2 * len(src)]
    order = np.argsort(u, kind="stable")  # links lie in memory as searches read them
    begins = np.searchsorted(u[order], np.arange(len(names) + 1)).tolist()
    return names, u[order], v[order], np.asarray(cost, np.int64)[order].tolist(), begins


def compact(src, dst, cost, more=()) -> tuple[np.ndarray, list[tuple[int, ...]]]:
    """Nodes (of the links, and more) in rising order, and for each of their places the steps out of it as cheapest() reads them, with bits enough for as many places."""
    names, u, v, costs, begins = lined_up(src, dst, cost, more)
    steps = step_of(costs, (v - u).tolist(), len(names).bit_length())
    return names, [tuple(steps[i:j]) for i, j in zip(begins, begins[1:], strict=False)]


def step_of(cost: list[int], ahead: list[int], bits: int) -> list[int]:
    """What a step of that cost to a place so far ahead adds to a key: one whole number of cost, hops and place, the last two of `bits` bits."""
    return [((w << bits) + 1 << bits) + d for w, d in zip(cost, ahead, strict=True)]


def cheapest(links: list | dict, start: int, goals: Iterable[int], bits: int) -> dict[int, dict]:
    """For each goal the cost, hops, places visited, steps (of places) and microseconds of a search from the start for it alone, as astar() without a bound finds them: by (cost, hops, node), as places are in the order of nodes.

    links: for each place, also those that nothing leaves, the steps out of it. All goals are found by one search: up to a goal it is the one that seeks only that goal.
    """
    began = perf_counter_ns()
    mask, left, found, visited, queue = (1 << bits) - 1, set(goals), {}, 0, [start]
    best, pred = ([float("inf")] * len(links), [-1] * len(links)) if isinstance(links, list) else (dict.fromkeys(links, float("inf")), {})
    best[start] = start
    while queue:
        k = queue[0]
        u = k & mask
        if k != best[u]:
            heappop(queue)
            continue
        visited += 1
        if u in left:
            left.discard(u)
            path = [u]
            while path[-1] != start:
                path.append(pred[path[-1]])
            found[u] = {"cost": k >> 2 * bits, "hops": k >> bits & mask, "visited": visited, "steps": path[::-1], "micros": (perf_counter_ns() - began) // 1000}
            if not left:
                return found
        first = True  # the first step takes the place of what it comes from
        for step in links[u]:
            new = k + step
            v = new & mask
            if new < best[v]:
                best[v], pred[v] = new, u
                if first:
                    heapreplace(queue, new)
                    first = False
                else:
                    heappush(queue, new)
        if first:
            heappop(queue)
    return found | {u: {"cost": None, "hops": None, "visited": visited, "steps": [], "micros": (perf_counter_ns() - began) // 1000} for u in left}


def numbered(src: list[int], dst: list[int], cost: list[int]) -> tuple[dict[int, int], list[tuple[int, ...]]]:
    """Places of the nodes, and for each place the links out of it as costs_from() reads them: what a step adds to a key of cost and place."""
    names, u, v, costs, begins = lined_up(src, dst, cost)
    bits = len(names).bit_length()
    steps = [(w << bits) + d for w, d in zip(costs, (v - u).tolist(), strict=True)]
    return {n: i for i, n in enumerate(names.tolist())}, [tuple(steps[i:j]) for i, j in zip(begins, begins[1:], strict=False)]


def costs_from(links: list[tuple[int, ...]], start: int, wanted: Iterable[int]) -> dict[int, int]:
    """Best costs from a place to the wanted ones that can be reached; costs only, so that a queue of whole numbers does."""
    bits = len(links).bit_length()
    mask, left, queue, found = (1 << bits) - 1, set(wanted), [start], {}
    best = [float("inf")] * len(links)
    best[start] = start
    while queue and left:
        k = queue[0]
        u = k & mask
        if k != best[u]:
            heappop(queue)
            continue
        if u in left:
            left.discard(u)
            found[u] = k >> bits
        first = True
        for step in links[u]:
            new = k + step
            v = new & mask
            if new < best[v]:
                best[v] = new
                if first:
                    heapreplace(queue, new)
                    first = False
                else:
                    heappush(queue, new)
        if first:
            heappop(queue)
    return found


def astar(edges: dict[int, list[Edge]], starts: Iterable[int], goals: set[int], h: Callable[[int], int] | None = None, jumps: dict[int, list[Edge]] | None = None, asks: dict[int, tuple[int, int]] | None = None) -> dict:
    """Least-cost path from any start to any goal by (cost + bound, hops, node); jumps replace a node's steps.

    The bound h must never exceed the cost that is left; it need not be consistent, as a node that is reached cheaper later is opened again (and counts as visited again).
    asks: node -> (maps, gate pairs) that it asks the cache for, up to the first map that is there.
    Counts: visited (extractions), accesses (gate pairs asked in the cache), hits (of them found), lookups (gate-map requests), asked (nodes that jumped).
    """
    bound = h or (lambda u: 0)
    best = {s: (0, 0) for s in starts}
    queue = [(bound(s), 0, s) for s in sorted(best)]
    pred: dict[int, int] = {}
    done: dict[int, tuple[int, int]] = {}
    asked: list[int] = []
    visited = accesses = hits = lookups = 0
    while queue:
        _, k, u = heappop(queue)
        if done.get(u) == best[u]:
            continue
        done[u] = best[u]
        visited += 1
        if u in goals:
            path = [u]
            while path[-1] in pred:
                path.append(pred[path[-1]])
            return {"cost": best[u][0], "hops": best[u][1], "steps": path[::-1], "visited": visited, "accesses": accesses, "hits": hits, "lookups": lookups, "asked": asked}
        steps = edges.get(u, ())
        if jumps is not None:
            maps, pairs = (asks or {}).get(u, (0, 0))
            lookups += maps
            accesses += pairs
            if u in jumps:
                steps = jumps[u]
                hits += len(steps)
                asked.append(u)
        c, k = best[u]
        for v, w, n in steps:
            new = (c + w, k + n)
            if new < best.get(v, (1 << 62, 0)):
                best[v], pred[v] = new, u
                heappush(queue, (new[0] + bound(v), new[1], v))
    return {"cost": None, "hops": None, "steps": [], "visited": visited, "accesses": accesses, "hits": hits, "lookups": lookups, "asked": asked}
