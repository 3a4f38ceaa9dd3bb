"""Largest cliques inside one task: incremental growth around a changed vertex with pruning that can be switched and counted."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Options:
    """degree: leave out candidates with too few neighbours for the bound; size: stop when what is left can't reach it;
    bound: later branches must beat the best so far; ordered: a tried vertex is no candidate of its later siblings; strict:
    search only for improvements of the bound."""

    degree: bool = True
    size: bool = True
    bound: bool = True
    ordered: bool = True
    strict: bool = True


@dataclass
class CliqueStats:
    expanded: int = 0
    by_degree: int = 0
    by_size: int = 0
    by_adjacency: int = 0


def grow_clique(adj: dict[int, set[int]], seeds: tuple[int, ...], floor: int = 0, options: Options = Options(), stats: CliqueStats | None = None) -> int:
    """Size of the largest clique that holds all seeds if it is at least floor (above it with strict), else -1.

    Seeds are one changed vertex or the two ends of a changed edge; anything larger lies inside their common neighbours.
    """
    stats = stats or CliqueStats()
    if any(b not in adj.get(a, ()) for i, a in enumerate(seeds) for b in seeds[i + 1 :]):
        return -1
    need = floor + 1 if options.strict else floor
    common = set.intersection(*(adj.get(s, set()) for s in seeds)) - set(seeds)
    if options.degree:
        able = {v for v in common if len(adj[v]) >= need - 1}
        stats.by_degree += len(common) - len(able)
        common = able
    best = -1

    def search(size: int, candidates: list[int]) -> None:
        nonlocal best, need
        stats.expanded += 1
        if size >= need and size > best:
            best = size
            if options.bound:
                need = max(need, size + 1)
        for k, v in enumerate(candidates):
            rest = candidates[k + 1 :] if options.ordered else [c for c in candidates if c != v]
            if options.size and size + len(candidates[k:] if options.ordered else candidates) < need:
                stats.by_size += 1
                return
            after = [c for c in rest if c in adj[v]]
            stats.by_adjacency += len(rest) - len(after)
            search(size + 1, after)

    search(len(seeds), sorted(common, key=lambda v: (-len(adj[v] & common), v)))
    return best


def max_clique(adj: dict[int, set[int]], options: Options = Options(), stats: CliqueStats | None = None) -> int:
    """Largest clique of a whole graph: each vertex with its later neighbours, by a degeneracy order."""
    order, left = [], {v: set(n) for v, n in adj.items()}
    while left:
        v = min(left, key=lambda u: (len(left[u]), u))
        order.append(v)
        for u in left.pop(v):
            if u in left:
                left[u].discard(v)
    place = {v: k for k, v in enumerate(order)}
    best = 1 if adj else 0
    for v in order:
        later = {u for u in adj[v] if place[u] > place[v]}
        if len(later) + 1 <= best:
            continue
        sub = {u: adj[u] & later for u in later} | {v: later}
        best = max(best, grow_clique({x: (n | {v} if x != v else n) for x, n in sub.items()}, (v,), best, options, stats))
    return best


def timeline(
    edges: list[tuple[int, int, int]], options: Options = Options(), seed: str = "edge", stats: CliqueStats | None = None, floor: int = 1
) -> list[tuple[int, int]]:
    """(time, size) whenever the largest clique has grown, from edges (time, a, b) in order; equal times give one row. Sizes up to
    floor are not looked for."""
    adj: dict[int, set[int]] = {}
    size, out = max(1, floor), []
    edges = sorted(edges)
    for k, (us, a, b) in enumerate(edges):
        adj.setdefault(a, set()).add(b)
        adj.setdefault(b, set()).add(a)
        found = grow_clique(adj, (a, b) if seed == "edge" else (a,), size, options, stats)
        size = max(size, found)
        if (k + 1 == len(edges) or edges[k + 1][0] != us) and size > (out[-1][1] if out else max(1, floor)):
            out.append((us, size))
    return out


def adjacency(edges) -> dict[int, set[int]]:
    adj: dict[int, set[int]] = {}
    for a, b in edges:
        adj.setdefault(a, set()).add(b)
        adj.setdefault(b, set()).add(a)
    return adj


def grown(known: list[tuple[int, int]], fresh: list[tuple[int, int]], size: int, options: Options = Options()) -> int:
    """The largest clique after fresh edges, from the edges before and the size that these had."""
    adj = adjacency(known)
    size = max(1, size)
    for a, b in fresh:
        adj.setdefault(a, set()).add(b)
        adj.setdefault(b, set()).add(a)
        size = max(size, grow_clique(adj, (a, b), size, options))
    return size
