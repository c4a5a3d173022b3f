"""Exact searches on graphs that fit in one task; adjacency as lists of bit masks."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable, Iterable, Iterator

from graphsketch.results import UndecidedError

NODE_LIMIT = 20_000_000


def adjacency(vertices: Iterable[int], edges: Iterable[tuple[int, int]]) -> tuple[list[int], list[int]]:
    """Sorted vertex names, and for each position the mask of its neighbours; loops are dropped."""
    edges = [(u, v) for u, v in edges if u != v]
    names = sorted({*vertices, *(x for e in edges for x in e)})
    at = {v: i for i, v in enumerate(names)}
    adj = [0] * len(names)
    for u, v in edges:
        adj[at[u]] |= 1 << at[v]
        adj[at[v]] |= 1 << at[u]
    return names, adj


def bits(mask: int) -> Iterator[int]:
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def component_masks(adj: list[int], within: int | None = None) -> list[int]:
    left, out = (1 << len(adj)) - 1 if within is None else within, []
    allowed = left
    while left:
        found = grown = left & -left
        while grown:
            reach = 0
            for v in bits(grown):
                reach |= adj[v]
            grown = reach & allowed & ~found
            found |= grown
        out.append(found)
        left &= ~found
    return out


def bounded_walk(seed: int, neighbours: Callable[[int], Iterable[int]], cap: int) -> tuple[list[int], bool]:
    """Breadth-first walk until ``cap`` vertices are found or none is left: (vertices, exhausted)."""
    found, queue = {seed: None}, deque([seed])
    if cap <= 1:
        return list(found), not any(True for _ in neighbours(seed))
    while queue:
        for v in sorted(neighbours(queue.popleft())):
            if v not in found:
                found[v] = None
                if len(found) >= cap:
                    return list(found), False
                queue.append(v)
    return list(found), True


# ---- colouring -----------------------------------------------------------


def two_coloring(adj: list[int]) -> tuple[list[int] | None, list[int]]:
    """(colours, []) if bipartite; else (None, vertices of an odd closed walk's meeting edge)."""
    colour = [-1] * len(adj)
    for start in range(len(adj)):
        if colour[start] >= 0:
            continue
        colour[start], queue = 0, deque([start])
        while queue:
            v = queue.popleft()
            for w in bits(adj[v]):
                if colour[w] < 0:
                    colour[w] = 1 - colour[v]
                    queue.append(w)
                elif colour[w] == colour[v]:
                    return None, [v, w]
    return colour, []


def greedy_coloring(adj: list[int]) -> list[int]:
    """Largest-first colours; an upper bound only."""
    colour = [-1] * len(adj)
    for v in sorted(range(len(adj)), key=lambda v: (-adj[v].bit_count(), v)):
        used = {colour[w] for w in bits(adj[v])}
        colour[v] = next(c for c in range(len(adj) + 1) if c not in used)
    return colour


def maximal_independent_sets(adj: list[int], within: int) -> Iterator[int]:
    inverse = [within & ~adj[v] & ~(1 << v) for v in range(len(adj))]
    yield from maximal_clique_masks(inverse, within)


def chromatic_by_subsets(adj: list[int]) -> int:
    """Chromatic number by dynamic programming over vertex subsets; one optimal colour class is maximal."""
    best = {0: 0}

    def number(mask: int) -> int:
        if mask not in best:
            best[mask] = 1 + min(number(mask & ~s) for s in maximal_independent_sets(adj, mask))
        return best[mask]

    return number((1 << len(adj)) - 1)


def colorable_by_subsets(adj: list[int], k: int) -> bool:
    """Whether K colours are enough, by the subset programme on each component left after vertices of low degree are peeled."""
    core = (1 << len(adj)) - 1
    while low := [v for v in bits(core) if (adj[v] & core).bit_count() < k]:
        for v in low:
            core &= ~(1 << v)
    for part in component_masks(adj, core) if core else []:
        at = {v: i for i, v in enumerate(bits(part))}
        if chromatic_by_subsets([sum(1 << at[w] for w in bits(adj[v] & part)) for v in at]) > k:
            return False
    return True


def k_coloring(adj: list[int], k: int, node_limit: int = NODE_LIMIT) -> list[int] | None:
    """Colours 0..k-1 or None; branch and bound in the order of saturation, after exact reductions.

    Raises :class:`UndecidedError` if the search passes ``node_limit`` nodes.
    """
    n = len(adj)
    if k <= 0:
        return [] if n == 0 else None
    if k >= n:
        return list(range(n))
    if k == 2:
        return two_coloring(adj)[0]
    # vertices of degree below k can be coloured last, whatever the rest looks like
    core, peeled = (1 << n) - 1, []
    while low := [v for v in bits(core) if (adj[v] & core).bit_count() < k]:
        for v in low:
            core &= ~(1 << v)
            peeled.append(v)
    colour = [-1] * n
    nodes = 0
    for part in component_masks(adj, core):
        clique = max_clique(adj, part, target=k + 1)
        if len(clique) > k:
            return None
        for c, v in enumerate(clique):
            colour[v] = c
        order = [v for v in bits(part) if colour[v] < 0]

        def extend(left: int, used: int) -> bool:
            nonlocal nodes
            nodes += 1
            if nodes > node_limit:
                raise UndecidedError(f"{k}-colouring: no answer within {node_limit} nodes")
            if not left:
                return True
            pick, free_best = -1, None
            for v in bits(left):
                taken = {colour[w] for w in bits(adj[v]) if colour[w] >= 0}
                key = (-len(taken), -(adj[v] & left).bit_count(), v)
                if free_best is None or key < free_best[0]:
                    pick, free_best = v, (key, taken)
            for c in range(min(used + 1, k)):
                if c not in free_best[1]:
                    colour[pick] = c
                    if extend(left & ~(1 << pick), max(used, c + 1)):
                        return True
                    colour[pick] = -1
            return False

        if not extend(sum(1 << v for v in order), len(clique)):
            return None
    for v in reversed(peeled):
        taken = {colour[w] for w in bits(adj[v])}
        colour[v] = next(c for c in range(k) if c not in taken)
    return colour


def chromatic_number(adj: list[int], node_limit: int = NODE_LIMIT) -> int:
    if len(adj) == 0:
        return 0
    return next(k for k in range(1, len(adj) + 1) if (k == 1 and not any(adj)) or (k > 1 and k_coloring(adj, k, node_limit) is not None))


# ---- cliques -------------------------------------------------------------


def maximal_clique_masks(adj: list[int], within: int | None = None, variant: str = "pivot", excluded: int = 0) -> Iterator[int]:
    """All maximal cliques; ``plain``, ``pivot`` and ``degeneracy`` list the same ones.

    With ``excluded``, the cliques inside ``within`` that none of the excluded
    vertices could join; the empty one counts if nothing can join it.
    """
    allowed = (1 << len(adj)) - 1 if within is None else within
    if not allowed:
        if within is not None and not excluded:
            yield 0
        return
    if variant == "degeneracy":
        rest = allowed
        for v in degeneracy_order(adj, allowed):
            rest &= ~(1 << v)
            yield from _extend(adj, 1 << v, adj[v] & rest, adj[v] & ((allowed & ~rest & ~(1 << v)) | excluded), True)
    else:
        yield from _extend(adj, 0, allowed, excluded, variant == "pivot")


def _extend(adj: list[int], clique: int, candidates: int, excluded: int, pivoting: bool) -> Iterator[int]:
    stack = [(clique, candidates, excluded, None)]
    while stack:
        clique, candidates, excluded, branch = stack.pop()
        if branch is None:
            if not candidates and not excluded:
                yield clique
                continue
            if pivoting:
                pivot = max(bits(candidates | excluded), key=lambda u: (adj[u] & candidates).bit_count())
                branch = candidates & ~adj[pivot]
            else:
                branch = candidates
        if not branch:
            continue
        low = branch & -branch
        v = low.bit_length() - 1
        stack.append((clique, candidates & ~low, excluded | low, branch & ~low))
        stack.append((clique | low, candidates & adj[v], excluded & adj[v], None))


def degeneracy_order(adj: list[int], within: int) -> list[int]:
    degree = {v: (adj[v] & within).bit_count() for v in bits(within)}
    order, left = [], within
    while left:
        v = min(bits(left), key=lambda x: (degree[x], x))
        order.append(v)
        left &= ~(1 << v)
        for w in bits(adj[v] & left):
            degree[w] -= 1
    return order


def max_clique(adj: list[int], within: int | None = None, target: int | None = None, node_limit: int = NODE_LIMIT) -> list[int]:
    """A largest clique, or one of ``target`` vertices as soon as it is found.

    Branches that colouring bounds away from the best so far are left.
    """
    allowed = (1 << len(adj)) - 1 if within is None else within
    best: list[int] = []
    nodes = 0

    def expand(chosen: list[int], candidates: int) -> bool:
        nonlocal best, nodes
        nodes += 1
        if nodes > node_limit:
            raise UndecidedError(f"max clique: no answer within {node_limit} nodes")
        # colour classes bound what the candidates can add
        order, classes, left = [], 0, candidates
        while left:
            classes += 1
            free = left
            while free:
                low = free & -free
                v = low.bit_length() - 1
                left &= ~low
                free &= ~low & ~adj[v]
                order.append((v, classes))
        for v, bound in reversed(order):
            if len(chosen) + bound <= len(best):
                return False
            chosen.append(v)
            if candidates & adj[v]:
                if expand(chosen, candidates & adj[v]):
                    return True
            elif len(chosen) > len(best):
                best = list(chosen)
                if target is not None and len(best) >= target:
                    return True
            chosen.pop()
            candidates &= ~(1 << v)
        return False

    expand([], allowed)
    return sorted(best)
