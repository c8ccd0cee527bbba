"""Graph kernels for one connected component: cliques, cuts, label propagation.

Vertices are 0..n-1; adjacency is a list of Python integers used as bit sets.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator


def bits(mask: int) -> Iterator[int]:
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def adjacency(n: int, edges: list[tuple[int, int]]) -> list[int]:
    out = [0] * n
    for a, b in edges:
        out[a] |= 1 << b
        out[b] |= 1 << a
    return out


def maximum_clique(near: list[int], alive: int) -> list[int]:
    """The maximum clique that is least as a sorted list.

    Its size comes from branch and bound; then the least vertex that still leads to that size is
    taken, again and again. Exact for every graph; the time depends on how dense it is.
    """
    if all((near[v] | 1 << v) & alive == alive for v in bits(alive)):
        return list(bits(alive))
    return least_clique(near, alive, largest_clique(near, alive))


def least_clique(near: list[int], open_set: int, known: int) -> list[int]:
    """The least, as a sorted list, of the cliques that are as large as `known`, a maximum one of open_set.

    The known clique settles its own members: only a vertex before its least one has to be searched,
    and what such a search finds is the known clique from there on.
    """
    chosen: list[int] = []
    left = known.bit_count()
    while left:
        if open_set == known:
            return chosen + list(bits(known))
        low = known & -known
        first = low.bit_length() - 1
        for v in bits(open_set & (low - 1)):
            later = open_set & near[v] & ~((2 << v) - 1)
            rest = largest_clique(near, later, left - 1) if later.bit_count() >= left - 1 else 0
            if rest or left == 1:
                first, known = v, rest | 1 << v
                break
        chosen.append(first)
        known &= ~(1 << first)
        open_set &= near[first] & ~((2 << first) - 1)
        left -= 1
    return chosen


def clique_size(near: list[int], alive: int, enough: int | None = None) -> int:
    """Size of a largest clique; with `enough`, that if there is one of that size, else 0."""
    size = largest_clique(near, alive, enough).bit_count()
    return size if enough is None else min(size, enough)


#: Vertices from which on a search begins with a clique grown by degree.
GROWN = 64


def largest_clique(near: list[int], alive: int, enough: int | None = None) -> int:
    """A largest clique, as a bit set; with `enough`, the search ends once one of that size is known, or known not to be (0).

    Vertices are tried in descending order of their colour in a greedy colouring: a vertex of colour
    c heads no clique of more than c members, so a branch ends as soon as that cannot beat the best.
    """
    best, known = 0 if enough is None else enough - 1, 0
    if not alive or enough == 0:
        return 0
    if alive.bit_count() > GROWN:
        left, grown = alive, 0
        for v in sorted(bits(alive), key=lambda u: -(near[u] & alive).bit_count()):
            if left >> v & 1:
                grown |= 1 << v
                left &= near[v]
        if grown.bit_count() > best:
            best, known = grown.bit_count(), grown
            if enough is not None:
                return known
    order, colour = _coloured(near, alive)
    stack = [(alive, order, colour, 0, 0)]
    while stack:
        open_set, order, colour, held, members = stack[-1]
        if not order or held + colour[-1] <= best:
            stack.pop()
            continue
        v = order.pop()
        colour.pop()
        stack[-1] = (open_set & ~(1 << v), order, colour, held, members)
        if held + 1 > best:
            best, known = held + 1, members | 1 << v
            if best == enough:
                return known
        if inside := open_set & near[v]:
            stack.append((inside, *_coloured(near, inside), held + 1, members | 1 << v))
    return known


def _coloured(near: list[int], open_set: int) -> tuple[list[int], list[int]]:
    """(vertices, colours) in ascending order of colour; no two neighbours share one."""
    order, colours, colour = [], [], 0
    while open_set:
        colour += 1
        free = open_set
        while free:
            low = free & -free
            v = low.bit_length() - 1
            open_set ^= low
            free &= ~(near[v] | low)
            order.append(v)
            colours.append(colour)
    return order, colours


def greedy_clique(near: list[int], alive: int) -> list[int]:
    """A clique grown from the vertex of highest degree by common neighbours of highest degree."""
    out: list[int] = []
    open_set = alive
    while open_set:
        v = max(bits(open_set), key=lambda u: ((near[u] & open_set).bit_count(), -u))
        out.append(v)
        open_set &= near[v]
    return sorted(out)


def clique_partition(n: int, edges: list[tuple[int, int]], exact: bool = True) -> list[list[int]]:
    """Remove a largest clique (or, not exact, a greedily grown one), again and again, until no vertex is left."""
    return partition(adjacency(n, edges), exact)


#: From this share of the possible links down a largest clique is sought vertex by vertex.
SPARSE = 1 / 16


def partition(near: list[int], exact: bool = True) -> list[list[int]]:
    """clique_partition() of a graph given as adjacency; how dense what is left is decides how it is searched, not what is found."""
    alive, out = (1 << len(near)) - 1, []
    while alive:
        if exact and sum((near[v] & alive).bit_count() for v in bits(alive)) < SPARSE * alive.bit_count() ** 2:
            return out + _by_least_member(near, alive)
        found = maximum_clique(near, alive) if exact else greedy_clique(near, alive)
        out.append(found)
        for v in found:
            alive &= ~(1 << v)
    return out


def _by_least_member(near: list[int], alive: int) -> list[list[int]]:
    """The same removal: the next clique has the least of those least members that head the largest ones.

    How large a clique a vertex heads only shrinks as others leave, so a number that was right once
    is a bound, and it is searched again only when it is the greatest that is left.
    """
    after = lambda v: near[v] & alive & ~((2 << v) - 1)
    heap = [(-1 - after(v).bit_count(), v) for v in bits(alive)]
    heapq.heapify(heap)
    out = []
    while heap:
        bound, v = heapq.heappop(heap)
        if not alive >> v & 1:
            continue
        later = after(v)
        known = largest_clique(near, later)
        if 1 + known.bit_count() < -bound:
            heapq.heappush(heap, (-1 - known.bit_count(), v))
            continue
        out.append([v, *least_clique(near, later, known)])
        for u in out[-1]:
            alive &= ~(1 << u)
    return out


def maximal_cliques(n: int, edges: list[tuple[int, int]]) -> list[list[int]]:
    """All maximal cliques, sorted; pivots prune, an explicit stack replaces recursion."""
    near, out = adjacency(n, edges), []
    stack = [(0, (1 << n) - 1, 0)]
    while stack:
        taken, open_set, done = stack.pop()
        if not open_set and not done:
            out.append(list(bits(taken)))
            continue
        pivot = max(bits(open_set | done), key=lambda u: (near[u] & open_set).bit_count())
        for v in bits(open_set & ~near[pivot]):
            stack.append((taken | 1 << v, open_set & near[v], done & near[v]))
            open_set &= ~(1 << v)
            done |= 1 << v
    return sorted(out)


def minimum_cut(members: list[int], weight: dict[tuple[int, int], float]) -> tuple[float, list[int]]:
    """(weight, one side) of a least cut of a connected graph, by repeated maximum-adjacency orders."""
    groups = {v: [v] for v in members}
    links: dict[int, dict[int, float]] = {v: {} for v in members}
    for (a, b), w in weight.items():
        links[a][b] = links[a].get(b, 0) + w
        links[b][a] = links[b].get(a, 0) + w
    best, side = float("inf"), []
    while len(groups) > 1:
        pull = dict.fromkeys(sorted(groups), 0.0)
        order = []
        while pull:
            v = max(sorted(pull), key=lambda u: pull[u])
            order.append((v, pull.pop(v)))
            for u, w in links[v].items():
                if u in pull:
                    pull[u] += w
        (s, _), (t, cut) = order[-2], order[-1]
        if cut < best:
            best, side = cut, sorted(groups[t])
        groups[s] += groups.pop(t)
        for u, w in links.pop(t).items():
            links[u].pop(t, None)
            if u != s:
                links[s][u] = links[s].get(u, 0) + w
                links[u][s] = links[u].get(s, 0) + w
    return best, side


def cut_groups(members: list[int], weight: dict[tuple[int, int], float], least: float) -> list[list[int]]:
    """Split while a least cut weighs under `least`; parts that fall apart are split freely."""
    todo, out = [members], []
    while todo:
        part = todo.pop()
        inside = {e: w for e, w in weight.items() if e[0] in set(part) and e[1] in set(part)} if len(part) > 1 else {}
        if len(part) < 2:
            out.append(part)
            continue
        cut, side = minimum_cut(part, inside)
        if cut >= least:
            out.append(sorted(part))
        else:
            todo += [side, [v for v in part if v not in set(side)]]
    return sorted(out)
