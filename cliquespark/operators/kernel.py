"""Exact clique kernels on one graph held as bit sets (Python integers); no Spark in here.

A local graph is a list `adj` of neighbour sets over vertices 0..n-1.  Sets of candidates are integers too.  The kernels renumber a piece
by the order they search in, so that the lowest set bit is always the next vertex.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np


def bits(x: int) -> Iterator[int]:
    while x:
        low = x & -x
        yield low.bit_length() - 1
        x ^= low


def mask_of(vertices) -> int:
    out = 0
    for v in vertices:
        out |= 1 << v
    return out


@dataclass
class BitGraph:
    """A graph with its outside ids: ids[v] belongs to vertex v; ids ascend.  clique: the ids of one that is known from the graph's making."""

    ids: list[int]
    adj: list[int]
    clique: list[int] = field(default_factory=list)

    @classmethod
    def from_edges(cls, edges, vertices=()) -> BitGraph:
        ids = sorted({int(v) for e in edges for v in e} | {int(v) for v in vertices})
        at = {v: k for k, v in enumerate(ids)}
        adj = [0] * len(ids)
        for a, b in edges:
            if a != b:
                adj[at[a]] |= 1 << at[b]
                adj[at[b]] |= 1 << at[a]
        return cls(ids, adj)

    @property
    def n(self) -> int:
        return len(self.adj)

    @property
    def m(self) -> int:
        return sum(a.bit_count() for a in self.adj) // 2

    @property
    def everything(self) -> int:
        return (1 << self.n) - 1

    def named(self, vertices) -> list[int]:
        return sorted(self.ids[v] for v in vertices)


def size_of(adj: list[int], cand: int) -> tuple[int, int]:
    """Order and size of the induced graph."""
    return cand.bit_count(), sum((adj[v] & cand).bit_count() for v in bits(cand)) // 2


def density(n: int, m: int) -> float:
    return 2.0 * m / (n * (n - 1)) if n > 1 else 0.0


def matrix(adj: list[int], vertices: list[int]) -> np.ndarray:
    """0/1 adjacency of the given vertices, in their order."""
    if not vertices:
        return np.zeros((0, 0), np.int64)
    width = (max(vertices) >> 3) + 1
    full = (1 << 8 * width) - 1
    rows = np.frombuffer(b"".join((adj[v] & full).to_bytes(width, "little") for v in vertices), np.uint8).reshape(len(vertices), width)
    return np.unpackbits(rows, axis=1, bitorder="little")[:, vertices].astype(np.int64)


def induced(adj: list[int], cand: int) -> tuple[list[int], list[int]]:
    """The vertices of cand and their adjacency, numbered 0..len(cand)-1 in their order."""
    vertices = list(bits(cand))
    return vertices, _renumbered(adj, vertices)


# -- orders ------------------------------------------------------------------------------------------------------------

def degree_order(adj: list[int], cand: int) -> list[int]:
    """Vertices so that each one has least degree among itself and those before it; ties by extension degree, then by id (last leaves first)."""
    vertices = list(bits(cand))
    degree = np.array([(adj[v] & cand).bit_count() for v in vertices], np.int64)
    if len(vertices) > LISTED and (degree * degree).sum() <= SPARSE * len(vertices) ** 2:
        return [vertices[k] for k in _order_of_lists(_neighbour_lists(adj, cand, vertices), degree)]
    row = _rows(adj, cand, vertices)
    alive = np.ones(len(vertices), bool)
    out = []
    for _ in vertices:
        live = np.where(alive, degree, len(vertices) + 1)
        ties = np.flatnonzero(live == live.min())
        if len(ties) > 1:
            left = np.where(alive, degree, 0)
            extension = np.concatenate([row(ties[k: k + 256]).astype(np.int64) @ left for k in range(0, len(ties), 256)])
            ties = ties[extension == extension.min()]
        v = int(ties[0])
        out.append(vertices[v])
        alive[v] = False
        degree = degree - row(v)
    return out[::-1]


#: Above LISTED vertices, graphs whose squared degrees sum up to at most SPARSE * n * n are ordered by neighbour lists.
LISTED, SPARSE = 128, 8
#: Keys of the order by lists: degree * EXTENSION + extension degree; GONE is above all of them.
EXTENSION, GONE = 1 << 38, 1 << 62


def _neighbour_lists(adj: list[int], cand: int, vertices: list[int]) -> list[np.ndarray]:
    """The neighbours of each vertex inside cand, by their numbers in vertices."""
    at = np.zeros((vertices[-1] + 1) if vertices else 0, np.int64)
    at[vertices] = np.arange(len(vertices))
    none = np.zeros(0, np.int64)

    def near(v: int) -> np.ndarray:
        inside = adj[v] & cand
        if not inside:
            return none
        raw = np.frombuffer(inside.to_bytes((inside.bit_length() + 7) // 8, "little"), np.uint8)
        full = np.flatnonzero(raw)
        byte, bit = np.nonzero(np.unpackbits(raw[full, None], axis=1, bitorder="little"))
        return at[8 * full[byte] + bit]

    return [near(v) for v in vertices]


def _order_of_lists(near: list[np.ndarray], degree: np.ndarray) -> list[int]:
    """degree_order of 0..n-1 with both degrees kept up to date: a step costs a look through n keys and its neighbours' lists."""
    degree = degree.copy()
    own = np.repeat(np.arange(len(near)), degree)
    key = degree * EXTENSION + np.bincount(own, degree[np.concatenate(near)] if len(own) else None, len(near)).astype(np.int64)
    out = []
    for _ in near:
        v = int(key.argmin())
        out.append(v)
        key[v] = GONE
        around = near[v][key[near[v]] < GONE // 2]
        if len(around):
            key[around] -= EXTENSION + degree[v]
            np.subtract.at(key, np.concatenate([near[u] for u in around]), 1)
            degree[around] -= 1
    return out[::-1]


#: Up to this many vertices a piece's adjacency is held as bytes while it is ordered; beyond, rows are unpacked as they are asked for.
UNPACKED = 4096


def _rows(adj: list[int], cand: int, vertices: list[int]) -> Callable:
    """Rows of the induced 0/1 adjacency by their numbers in vertices, from bits or from bytes."""
    if len(vertices) <= UNPACKED:
        a = matrix(adj, vertices).astype(np.uint8)
        return a.__getitem__
    columns = np.array(vertices)
    width = (vertices[-1] >> 3) + 1
    packed = np.frombuffer(b"".join((adj[v] & cand).to_bytes(width, "little") for v in vertices), np.uint8).reshape(len(vertices), width)
    return lambda k: np.unpackbits(packed[k], axis=-1, bitorder="little")[..., columns]


def static_degree_order(adj: list[int], cand: int) -> list[int]:
    return sorted(bits(cand), key=lambda v: (-(adj[v] & cand).bit_count(), v))


def random_order(adj: list[int], cand: int, seed: int = 0) -> list[int]:
    vertices = list(bits(cand))
    return [vertices[k] for k in np.random.default_rng([seed, cand.bit_count(), cand & 0xFFFFFFFF]).permutation(len(vertices))]


def greedy_colors(adj: list[int], order: list[int]) -> dict[int, int]:
    """Each vertex, in turn, takes the lowest colour that none of its neighbours has; colours begin at 1."""
    classes: list[int] = []
    color = {}
    for v in order:
        for k, members in enumerate(classes):
            if not adj[v] & members:
                classes[k] |= 1 << v
                color[v] = k + 1
                break
        else:
            classes.append(1 << v)
            color[v] = len(classes)
    return color


def optimal_colors(adj: list[int], order: list[int]) -> dict[int, int]:
    """A colouring with the fewest colours, by backtracking; for tiny graphs."""
    greedy = greedy_colors(adj, order)
    for k in range(1, max(greedy.values(), default=0)):
        classes = [0] * k
        color: dict[int, int] = {}

        def place(i: int) -> bool:
            if i == len(order):
                return True
            v, fresh = order[i], False
            for c in range(k):
                if adj[v] & classes[c] or (not classes[c] and fresh):
                    continue
                fresh |= not classes[c]
                classes[c] |= 1 << v
                color[v] = c + 1
                if place(i + 1):
                    return True
                classes[c] ^= 1 << v
            return False

        if place(0):
            return color
    return greedy


def color_order(adj: list[int], cand: int, reverse_ties: bool = False) -> list[int]:
    """By colour, highest first; inside a colour by degree order (or its reverse)."""
    order = degree_order(adj, cand)
    return by_color(order, greedy_colors(adj, order), reverse_ties)


def by_color(order: list[int], color: dict[int, int], reverse_ties: bool = False) -> list[int]:
    """The vertices of an order by colour, highest first; inside a colour along the order (or against it)."""
    place = {v: k for k, v in enumerate(order)}
    return sorted(order, key=lambda v: (-color[v], -place[v] if reverse_ties else place[v]))


def peel_order(adj: list[int], cand: int, order: str, seed: int = 0) -> list[int]:
    """The order in which a partitioner peels vertices off."""
    if order == "color":
        return color_order(adj, cand)
    if order == "color_reverse_ties":
        return color_order(adj, cand, True)
    if order == "degree":
        return degree_order(adj, cand)
    if order == "min_degree":
        return degree_order(adj, cand)[::-1]
    if order == "static":
        return static_degree_order(adj, cand)
    if order == "random":
        return random_order(adj, cand, seed)
    if order == "id":
        return list(bits(cand))
    raise ValueError(f"unknown order {order!r}")


def color_bound(adj: list[int], cand: int) -> int:
    """Number of colours of the fast greedy colouring: an upper bound on any clique inside cand."""
    k = 0
    while cand:
        k += 1
        left = cand
        while left:
            low = left & -left
            v = low.bit_length() - 1
            cand ^= low
            left = (left ^ low) & ~adj[v]
    return k


def greedy_clique(adj: list[int], cand: int, starts: int = 8) -> list[int]:
    """A maximal clique, grown from each of the first vertices in turn by most common neighbours; the warm start."""
    best: list[int] = []
    for v in static_degree_order(adj, cand)[:starts]:
        own = grown_clique(adj, adj[v] & cand, v)
        if len(own) > len(best):
            best = own
    return best


def grown_clique(adj: list[int], left: int, v: int, beat: int = 0) -> list[int]:
    """v and, of left, the vertex of most neighbours in it, again and again; given up when no more than beat vertices can come of it."""
    own = [v]
    while left:
        if len(own) + left.bit_count() <= beat:
            return []
        w = max(bits(left), key=lambda u: ((adj[u] & left).bit_count(), -u))
        own.append(w)
        left &= adj[w]
    return own


# -- search --------------------------------------------------------------------------------------------------------------

@dataclass
class Found:
    """What a search over one piece reports: best is None when nothing larger than the incumbent exists (or was reached)."""

    best: list[int] | None = None
    nodes: int = 0
    prunes: int = 0
    seconds: float = 0.0
    proved: bool = True
    ties: list[list[int]] = field(default_factory=list)


def _renumbered(adj: list[int], order: list[int]) -> list[int]:
    at = {v: k for k, v in enumerate(order)}
    inside = mask_of(order)
    return [mask_of(at[w] for w in bits(adj[v] & inside)) for v in order]


def _classes(adj: list[int], away: list[int], cand: int, skip: int) -> tuple[list[int], list[int]]:
    """Vertices with colours above skip, colours ascending; greedy along the numbering.  away[v]: neither v nor a neighbour of it."""
    order, colors, k = [], [], 0
    while cand and k < skip:  # these colours are not searched: nothing is listed
        k += 1
        left = cand
        while left:
            low = left & -left
            cand ^= low
            left &= away[low.bit_length() - 1]
    while cand:
        k += 1
        left, listed = cand, len(order)
        while left:
            low = left & -left
            v = low.bit_length() - 1
            cand ^= low
            left &= away[v]
            order.append(v)
        colors += [k] * (len(order) - listed)
    return order, colors


def _reclasses(adj: list[int], away: list[int], cand: int, skip: int) -> tuple[list[int], list[int]]:
    """As _classes, but a vertex above the threshold is first tried in a lower class, moving its one conflict there to another."""
    classes: list[int] = []
    for v in bits(cand):
        for k, members in enumerate(classes):
            if not adj[v] & members:
                classes[k] |= 1 << v
                break
        else:
            if len(classes) >= skip > 1:
                for i in range(min(skip, len(classes)) - 1):
                    clash = adj[v] & classes[i]
                    if clash & (clash - 1):
                        continue
                    w = clash.bit_length() - 1
                    j = next((j for j in range(i + 1, min(skip, len(classes))) if not adj[w] & classes[j]), None)
                    if j is not None:
                        classes[i] ^= clash | 1 << v
                        classes[j] |= clash
                        break
                else:
                    classes.append(1 << v)
            else:
                classes.append(1 << v)
    order, colors = [], []
    for k, members in enumerate(classes, 1):
        if k > skip:
            for v in bits(members):
                order.append(v)
                colors.append(k)
    return order, colors


def colour_bound_search(
    adj: list[int], cand: int, incumbent: int = 0, path: int = 0, *, recolor: str = "always", keep_ties: bool = False, prune: bool = True,
    refresh: Callable[[], int] | None = None, refresh_nodes: int = 5000, budget: int | None = None, improve: Callable[[list[int]], None] | None = None, classes=_classes,
) -> Found:
    """Branch and bound over cand for a clique of more than `incumbent` vertices, `path` of which are fixed outside cand.

    Candidates go by falling colour; one whose colour cannot lift the clique above the incumbent ends its level, since all after it have no
    higher one.  recolor='inherit' keeps the colours of the piece in all levels.  keep_ties collects all cliques of the
    most vertices above the incumbent.
    """
    began = time.perf_counter()
    out = Found()
    order = degree_order(adj, cand)
    local = _renumbered(adj, order)
    everything = (1 << len(order)) - 1
    away = [everything & ~(a | 1 << v) for v, a in enumerate(local)]
    limit = [incumbent]
    inherited = None
    if recolor == "inherit":
        first, colors = _classes(local, away, everything, 0)
        inherited = dict(zip(first, colors))
        by_color = first

    def level(p: int, depth: int) -> tuple[list[int], list[int]]:
        need = limit[0] - path - depth if prune else 0
        if inherited is not None:
            chosen = [v for v in by_color if p >> v & 1 and inherited[v] > need]
            return chosen, [inherited[v] for v in chosen]
        if not prune:
            chosen = list(bits(p))
            return chosen, [len(chosen)] * len(chosen)
        return classes(local, away, p, max(need, 0))

    def done(q: list[int]) -> None:
        size = path + len(q)
        if size > limit[0]:
            best = [order[v] for v in q]
            if keep_ties:
                if size > limit[0] + 1:
                    limit[0] = size - 1
                    out.ties.clear()
                out.ties.append(best)
                return
            limit[0] = size
            out.best = best
            if improve:
                improve(best)

    q: list[int] = []
    if not everything:
        done(q)
        out.seconds = time.perf_counter() - began
        return out
    stack = [(everything, *level(everything, 0))]
    if not stack[0][1]:
        out.prunes += 1
    while stack:
        p, chosen, colors = stack[-1]
        if not chosen or prune and path + len(q) + colors[-1] <= limit[0]:
            out.prunes += bool(chosen)
            stack.pop()
            if q and stack:
                q.pop()
            continue
        v = chosen.pop()
        colors.pop()
        p &= ~(1 << v)
        stack[-1] = (p, chosen, colors)
        out.nodes += 1
        if budget is not None and out.nodes > budget:
            out.proved = False
            break
        if refresh and out.nodes % refresh_nodes == 0:
            limit[0] = max(limit[0], refresh())
        q.append(v)
        below = p & local[v]
        if below:
            stack.append((below, *level(below, len(q))))
        else:
            done(q)
            q.pop()
    out.seconds = time.perf_counter() - began
    return out


def brute_force(adj: list[int], cand: int, incumbent: int = 0, path: int = 0, **_) -> Found:
    """The decomposition with no bound at all."""
    return colour_bound_search(adj, cand, incumbent, path, prune=False)


def recolor_swap(adj: list[int], cand: int, incumbent: int = 0, path: int = 0, **options) -> Found:
    """Colour-bound search whose colouring moves single conflicts to other classes."""
    return colour_bound_search(adj, cand, incumbent, path, classes=_reclasses, **options)


def suffix_table(adj: list[int], cand: int, incumbent: int = 0, path: int = 0, *, budget: int | None = None, **_) -> Found:
    """No colours: the best clique of every suffix of the order, from the last vertex on, bounds the search in longer suffixes."""
    began = time.perf_counter()
    out = Found()
    order = degree_order(adj, cand)[::-1]
    local = _renumbered(adj, order)
    n = len(order)
    table = [0] * (n + 1)
    best: list[int] = []

    def grow(p: int, q: list[int]) -> bool:
        nonlocal best
        if not p:
            if len(q) > len(best):
                best = list(q)
                return True
            return False
        while p:
            out.nodes += 1
            if budget is not None and out.nodes > budget:
                out.proved = False
                return True
            if len(q) + p.bit_count() <= len(best):
                out.prunes += 1
                return False
            low = p & -p
            v = low.bit_length() - 1
            if len(q) + table[v] <= len(best):
                out.prunes += 1
                return False
            p ^= low
            if grow(p & local[v], [*q, v]):
                return True
        return False

    for v in range(n - 1, -1, -1):
        later = ~((2 << v) - 1) & ((1 << n) - 1)
        grow(later & local[v], [v])
        table[v] = len(best)
        if not out.proved:
            break
    if path + len(best) > incumbent:
        out.best = [order[v] for v in best]
    out.seconds = time.perf_counter() - began
    return out


SOLVERS: dict[str, Callable[..., Found]] = {"cbs": colour_bound_search, "brute": brute_force, "recolor_swap": recolor_swap, "suffix_table": suffix_table}


def register_solver(name: str, solver: Callable[..., Found]) -> None:
    SOLVERS[name] = solver


def solve_local(graph: BitGraph, solver: str = "cbs", incumbent: int = 0, **options) -> list[int]:
    """Ids of a maximum clique (empty when none is larger than the incumbent)."""
    found = SOLVERS[solver](graph.adj, graph.everything, incumbent, **options)
    return graph.named(found.best or [])


def all_maximum(graph: BitGraph) -> list[list[int]]:
    """All maximum cliques: the size first, then a search that keeps ties."""
    if not graph.n:
        return []
    size = len(solve_local(graph))
    found = colour_bound_search(graph.adj, graph.everything, size - 1, keep_ties=True)
    return sorted(graph.named(q) for q in found.ties)
