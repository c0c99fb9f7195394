"""Lower bounds on how many entities a small graph of groups stands for. Driver code over a few thousand vertices."""

from __future__ import annotations

Graph = dict[int, set[int]]


def _bits(mask: int):
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def chordal_order(adj: Graph) -> tuple[list[int], Graph]:
    """Elimination order that adds least fill at each step (ties: degree, id), and the filled graph. Neighbours are bits of a number."""
    names = sorted(adj)
    at = {v: i for i, v in enumerate(names)}
    live = [sum(1 << at[n] for n in adj[v]) for v in names]
    filled = list(live)

    def cost(i: int) -> tuple[int, int, int]:
        around = live[i]
        missing = sum((around & ~live[a]).bit_count() - 1 for a in _bits(around))  # each lacks itself
        return missing // 2, around.bit_count(), i

    costs = {i: cost(i) for i in range(len(names))}
    order = []
    while costs:
        missing, _, v = min(costs.values())
        del costs[v]
        around, stale = live[v], live[v]
        for a in _bits(around):
            if missing:
                new = around & ~live[a] & ~(1 << a)
                live[a] |= new
                filled[a] |= new
                stale |= live[a]
            live[a] &= ~(1 << v)
        for a in _bits(stale & ~(1 << v)):
            costs[a] = cost(a)
        order.append(names[v])
    return order, {v: {names[i] for i in _bits(filled[at[v]])} for v in names}


def cover_count(order: list[int], filled: Graph) -> int:
    """Cliques that a walk along the order opens, each covering a vertex and its filled neighbours."""
    covered: set[int] = set()
    count = 0
    for v in order:
        if v not in covered:
            covered |= filled[v]
            covered.add(v)
            count += 1
    return count


def estimate(adj: Graph) -> int:
    return cover_count(*chordal_order(adj))


def exact_cover_number(adj: Graph) -> int:
    """Fewest cliques that cover all vertices, by search; for tests on a dozen vertices."""
    vertices = sorted(adj)
    best = len(vertices)

    def place(i: int, cliques: list[set[int]]) -> None:
        nonlocal best
        if len(cliques) >= best:
            return
        if i == len(vertices):
            best = len(cliques)
            return
        v = vertices[i]
        for c in cliques:
            if c <= adj[v]:
                c.add(v)
                place(i + 1, cliques)
                c.remove(v)
        place(i + 1, [*cliques, {v}])

    place(0, [])
    return best if vertices else 0


#: Vertices of a component up to which it is made chordal; of a larger one, independent vertices are counted.
CHORDAL_MOST = 48


def independent_count(adj: Graph, order) -> int:
    """Vertices, taken in order, none of which sees another: each needs a clique of its own."""
    kept: set[int] = set()
    for v in order:
        if not adj[v] & kept:
            kept.add(v)
    return len(kept)


class CoverCounter:
    """The estimate while vertices arrive. Components are independent, so only those that vertices joined are done again.

    A component is only looked at when the count could have reached what is asked for, each vertex counting one until
    then; the count given is at most the cover number at any time.
    """

    def __init__(self, ask: int = 0) -> None:
        self.ask = ask
        self.adj: Graph = {}
        self.part: dict[int, int] = {}
        self.members: dict[int, list[int]] = {}
        self.covers: dict[int, int] = {}
        self.late: dict[int, int] = {}  # vertices of a component that its cover doesn't know yet
        self.total = 0

    def add(self, vertex: int, neighbours) -> int:
        near = [n for n in neighbours if n in self.adj]
        self.adj[vertex] = set(near)
        for n in near:
            self.adj[n].add(vertex)
        members, late = [vertex], 1
        for p in {self.part[n] for n in near}:
            members += self.members.pop(p)
            late += self.late.pop(p, 0) + self.covers[p]
            self.total -= self.covers.pop(p)
        for m in members:
            self.part[m] = vertex
        self.members[vertex], self.covers[vertex] = members, 0
        if len(members) == 1:
            self.covers[vertex], late = 1, 0
            self.total += 1
        else:
            self.late[vertex] = late
        if self.total + sum(self.late.values()) >= self.ask:
            self._settle()
        return self.total

    def _settle(self) -> None:
        for p in sorted(self.late, key=lambda p: -self.late[p]):
            if self.total + sum(self.late.values()) < self.ask:
                return
            del self.late[p]
            self.covers[p] = self._cover(self.members[p])
            self.total += self.covers[p]

    def _cover(self, members: list[int]) -> int:
        own = set(members)
        adj = {m: self.adj[m] & own for m in members}
        if all(len(n) == len(members) - 1 for n in adj.values()):
            return 1
        return estimate(adj) if len(members) <= CHORDAL_MOST else independent_count(adj, sorted(members, key=lambda m: (len(adj[m]), m)))
