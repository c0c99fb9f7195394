"""Exact groupings of small sets of signed pairs, by search and by linear programming. Kernels on one component."""

from __future__ import annotations

from itertools import combinations

import numpy as np


def best_partition(p: np.ndarray) -> tuple[float, list[list[int]]]:
    """The partition of most pair score inside groups, by dynamic programming over subsets; for a dozen items."""
    n = len(p)
    inside = np.zeros(1 << n)
    for mask in range(1, 1 << n):
        low = (mask & -mask).bit_length() - 1
        rest = mask & (mask - 1)
        inside[mask] = inside[rest] + sum(p[low, j] for j in range(n) if rest >> j & 1)
    best, pick = np.zeros(1 << n), [0] * (1 << n)
    for mask in range(1, 1 << n):
        low = mask & -mask
        rest = mask ^ low
        value, sub = -np.inf, rest
        while True:
            v = inside[sub | low] + best[rest ^ sub]
            if v > value + 1e-12:
                value, pick[mask] = v, sub | low
            if not sub:
                break
            sub = (sub - 1) & rest
        best[mask] = value
    groups, mask = [], (1 << n) - 1
    while mask:
        groups.append([i for i in range(n) if pick[mask] >> i & 1])
        mask ^= pick[mask]
    return float(best[-1]) if n else 0.0, groups


class BoundedProgramme:
    """Most c.x with 0 <= x <= 1 and rows of the form x[a] + x[b] - x[d] <= 1 that come as they are found violated.

    Basic variables are kept as b - t x over the non-basic ones, which stand at one of their bounds. To begin with all
    are non-basic at the bound that c likes, so costs always have the right signs and each new row only asks for steps
    of the dual method from the last solution.
    """

    def __init__(self, c: np.ndarray):
        n = len(c)
        self.n, self.count, self.costs = n, n, c.astype(float).copy()
        self.free, self.basic = np.arange(n), np.empty(0, int)  # variables from n on are slacks
        self.upper = c > 0  # which non-basic ones stand at 1
        self.t, self.b = np.zeros((0, n)), np.zeros(0)
        self.place = {i: (False, i) for i in range(n)}  # variable: is it basic, row or column

    def solution(self) -> np.ndarray:
        x = np.zeros(self.n)
        own = self.free < self.n
        x[self.free[own]] = self.upper[own]
        rows = self.basic < self.n
        x[self.basic[rows]] = self.b[rows]
        return x

    def add(self, triples: list[tuple[int, int, int]]) -> None:
        x, rows, values = self.solution(), [], []
        for triple in triples:
            row, value = np.zeros(self.n), 1.0
            for v, sign in zip(triple, (1.0, 1.0, -1.0), strict=True):
                value -= sign * x[v]
                is_basic, at = self.place[v]
                if is_basic:
                    row -= sign * self.t[at]
                else:
                    row[at] += sign
            rows.append(row)
            values.append(value)
        first, names = len(self.basic), self.count + np.arange(len(triples))
        self.count += len(triples)
        self.basic, self.t, self.b = np.r_[self.basic, names], np.vstack([self.t, *rows]), np.r_[self.b, values]
        self.place |= {int(v): (True, first + i) for i, v in enumerate(names)}

    def solve(self, limit: int) -> int | None:
        """Steps taken until all bounds hold; None if the limit or a dead end comes first."""
        for step in range(limit):
            top = np.where(self.basic < self.n, 1.0, np.inf)
            over = np.maximum(-self.b, self.b - top)
            r = int(over.argmax()) if len(over) else 0
            if not len(over) or over[r] <= 1e-8:
                return step
            raise_ = self.b[r] < 0
            row = self.t[r]
            helps = (row < -1e-9) != self.upper if raise_ else (row > 1e-9) != self.upper
            helps &= np.abs(row) > 1e-9
            if not helps.any():
                return None
            ratio = np.where(helps, np.abs(self.costs) / np.maximum(np.abs(row), 1e-12), np.inf)
            near = np.flatnonzero(ratio <= ratio.min() + 1e-12)
            self._pivot(r, int(near[np.abs(row[near]).argmax()]), 0.0 if raise_ else 1.0)
        return None

    def _pivot(self, r: int, q: int, bound: float) -> None:
        pivot = self.t[r, q]
        delta = (self.b[r] - bound) / pivot
        column = self.t[:, q].copy()
        self.b -= column * delta
        self.b[r] = float(self.upper[q]) + delta
        row = self.t[r] / pivot
        row[q] = 1 / pivot
        column[r] = 0
        self.t[:, q] = 0
        self.t -= np.outer(column, row)
        self.t[r] = row
        cost = self.costs[q]
        self.costs[q] = 0
        self.costs -= cost * row
        out, in_ = int(self.basic[r]), int(self.free[q])
        self.basic[r], self.free[q], self.upper[q] = in_, out, bound == 1.0
        self.place[in_], self.place[out] = (True, r), (False, q)


def _violated(full: np.ndarray, number: np.ndarray, most: int) -> list[tuple[int, int, int]]:
    """The triangles i-j-k most at odds: i with j and j with k more together than i with k."""
    found = []
    for j in range(len(full)):
        gap = full[:, j][:, None] + full[j][None, :] - full - 1
        gap[j], gap[:, j] = 0, 0
        for i, k in zip(*np.nonzero(np.triu(gap, 1) > 1e-6), strict=True):
            found.append((gap[i, k], (int(number[i, j]), int(number[j, k]), int(number[i, k]))))
    return [t for _, t in sorted(found, reverse=True)[:most]]


def lp_grouping(p: np.ndarray, rounding: str = "threshold", most: int = 120, steps: int = 30_000) -> dict:
    """Relaxed grouping: a variable per pair, triangles kept consistent by rows that are added as they are violated.

    Gives groups, objective (pairs counted once, as in correlation clustering), integral and solved. An integral
    solution is optimal; otherwise groups are rounded: 'threshold' joins pairs of at least a half, 'pivot' opens balls.
    Not solved: more than ``most`` items, or more than ``steps`` steps; nothing is claimed of such groups.
    """
    n = len(p)
    unsolved = {"groups": [[i] for i in range(n)], "objective": None, "integral": False, "solved": False}
    if n > most:
        return unsolved
    if n < 2:
        return unsolved | {"objective": 0.0, "integral": True, "solved": True}
    left, right = np.triu_indices(n, 1)
    number = np.zeros((n, n), int)
    number[left, right] = number[right, left] = np.arange(len(left))
    c = np.where(np.isneginf(p), -1e6, p)[left, right]
    programme = BoundedProgramme(c)
    while True:
        x, full = programme.solution(), np.eye(n)
        full[left, right] = full[right, left] = x
        rows = _violated(full, number, 4 * n + 20)
        if not rows:
            break
        programme.add(rows)
        took = programme.solve(steps)
        if took is None:
            return unsolved
        steps -= took
    integral = bool(np.all(np.minimum(np.abs(x), np.abs(x - 1)) < 1e-6))
    groups = _balls(full) if rounding == "pivot" and not integral else _closure(full >= 0.5)
    return {"groups": groups, "objective": float(c @ x - c[c < 0].sum()), "integral": integral, "solved": True, "x": full}


def inside_score(p: np.ndarray, groups: list[list[int]]) -> float:
    """Summed pair scores inside groups."""
    clean = np.where(np.isneginf(p), -1e6, p)
    return float(sum(clean[np.ix_(g, g)][np.triu_indices(len(g), 1)].sum() for g in groups))


def exact_grouping(p: np.ndarray, most: int = 120, nodes: int = 60) -> dict:
    """The grouping of most agreement, with exact: proven or not. Subsets for a dozen items; the programme beyond, and where
    its solution is fractional, both answers for the least settled pair, as long as the bound leaves a better one."""
    if len(p) <= 12:
        return {"groups": best_partition(p)[1], "exact": True, "integral": None, "objective": None}
    root = lp_grouping(p, most=most)
    if not root["solved"]:
        return {"groups": contract(p), "exact": False, "integral": False, "objective": None}
    base = float(np.minimum(np.where(np.isneginf(p), -1e6, p), 0)[np.triu_indices(len(p), 1)].sum())
    best = max((root["groups"], contract(p)), key=lambda g: inside_score(p, g))
    value, todo, exact = inside_score(p, best) - base, [({}, root)], True
    while todo:
        fixed, found = todo.pop()
        # The objective of a part counts its fixed pairs at their own scores.
        bound = found["bound"] if "bound" in found else found["objective"]
        if bound <= value + 1e-7:
            continue
        if found["integral"]:
            mine = inside_score(p, found["groups"]) - base
            if mine > value:
                best, value = found["groups"], mine
            continue
        if nodes <= 0:
            exact = False
            break
        open_ = np.abs(found["x"] - 0.5)
        i, j = divmod(int(open_.argmin()), len(p))
        for together in (False, True):
            mine = fixed | {(i, j): together}
            q = p.astype(float).copy()
            for (a, b), t in mine.items():
                q[a, b] = q[b, a] = 1e6 if t else -1e6
            part = lp_grouping(q, most=most)
            nodes -= 1
            if not part["solved"]:
                exact = False
                continue
            if any(abs(part["x"][a, b] - t) > 1e-6 for (a, b), t in mine.items()):
                continue  # the answers given contradict each other
            x = part["x"][np.triu_indices(len(p), 1)]
            c = np.where(np.isneginf(p), -1e6, p)[np.triu_indices(len(p), 1)]
            todo.append((mine, part | {"bound": float(c @ x) - base}))
    return {"groups": best, "exact": exact, "integral": root["integral"], "objective": root["objective"]}


def contract(p: np.ndarray) -> list[list[int]]:
    """Groups by joining, again and again, the two groups of most summed score while it is positive. Not exact: for sets too large for the programme."""
    groups = [[i] for i in range(len(p))]
    joined = np.where(np.isneginf(p), -1e9, p).astype(float)
    np.fill_diagonal(joined, -np.inf)
    while len(groups) > 1:
        a, b = sorted(divmod(int(joined.argmax()), len(groups)))
        if joined[a, b] <= 0:
            break
        joined[a] += joined[b]
        joined[:, a] = joined[a]
        joined[a, a] = -np.inf
        joined = np.delete(np.delete(joined, b, 0), b, 1)
        groups[a] += groups.pop(b)
    return [sorted(g) for g in groups]


def _closure(linked: np.ndarray) -> list[list[int]]:
    left, out = set(range(len(linked))), []
    while left:
        todo, group = [min(left)], set()
        while todo:
            i = todo.pop()
            if i in left:
                left.discard(i)
                group.add(i)
                todo += [j for j in left if linked[i, j]]
        out.append(sorted(group))
    return out


def _balls(x: np.ndarray) -> list[list[int]]:
    left, out = list(range(len(x))), []
    while left:
        ball = [j for j in left if j == left[0] or x[left[0], j] > 0.5]
        out.append(ball)
        left = [j for j in left if j not in ball]
    return out


def all_partitions(n: int):
    """Every partition of n items; for tests."""
    def grow(i: int, groups: list[list[int]]):
        if i == n:
            yield [list(g) for g in groups]
            return
        for g in groups:
            g.append(i)
            yield from grow(i + 1, groups)
            g.pop()
        groups.append([i])
        yield from grow(i + 1, groups)
        groups.pop()

    yield from grow(0, [])


def all_segmentations(n: int):
    """Every cut of a line of n places; for tests."""
    for bits in range(1 << max(0, n - 1)):
        out, start = [], 0
        for i in range(n - 1):
            if bits >> i & 1:
                out.append((start, i))
                start = i + 1
        if n:
            out.append((start, n - 1))
        yield out
