"""Hierarchies of groups, and their best frontiers. Kernels on one component's matrix of pair scores."""

from __future__ import annotations

import numpy as np

from noisyrank.operators.segments import best_of, combine_tables

Tree = int | tuple


def leaves(tree: Tree) -> list[int]:
    out, todo = [], [tree]
    while todo:
        t = todo.pop()
        if isinstance(t, int):
            out.append(t)
        else:
            todo += [t[1], t[0]]
    return out


def agglomerate(p: np.ndarray, linkage: str, items: list[int]) -> Tree:
    """Join the two closest groups until one is left: 'single' by the best pair between them, 'average' by the mean.

    A joined group's closeness to any other follows from its two parts', so a step is one look at the matrix.
    """
    trees: list[Tree] = list(items)
    near = p[np.ix_(items, items)].astype(float)
    np.fill_diagonal(near, -np.inf)
    count = np.ones(len(items))
    while len(trees) > 1:
        a, b = divmod(int(near.argmax()), len(trees))
        row = np.maximum(near[a], near[b]) if linkage == "single" else (count[a] * near[a] + count[b] * near[b]) / (count[a] + count[b])
        row[a] = -np.inf
        near[a], near[:, a] = row, row
        count[a] += count[b]
        trees[a] = (trees[a], trees.pop(b))
        keep = np.arange(len(near)) != b
        near, count = near[np.ix_(keep, keep)], count[keep]
    return trees[0]


def divide(p: np.ndarray, items: list[int]) -> Tree:
    """Split items in two by the weakest cut that growing from the two least alike items finds, and so on down."""
    parts, halves = [list(items)], {}
    for at, own in enumerate(parts):  # parts grows; halves come after their whole
        if len(own) > 1:
            halves[at] = (len(parts), len(parts) + 1)
            parts += _halves(p, own)
    built: list[Tree] = [own[0] for own in parts]
    for at in sorted(halves, reverse=True):
        built[at] = (built[halves[at][0]], built[halves[at][1]])
    return built[0]


def _halves(p: np.ndarray, items: list[int]) -> list[list[int]]:
    block = p[np.ix_(items, items)]
    a, b = divmod(int(np.argmin(np.where(np.eye(len(items), dtype=bool), np.inf, block))), len(items))
    sums, counts = block[:, [a, b]].copy(), np.ones(2)
    sides: list[list[int]] = [[a], [b]]
    for i in sorted(set(range(len(items))) - {a, b}, key=lambda i: -abs(block[i, a] - block[i, b])):
        side = 0 if sums[i, 0] / counts[0] >= sums[i, 1] / counts[1] else 1
        sides[side].append(i)
        sums[:, side] += block[:, i]
        counts[side] += 1
    return [sorted(items[i] for i in s) for s in sides]


def hierarchy(p: np.ndarray, linkage: str = "average") -> Tree:
    """'single', 'average', 'divisive', or 'hybrid': parts linked by positive pairs on top, average linkage inside them."""
    items = list(range(len(p)))
    clean = np.where(np.isneginf(p), -1e6, p)
    if linkage == "divisive":
        return divide(clean, items)
    if linkage != "hybrid":
        return agglomerate(clean, linkage, items)
    parts, left = [], set(items)
    while left:
        todo, part = [min(left)], []
        while todo:
            i = todo.pop()
            if i in left:
                left.discard(i)
                part.append(i)
                todo += [j for j in left if p[i, j] > 0]
        parts.append(agglomerate(clean, "average", sorted(part)))
    out = parts[0]
    for part in parts[1:]:
        out = (out, part)
    return out


def _flat(tree: Tree) -> tuple[list[tuple[int, int] | None], list[list[int]]]:
    """Children of each node, parts before their whole, and each node's items."""
    order, todo = [], [tree]
    while todo:
        t = todo.pop()
        order.append(t)
        if not isinstance(t, int):
            todo += [t[0], t[1]]
    kids, items, at = [], [], {}
    for t in reversed(order):
        at[id(t) if not isinstance(t, int) else ("leaf", t)] = len(kids)
        if isinstance(t, int):
            kids.append(None)
            items.append([t])
        else:
            pair = tuple(at[id(c) if not isinstance(c, int) else ("leaf", c)] for c in t)
            kids.append(pair)
            items.append(items[pair[0]] + items[pair[1]])
    return kids, items


def best_frontiers(tree: Tree, score, sizes: np.ndarray, k: int, r: int = 1) -> list[tuple[float, tuple]]:
    """The r best answers of k groups among the tree's frontiers: groups of at least a cut are big, the rest at most it.

    score: group score of a list of items (-inf if they must not be one group). A subtree that weighs less than the cut
    has no big group, and its best frontier is the same for all such cuts: only heavier nodes are done again.
    """
    kids, items = _flat(tree)
    weight = [float(sizes[own].sum()) for own in items]
    scores = [score(own) for own in items]
    free = []
    for pair, s in zip(kids, scores, strict=True):
        free.append(s if pair is None else max(s, free[pair[0]] + free[pair[1]]))
    found: list = []
    for cut in sorted({0.0, *(w for w, s in zip(weight, scores, strict=True) if np.isfinite(s))}):
        if k and cut * k > weight[-1] * (1 + 1e-9):
            break  # k groups of that weight don't fit
        tables: dict[int, dict] = {}
        for at, pair in enumerate(kids):
            if weight[at] < cut:
                continue
            out: dict = {}
            if np.isfinite(scores[at]):
                if weight[at] <= cut:
                    out.setdefault(0, []).append((scores[at], ()))
                out.setdefault(1, []).append((scores[at], (tuple(sorted(items[at])),)))
            if pair is not None:
                parts = [tables.pop(c) if c in tables else {0: [(free[c], ())]} for c in pair]
                for n, both in combine_tables(parts[0], parts[1], k, r).items():
                    out.setdefault(n, []).extend(both)
            tables[at] = {n: best_of(v, r) for n, v in out.items() if n <= k}
        found += tables[len(kids) - 1].get(k, [])
    return best_of(found, r)


def order_from_tree(tree: Tree) -> list[int]:
    return leaves(tree)
