"""Best K segments of an ordered component, R best answers, and the combination of components. Kernels in numpy.

An answer is a set of big segments; all other segments are no heavier than a cut. Small segments between two big ones
are summed up once per gap, so each answer is one chain of big segments and the R best chains are the R best distinct
answers.
"""

from __future__ import annotations

import heapq
import math

import numpy as np

Chain = tuple[tuple[int, int], ...]

#: Last segments that are tried at a time.
PART = 32


def segment_scores(p: np.ndarray, outside: np.ndarray | None = None, max_width: int | None = None, min_cohesion: float | None = None) -> np.ndarray:
    """s[i, j]: group score of places i..j: twice the pairs inside less each item's negative scores; -inf where forbidden.

    p: scores in order, -inf for pairs that must not meet. outside: negative scores of each item to items elsewhere.
    """
    n = len(p)
    if not n:
        return np.zeros((0, 0))
    banned = np.isneginf(p)
    clean = np.where(banned, 0.0, p)
    np.fill_diagonal(clean, 0.0)
    lost = np.minimum(clean, 0).sum(axis=1) + (0 if outside is None else outside)
    run = np.r_[0.0, np.cumsum(lost)]
    width = np.arange(n)[None, :] - np.arange(n)[:, None] + 1
    inside = _block_sums(clean)
    allowed = (width >= 1) & (_block_sums(banned.astype(float)) < 0.5)
    if max_width is not None:
        allowed &= width <= max_width
    if min_cohesion is not None:
        allowed &= (width == 1) | (inside >= min_cohesion * width * (width - 1))
    return np.where(allowed, inside - (run[None, 1:] - run[:-1, None]), -np.inf)


def _block_sums(m: np.ndarray) -> np.ndarray:
    """b[i, j]: sum of the square block of places i..j."""
    n = len(m)
    square = np.zeros((n + 1, n + 1))
    square[1:, 1:] = m.cumsum(axis=0).cumsum(axis=1)
    corner = np.diag(square)
    return corner[None, 1:] + corner[:-1, None] - square[:-1, 1:] - square[1:, :-1].T


def _gaps(s: np.ndarray, small: np.ndarray, evidence: str) -> np.ndarray:
    """b[a, e]: evidence of all ways to cut places a..e-1 into small segments ('sum' gives totals and counts)."""
    n = len(s)
    fit = np.where(small, s, -np.inf)
    if evidence == "sum":
        return _summed_gaps(fit)
    if evidence == "max":
        return _best_gaps(fit)
    b = np.full((n + 1, n + 1), -np.inf)
    b[0, 0] = 0.0
    for e in range(1, n + 1):
        at = np.flatnonzero(np.isfinite(fit[:e, e - 1]))
        if len(at):
            b[:e, e] = np.logaddexp.reduce(b[:e, at] + fit[at, e - 1], axis=1)
        b[e, e] = 0.0
    return b


def _best_gaps(fit: np.ndarray) -> np.ndarray:
    """The best way for each gap. Last segments are tried in parts, short ones first; a part whose segments are all no better than their own splits is passed over: the splits serve any start as well."""
    n = len(fit)
    to = np.full((n + 1, n + 1), -np.inf)  # to[e, a]
    to[0, 0] = 0.0
    for e in range(1, n + 1):
        last, best = np.ascontiguousarray(fit[:e, e - 1]), to[e, :e]
        for j in range(e, 0, -PART):
            i = max(0, j - PART)
            if (last[i:j] > best[i:j]).any():
                np.maximum(best[:j], (to[i:j, :j] + last[i:j, None]).max(axis=0), out=best[:j])
        to[e, e] = 0.0
    return to.T


def _summed_gaps(fit: np.ndarray) -> np.ndarray:
    n = len(fit)
    total, count = np.zeros((n + 1, n + 1)), np.zeros((n + 1, n + 1))
    for a in range(n + 1):
        count[a, a] = 1.0
        for e in range(a + 1, n + 1):
            ok = np.isfinite(fit[a:e, e - 1])
            step = np.where(ok, fit[a:e, e - 1], 0.0)
            total[a, e] = ((total[a, a:e] + step * count[a, a:e]) * ok).sum()
            count[a, e] = (count[a, a:e] * ok).sum()
    return np.stack([total, count])


def _weights(sizes: np.ndarray) -> np.ndarray:
    run = np.r_[0.0, np.cumsum(sizes)]
    return np.round(run[None, 1:] - run[:-1, None], 6)  # sums in another order must compare equal


def _best_rows(values: np.ndarray, r: int) -> np.ndarray:
    """Row numbers of the r greatest values of each column."""
    if len(values) <= r:
        return np.tile(np.arange(len(values))[:, None], (1, values.shape[1]))
    return np.argpartition(-values, r - 1, axis=0)[:r]


class _Level:
    """Chains of one length: where each ends, its value, and whether its lightest segment is in the range asked for."""

    def __init__(self, ends=(), values=(), chains=()):
        self.ends, self.values, self.chains = np.asarray(ends, int), np.asarray(values, float), list(chains)

    def done(self, gap: np.ndarray, r: int) -> list[tuple[float, Chain]]:
        total = self.values + gap[self.ends, -1]
        return best_of([(float(total[i]), self.chains[i]) for i in np.flatnonzero(np.isfinite(total))], r)

    def extended(self, gap: np.ndarray, s: np.ndarray, r: int) -> list[tuple[int, float, Chain]]:
        """The r best chains that end after each place, with one more segment; s is -inf where there is none to take."""
        n = len(s)
        if not len(self.ends):
            return []
        before = self.values[:, None] + gap[self.ends, :n]
        rows = _best_rows(before, r)
        kept = np.take_along_axis(before, rows, axis=0)
        whole = (kept[:, :, None] + s[None, :, :]).reshape(-1, n)
        top = _best_rows(whole, r)
        value = np.take_along_axis(whole, top, axis=0)
        out = []
        for q, j in zip(*np.nonzero(np.isfinite(value)), strict=True):
            place, i = divmod(int(top[q, j]), n)
            out.append((int(j) + 1, float(value[q, j]), (*self.chains[rows[place, i]], (i, int(j)))))
        return out


def _level(rows: list[tuple[int, float, Chain]], r: int) -> _Level:
    by_end: dict[int, list[tuple[float, Chain]]] = {}
    for e, v, c in rows:
        by_end.setdefault(e, []).append((v, c))
    flat = [(e, v, c) for e, of in sorted(by_end.items()) for v, c in best_of(of, r)]
    return _Level(*zip(*flat, strict=True)) if flat else _Level()


def chains_between(s: np.ndarray, sizes: np.ndarray, low: float, high: float, k_max: int, r: int, evidence: str = "max", strict: bool = False) -> dict[tuple[int, int], list[tuple[float, Chain]]]:
    """For each count k and mark the r best (value, big segments).

    Big segments weigh low at least, the rest high at most (less than high if strict). The mark is 1 if some big one
    weighs no more than high. With low = high the marked chains are exactly the answers whose lightest big segment has
    that weight, at their best; otherwise values are no less than those of any answer whose lightest one is in between.
    """
    weight, there = _weights(sizes), np.isfinite(s)
    low, high = round(low, 6), round(high, 6)
    gap = _gaps(s, there & ((weight < high) if strict else (weight <= high)), evidence)
    big = there & (weight >= low)
    inside, above = np.where(big & (weight <= high), s, -np.inf), np.where(big & (weight > high), s, -np.inf)
    levels = [_Level([0], [0.0], [()]), _Level()]
    out = {}
    for k in range(k_max + 1):
        for mark in (0, 1):
            if done := levels[mark].done(gap, r):
                out[k, mark] = done
        if k < k_max:
            unmarked = levels[0].extended(gap, above, r)
            marked = levels[0].extended(gap, inside, r) + levels[1].extended(gap, np.where(big, s, -np.inf), r)
            levels = [_level(unmarked, r), _level(marked, r)]
    return out


def chains_at(s: np.ndarray, sizes: np.ndarray, cut: float, k_max: int, r: int, evidence: str = "max", strict: bool = False) -> dict[int, list[tuple[float, Chain]]]:
    """For each k up to k_max the r best (value, big segments), with big at least the cut (above it if strict) and the rest at most it."""
    if evidence == "sum":
        weight, there = _weights(sizes), np.isfinite(s)
        cut = round(cut, 6)
        big = there & ((weight > cut) if strict else (weight >= cut))
        return _summed_chains(s, big, _gaps(s, there & (weight <= cut), evidence), k_max, r)
    out: dict[int, list[tuple[float, Chain]]] = {}
    for (k, mark), found in chains_between(s, sizes, cut, cut, k_max, r, evidence).items():
        if not (strict and mark):
            out[k] = best_of(out.get(k, []) + found, r)
    return out


def _summed_chains(s, big, gap, k_max, r):
    """Evidence summed over groupings: totals are not kept in order by extension, so chains are enumerated; small inputs only."""
    total, count = gap
    n = len(s)
    out: dict[int, list[tuple[float, Chain]]] = {}

    def grow(e: int, t: float, c: float, chain: Chain) -> None:
        if count[e, n] and c:
            out.setdefault(len(chain), []).append((t * count[e, n] + total[e, n] * c, chain))
        if len(chain) == k_max:
            return
        for i in range(e, n):
            if not count[e, i]:
                continue
            t2, c2 = t * count[e, i] + total[e, i] * c, c * count[e, i]
            for j in np.flatnonzero(big[i]).tolist():
                grow(j + 1, t2 + s[i, j] * c2, c2, (*chain, (i, j)))

    grow(0, 0.0, 1.0, ())
    return {k: best_of(v, r) for k, v in out.items()}


def best_of(items: list[tuple[float, Chain]], r: int) -> list[tuple[float, Chain]]:
    """The r best with distinct answers, in a stated order."""
    seen: dict = {}
    for value, chain in items:
        if chain not in seen or value > seen[chain]:
            seen[chain] = value
    return [(v, c) for c, v in heapq.nsmallest(r, seen.items(), key=lambda x: (-x[1], x[0]))]


def cuts_of(s: np.ndarray, sizes: np.ndarray) -> list[float]:
    """Weights of segments, and 0."""
    run = np.r_[0.0, np.cumsum(sizes)]
    weight = run[None, 1:] - run[:-1, None]
    return sorted({0.0, *np.round(weight[np.isfinite(s)], 6).tolist()})


def best_segments(s: np.ndarray, sizes: np.ndarray, k: int, r: int = 1, evidence: str = "max", tie: str = "keep") -> list[tuple[float, Chain]]:
    """The r best answers of k segments over all cuts. An answer found at several cuts counts once, at its best."""
    found: list[tuple[float, Chain]] = []
    for cut in cuts_of(s, sizes):
        found += chains_at(s, sizes, cut, k, r, evidence, tie != "keep").get(k, [])
    return best_of(found, r)


def one_pass_segments(s: np.ndarray, sizes: np.ndarray, k: int, r: int = 1) -> list[tuple[float, Chain]]:
    """The variant that places small and big segments in one sweep, r answers per cell, duplicates merged at the end of a cell."""
    n = len(s)
    run = np.r_[0.0, np.cumsum(sizes)]
    found: list[tuple[float, Chain]] = []
    for cut in cuts_of(s, sizes):
        cells: list[list[list[tuple[float, Chain]]]] = [[[] for _ in range(n + 1)] for _ in range(k + 1)]
        cells[0][0] = [(0.0, ())]
        for e in range(1, n + 1):
            for used in range(k + 1):
                new = []
                for i in range(e):
                    if not math.isfinite(s[i, e - 1]):
                        continue
                    w = round(run[e] - run[i], 6)
                    if w <= cut:
                        new += [(v + s[i, e - 1], c) for v, c in cells[used][i]]
                    if w >= cut and used:
                        new += [(v + s[i, e - 1], (*c, (i, e - 1))) for v, c in cells[used - 1][i]]
                cells[used][e] = best_of(new, r)
        found += cells[k][n]
    return best_of(found, r)


Table = dict[int, list[tuple[float, tuple]]]


def combine_tables(a: Table, b: Table, k_max: int, r: int) -> Table:
    """Tables of two disjoint parts at one cut as the table of both: all splits of k, r best sums. Associative."""
    out: dict[int, list[tuple[float, tuple]]] = {}
    for i, left in a.items():
        for j, right in b.items():
            if i + j <= k_max:
                out.setdefault(i + j, []).extend((x + y, tuple(sorted(c + d))) for x, c in left for y, d in right)
    return {k: best_of(v, r) for k, v in out.items()}


Marked = dict[tuple[int, int], list[tuple[float, tuple]]]


def combine_marked(a: Marked, b: Marked, k_max: int, r: int) -> Marked:
    """The same for tables by count and mark: a part's mark is the whole's."""
    out: Marked = {}
    for (i, p), left in a.items():
        for (j, q), right in b.items():
            if i + j <= k_max:
                out.setdefault((i + j, p | q), []).extend((x + y, tuple(sorted(c + d))) for x, c in left for y, d in right)
    return {k: best_of(v, r) for k, v in out.items()}
