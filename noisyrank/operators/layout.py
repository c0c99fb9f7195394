"""Linear orders of a component's items that put similar ones side by side. Kernels on one component's matrix."""

from __future__ import annotations

import numpy as np


def greedy_order(p: np.ndarray, weights: np.ndarray, alpha: float = 0.7, signed: bool = False) -> list[int]:
    """Next comes the item of most similarity to those placed, each aged by alpha per place since. The heaviest is first.

    One running sum per item is enough: it ages by alpha and gains its similarity to the newest item. Where nothing
    similar is left the heaviest item starts again. Negative scores count as 0 unless signed.
    """
    n = len(p)
    like = p if signed else np.maximum(p, 0)
    heavy = sorted(range(n), key=lambda i: (-weights[i], i))
    rank = np.empty(n, int)
    rank[heavy] = np.arange(n)
    out, placed, pull = [], np.zeros(n, bool), np.zeros(n)
    while len(out) < n:
        open_ = np.where(placed, -np.inf, pull)
        top = open_.max()
        if not out or (top <= 0 and not signed):
            best = int(np.argmin(np.where(placed, n, rank)))
        else:
            near = np.flatnonzero(open_ == top)
            best = int(near[np.argmin(rank[near])])
        out.append(best)
        placed[best] = True
        pull = alpha * pull + like[best]
    return out


def median_order(p: np.ndarray, weights: np.ndarray, rounds: int = 30) -> list[int]:
    """Items move to the weighted median of their neighbours' places until nothing moves."""
    n = len(p)
    like = np.maximum(p, 0)
    place = np.empty(n)
    place[greedy_order(p, weights)] = np.arange(n)
    for _ in range(rounds):
        want = place.copy()
        for i in range(n):
            near = np.flatnonzero(like[i])
            if len(near):
                near = near[np.argsort(place[near], kind="stable")]
                mass = np.cumsum(like[i][near])
                want[i] = place[near[np.searchsorted(mass, mass[-1] / 2)]]
        order = sorted(range(n), key=lambda i: (want[i], place[i], i))
        new = np.empty(n)
        new[order] = np.arange(n)
        if (new == place).all():
            break
        place = new
    return [int(i) for i in np.argsort(place, kind="stable")]


def spectral_order(p: np.ndarray, weights: np.ndarray) -> list[int]:
    """Items by their coordinate in the Laplacian's second eigenvector."""
    like = np.maximum(p, 0)
    if len(p) < 3:
        return list(range(len(p)))
    vector = np.linalg.eigh(np.diag(like.sum(axis=1)) - like)[1][:, 1]
    if vector[np.abs(vector).argmax()] < 0:
        vector = -vector
    return [int(i) for i in np.lexsort((np.arange(len(p)), np.round(vector, 9)))]


def arrangement_cost(p: np.ndarray, order: list[int]) -> float:
    """Distances of places times similarities, over unordered pairs of positive score."""
    place = np.empty(len(order))
    place[order] = np.arange(len(order))
    return float((np.abs(place[:, None] - place[None, :]) * np.maximum(p, 0)).sum() / 2)


ORDERS = {"greedy": greedy_order, "median": median_order, "spectral": spectral_order}
