"""A floor under the weight of the K-th answer group, from the heaviest groups and a necessary rule."""

from __future__ import annotations

import threading
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame

from noisyrank.operators.cover import CoverCounter
from noisyrank.operators.merge import rank_groups
from noisyrank.operators.rules import Rule
from noisyrank.plans.scratch import Stored


#: Of queries that run side by side, one at a time holds a prefix graph and counts on it: counting is Python on one core anyhow.
_ONE_GRAPH = threading.Lock()


@dataclass(frozen=True)
class Floor:
    """m: place in the order of weight by which K entities are certain; M: the weight there (0 if they never are)."""

    m: int
    M: float
    guaranteed: bool
    counts: tuple[int, ...] = ()


class Earlier:
    """The necessary rule's graph on groups in an order: of each group, as a set, the peers that come before it. Edges are held as two arrays."""

    def __init__(self, order: list[tuple[int, float]], src: np.ndarray, dst: np.ndarray):
        ids = np.array([g for g, _ in order], np.int64)
        by_id = np.argsort(ids)
        a, b = (by_id[np.searchsorted(ids, ends, sorter=by_id)] for ends in (src, dst))
        late, early = np.maximum(a, b), np.minimum(a, b)
        self.peers = ids[early[np.argsort(late, kind="stable")]]
        self.ends = np.r_[0, np.cumsum(np.bincount(late, minlength=len(ids)))]
        self.at = {g: i for i, g in enumerate(ids.tolist())}

    def __getitem__(self, group: int) -> set[int]:
        i = self.at[group]
        return set(self.peers[self.ends[i] : self.ends[i + 1]].tolist())


def prefix_graph(groups: DataFrame, maybe: Rule, m: int) -> tuple[list[tuple[int, float]], Earlier]:
    """The m heaviest groups, heaviest first, and the necessary rule's graph on them. Only ids, weights and edges come to the driver, edges as arrays of 16 bytes each."""
    heads = Stored(rank_groups(groups, m).select("group_id", "size", "rank", "rep"), "heads").df
    order = [(r.group_id, r["size"]) for r in heads.select("group_id", "size").orderBy("rank").collect()]
    if len(order) < 2:
        return order, Earlier(order, np.zeros(0, np.int64), np.zeros(0, np.int64))
    met = maybe.pairs(heads).toArrow()
    return order, Earlier(order, *(met.column(c).to_numpy().astype(np.int64) for c in ("src", "dst")))


class Scan:
    """Counts certain entities while groups come, heaviest first: 'cover', 'weak', or 'independent' (a set grown in order of weight)."""

    def __init__(self, method: str, k: int = 0):
        self.method, self.counts = method, []
        self.seen: set[int] = set()
        self.kept: set[int] = set()
        self.counter = CoverCounter(k)

    def add(self, group: int, peers: set[int]) -> int:
        earlier = peers & self.seen
        last = self.counts[-1] if self.counts else 0
        if self.method == "cover":
            count = self.counter.add(group, earlier)
        elif self.method == "weak":
            count = last + (not earlier)
        else:
            free = not peers & self.kept
            if free:
                self.kept.add(group)
            count = last + free
        self.seen.add(group)
        self.counts.append(int(count))
        return count


def scan(order: list[tuple[int, float]], adj: dict[int, set[int]] | Earlier, k: int, method: str, state: Scan | None = None) -> Floor | None:
    """First prefix on which the count of certain entities reaches k; None if none does. state holds what was scanned before."""
    state = state or Scan(method, k)
    for g, size in order[len(state.counts) :]:
        if state.add(g, adj[g]) >= k:
            return Floor(len(state.counts), size, True, tuple(state.counts))
    return None


def find_floor(groups: DataFrame, maybe: Rule, k: int, method: str = "cover", cap: int = 20_000) -> Floor:
    """The floor by 'cover', 'weak' or 'independent' counting, over prefixes that grow fourfold until they suffice.

    The estimate may fall when a vertex comes; prefixes are hence scanned in order up to the first success, and what
    was counted for a shorter one is carried on. Without success in all groups, or in the first ``cap``, the floor is 0:
    nothing is dropped then, so no answer is lost.
    """
    m, state = min(max(2 * k, 64), cap), Scan(method, k)
    while True:
        with _ONE_GRAPH:
            order, adj = prefix_graph(groups, maybe, m)
            found, n = scan(order, adj, k, method, state), len(order)
            del order, adj
        if found:
            return found
        if n < m or m >= cap:
            return Floor(n, 0.0, False)
        m = min(4 * m, cap)


def floor_weak(groups: DataFrame, maybe: Rule, k: int) -> Floor:
    return find_floor(groups, maybe, k, "weak")


def floor_cover(groups: DataFrame, maybe: Rule, k: int) -> Floor:
    return find_floor(groups, maybe, k, "cover")


def floor_independent(groups: DataFrame, maybe: Rule, k: int) -> Floor:
    return find_floor(groups, maybe, k, "independent")
