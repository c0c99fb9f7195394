"""Similarities of two signatures or texts, as columns; Jaro-Winkler runs in Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F


def overlap(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b))


def overlap_small(a: Column, b: Column) -> Column:
    """Shared tokens over the tokens of the smaller set; 0 for empty sets."""
    least = F.least(F.size(a), F.size(b))
    return F.when(least > 0, overlap(a, b) / least).otherwise(0.0)


def jaccard(a: Column, b: Column) -> Column:
    whole = F.size(F.array_union(a, b))
    return F.when(whole > 0, overlap(a, b) / whole).otherwise(0.0)


def shared_share(a: Column, b: Column, of: Column) -> Column:
    """Shared tokens over a given size; 0 for none. For sets of which only the tokens that other rows have too are held."""
    return F.when(of > 0, overlap(a, b) / of).otherwise(0.0)


def shared_jaccard(a: Column, b: Column, size_a: Column, size_b: Column) -> Column:
    """Jaccard of sets of given sizes, of which only the tokens that other rows have too are held."""
    both = overlap(a, b)
    return F.when(size_a + size_b > 0, both / (size_a + size_b - both)).otherwise(0.0)


def common_fraction(a: Column, b: Column, denom: str = "small") -> Column:
    """Shared tokens over the smaller set, the larger set or the union."""
    if denom == "small":
        return overlap_small(a, b)
    if denom == "union":
        return jaccard(a, b)
    most = F.greatest(F.size(a), F.size(b))
    return F.when(most > 0, overlap(a, b) / most).otherwise(0.0)


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two arrays of numbers; null where one has no length."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    size = F.sqrt(dot(a, a) * dot(b, b))
    return F.when(size > 0, dot(a, b) / size)


def weighted_cosine(a: Column, b: Column, idf: Column) -> Column:
    """Cosine of two word sets, each word weighing its entry in the map idf."""
    weight = lambda words: F.aggregate(words, F.lit(0.0), lambda s, w: s + F.pow(F.coalesce(F.try_element_at(idf, w), F.lit(0.0)), 2))
    size = F.sqrt(weight(a)) * F.sqrt(weight(b))
    return F.when(size > 0, weight(F.array_intersect(a, b)) / size).otherwise(0.0)


def name_similarity(a: Column, b: Column, words_a: Column, words_b: Column, idf: Column, max_idf: Column) -> Column:
    """1 for equal full names (no initials among the words); else the rarest shared word's IDF as a share of the largest."""
    full = ~F.exists(words_a, lambda w: F.char_length(w) == 1)
    rarest = F.array_max(F.transform(F.array_intersect(words_a, words_b), lambda w: F.coalesce(F.try_element_at(idf, w), F.lit(0.0))))
    return F.when((a == b) & full, 1.0).otherwise(F.least(F.lit(1.0), F.coalesce(rarest / max_idf, F.lit(0.0))))


def coauthor_similarity(named: Column, a: Column, b: Column) -> Column:
    """The name similarity where it decides (0 or 1), else the share of shared co-author words."""
    return F.when((named == 0) | (named == 1), named).otherwise(overlap_small(a, b))


def _jaro_winkler(a: str, b: str) -> float:
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    reach = max(len(a), len(b)) // 2 - 1
    used, mine = [False] * len(b), []
    for i, ch in enumerate(a):
        for j in range(max(0, i - reach), min(len(b), i + reach + 1)):
            if not used[j] and b[j] == ch:
                used[j] = True
                mine.append(ch)
                break
    m = len(mine)
    if not m:
        return 0.0
    theirs = [ch for ch, u in zip(b, used, strict=True) if u]
    swaps = sum(x != y for x, y in zip(mine, theirs, strict=True)) // 2
    jaro = (m / len(a) + m / len(b) + (m - swaps) / m) / 3
    if jaro <= 0.7:
        return jaro
    prefix = 0
    for x, y in zip(a[:4], b[:4], strict=False):
        if x != y:
            break
        prefix += 1
    return jaro + prefix * 0.1 * (1 - jaro)


def jaro_winkler(a: Column, b: Column) -> Column:
    @F.pandas_udf("double")
    def run(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
        for x, y in parts:
            yield pd.Series([None if p is None or q is None else _jaro_winkler(p, q) for p, q in zip(x, y, strict=True)], dtype="float64")

    return run(a, b)
