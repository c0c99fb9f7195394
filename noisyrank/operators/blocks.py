"""Pairs of rows of one block by the tokens that they share, counted as products of 0/1 matrices.

A rule whose rows must agree on some fields and share tokens needs no join on tokens: the rows of a block are dealt to
one task, rows of equal tokens are one set, and a product of two tiles of sets counts what each two of them share. Pairs
are made where they are needed, with the fields that the next step reads, so neither pairs nor fields are shuffled;
sums over neighbours are made without pairs. A task holds the thin rows of one block and two tiles.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

#: Sets of a tile, pairs of a batch, and rows up to which whole blocks are taken together.
TILE, PAIRS, TOGETHER = 2048, 100_000, 96


@dataclass(frozen=True)
class Block:
    """What a pair must have equal; the tokens; and, by the count that is shared and the smaller row's tokens, whether it holds.

    made: SQL over the column ``tokens`` that makes tokens of a text field, once rows are dealt: they are not shuffled.
    few: many texts have the same tokens, so sums over neighbours go by these.
    """

    of: Callable[[Callable], Column]
    tokens: str
    holds: Callable[[np.ndarray, np.ndarray], np.ndarray]
    made: str | None = None
    few: bool = False


def _runs(batches) -> Iterator[list[tuple[pa.RecordBatch, int, int]]]:
    """The rows of a block, as parts (batch, from, to), a block at a time; rows stand by block."""
    held: list[tuple[pa.RecordBatch, int, int]] = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        names = batch.column(0)
        change = np.flatnonzero(np.asarray(pc.not_equal(names.slice(1), names.slice(0, len(names) - 1)))) + 1
        ends = [0, *change.tolist(), len(names)]
        if held and last != names[0].as_py():
            yield held
            held = []
        for a, b in zip(ends, ends[1:], strict=False):
            if a:
                yield held
                held = []
            held.append((batch, a, b))
        last = names[len(names) - 1].as_py()
    if held:
        yield held


def _whole_blocks(batches, least: int = 1, together: int | None = None) -> Iterator[pa.Table]:
    """Tables of whole blocks of ``least`` rows or more: small ones up to ``together`` rows in one table, others one each."""
    together = TOGETHER if together is None else together
    table = lambda parts: pa.Table.from_batches([batch.slice(a, b - a) for batch, a, b in parts])
    some: list[tuple[pa.RecordBatch, int, int]] = []
    count = 0
    for run in _runs(batches):
        n = sum(b - a for _, a, b in run)
        if n < least:
            continue
        if some and count + n > together:
            yield table(some)
            some, count = [], 0
        if some and some[-1][0] is run[0][0] and some[-1][2] == run[0][1]:
            some[-1] = (some[-1][0], some[-1][1], run[0][2])
            run = run[1:]
        some += run
        count += n
    if some:
        yield table(some)


class _Sets:
    """Distinct token sets of rows (of each group, if given): codes of each set, its rows (side by side in ``rows``) and their first place."""

    def __init__(self, codes: np.ndarray, ends: np.ndarray, at: np.ndarray, group: np.ndarray | None = None):
        numbers: dict[tuple, int] = {}
        of = np.empty(len(at), np.int64)
        firsts: list[int] = []
        for i, row in enumerate(at.tolist()):
            part = codes[ends[row] : ends[row + 1]]
            # Repeated tokens count in a row's size.
            key = (len(part), np.unique(part).tobytes(), None if group is None else int(group[row]))
            if key not in numbers:
                numbers[key] = len(firsts)
                firsts.append(row)
            of[i] = numbers[key]
        order = np.argsort(of, kind="stable")
        self.of, self.rows = of, at[order]
        self.count = np.bincount(of, minlength=len(firsts))
        self.begin = np.r_[0, np.cumsum(self.count)]
        self.codes = [codes[ends[r] : ends[r + 1]] for r in firsts]
        self.size = np.array([len(c) for c in self.codes], np.int64)

    def tile(self, a: int, width: int) -> np.ndarray:
        part = self.codes[a : a + TILE]
        out = np.zeros((len(part), width), np.float32)
        for i, c in enumerate(part):
            out[i, c] = 1.0
        return out


def _sides(part: pa.Table) -> tuple[_Sets, _Sets, int, bool]:
    """Sets of the asking rows and of the others; one and the same where no row is marked as asking."""
    lists = part.column("tokens").combine_chunks()
    coded = lists.flatten().dictionary_encode()
    codes = coded.indices.fill_null(len(coded.dictionary)).to_numpy(zero_copy_only=False).astype(np.int64)
    sizes = np.asarray(pc.fill_null(pc.list_value_length(lists), 0))
    ends = np.r_[0, np.cumsum(sizes)]
    width = len(coded.dictionary) + 1
    names = part.column(0).combine_chunks()
    block = np.r_[0, np.cumsum(np.asarray(pc.not_equal(names.slice(1), names.slice(0, len(names) - 1))))]
    if block[-1]:  # tokens of two blocks are not the same ones
        kinds, codes = np.unique(np.repeat(block, sizes) * width + codes, return_inverse=True)
        width = len(kinds)
    asks = np.asarray(part.column("asks").combine_chunks().to_numpy(zero_copy_only=False), bool)
    if asks.any() or "own" not in part.schema.names:
        return _Sets(codes, ends, np.flatnonzero(asks)), _Sets(codes, ends, np.flatnonzero(~asks)), width, False
    group = part.column("group").combine_chunks().to_numpy(zero_copy_only=False) if "group" in part.schema.names else None
    one = _Sets(codes, ends, np.arange(part.num_rows), group)
    return one, one, width, True


def _tiles(left: _Sets, right: _Sets, width: int, own: bool, holds, counts: bool = False):
    """(first set, first set, boolean matrix) of each two tiles, with the shared tokens if counts; of equal sides each two once."""
    for a in range(0, len(left.size), TILE):
        x = left.tile(a, width)
        for b in range(a if own else 0, len(right.size), TILE):
            shared = x @ (x if own and a == b else right.tile(b, width)).T
            least = np.minimum(left.size[a : a + TILE, None], right.size[None, b : b + TILE])
            met = (least > 0) & (shared > 0) & holds(shared.astype(np.float64), np.maximum(least, 1))
            yield (a, b, met, shared) if counts else (a, b, met)


def _rows_of(first: np.ndarray, second: np.ndarray, left: _Sets, right: _Sets):
    """Each row of a left set with each of its right set, in parts of about PAIRS."""
    made = left.count[first] * right.count[second]
    bounds = np.searchsorted(np.cumsum(made), np.arange(PAIRS, int(made.sum()) + PAIRS, PAIRS), side="left") + 1
    at = 0
    for end in np.unique(np.minimum(bounds, len(made))).tolist():
        x, y, n = first[at:end], second[at:end], made[at:end]
        at = end
        pair = np.repeat(np.arange(len(x)), n)
        nth = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
        wide = right.count[y][pair]
        yield left.rows[left.begin[x][pair] + nth // wide], right.rows[right.begin[y][pair] + nth % wide]


def _pairs(holds, fields: list[str]):
    def run(batches):
        for part in _whole_blocks(batches, 2):
            left, right, width, own = _sides(part)
            ids = part.column("id").combine_chunks().to_numpy(zero_copy_only=False)
            carried = part.select(fields).combine_chunks()
            for a, b, met in _tiles(left, right, width, own, holds):
                if own and a == b:
                    met = np.triu(met)  # a set with itself stays: its rows are pairs
                first, second = np.nonzero(met)
                for i, j in _rows_of(first + a, second + b, left, right):
                    if own:
                        same = left.of[i] == right.of[j]  # of one set's rows each two once
                        keep = (ids[i] != ids[j]) & (~same | (ids[i] < ids[j]))
                        i, j = i[keep], j[keep]
                        turn = ids[i] > ids[j]
                        i, j = np.where(turn, j, i), np.where(turn, i, j)
                    else:
                        keep = ids[i] != ids[j]
                        i, j = i[keep], j[keep]
                    if len(i):
                        sides = [carried.column(f).combine_chunks().take(pa.array(k)) for k in (i, j) for f in fields]
                        names = [f"{s}{n}" for s in "lr" for n in range(len(fields))]
                        yield pa.RecordBatch.from_arrays([pa.array(ids[i]), pa.array(ids[j]), *sides], names=["src", "dst", *names])

    return run


def _of_itself(left: _Sets, right: _Sets, of: np.ndarray, ids: np.ndarray, weight: np.ndarray, holds) -> np.ndarray:
    """What rows of an asking row's own id weigh in its sum."""
    out, mine = np.zeros(len(of)), {}
    set_of = np.repeat(np.arange(len(right.size)), right.count)
    for row, s in zip(right.rows.tolist(), set_of.tolist(), strict=True):
        mine.setdefault(int(ids[row]), []).append((s, weight[row]))
    for n, (row, s) in enumerate(zip(left.rows.tolist(), of.tolist(), strict=True)):
        for t, w in mine.get(int(ids[row]), ()):
            shared = len(np.intersect1d(left.codes[s], right.codes[t]))
            if shared and holds(np.float64(shared), min(left.size[s], right.size[t])):
                out[n] += w
    return out


def _sums(holds):
    def run(batches):
        for part in _whole_blocks(batches):
            left, right, width, own = _sides(part)
            ids = part.column("id").combine_chunks().to_numpy(zero_copy_only=False)
            weight = part.column("weight").combine_chunks().to_numpy(zero_copy_only=False).astype(np.float64)
            total = np.add.reduceat(weight[right.rows], right.begin[:-1]) if len(right.size) else np.zeros(0)
            out = np.zeros(len(left.size))
            self_near = np.zeros(len(left.size), bool)
            for a, b, met in _tiles(left, right, width, own, holds):
                out[a : a + TILE] += met @ total[b : b + TILE]
                if own and a != b:
                    out[b : b + TILE] += met.T @ total[a : a + TILE]
                elif own:
                    self_near[a : a + TILE] = met.diagonal()
            of = np.repeat(np.arange(len(left.size)), left.count)
            rows = left.rows
            others = out[of]
            if own:
                others = others - np.where(self_near[of], weight[rows], 0.0)
            else:
                others = others - _of_itself(left, right, of, ids, weight, holds)
            yield pa.RecordBatch.from_arrays([pa.array(ids[rows]), pa.array(others)], names=["group_id", "others"])

    return run


def _near(holds):
    def run(batches):
        for part in _whole_blocks(batches):
            one, _, width, _ = _sides(part)
            weight = part.column("weight").combine_chunks().to_numpy(zero_copy_only=False).astype(np.float64)
            total = np.add.reduceat(weight[one.rows], one.begin[:-1])
            out, own = np.zeros(len(one.size)), np.zeros(len(one.size), bool)
            for a, b, met in _tiles(one, one, width, True, holds):
                out[a : a + TILE] += met @ total[b : b + TILE]
                if a != b:
                    out[b : b + TILE] += met.T @ total[a : a + TILE]
                else:
                    own[a : a + TILE] = met.diagonal()
            columns = [part.column(c).combine_chunks() for c in ("block", "text")]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(out[one.of]), pa.array(own[one.of])], names=["block", "text", "near", "own"])

    return run


def _closed(met: np.ndarray, a: int, b: int, label: np.ndarray) -> None:
    """Sets of one tile that hold with each other take the least label of any of them, and so do all that had theirs."""
    for i in np.flatnonzero(met.any(axis=1)).tolist():
        ours = np.unique(np.append(label[b + np.flatnonzero(met[i])], label[a + i]))
        if len(ours) > 1:
            label[np.isin(label, ours)] = ours[0]


def _links(holds):
    def run(batches):
        for part in _whole_blocks(batches, 2):
            one, _, width, _ = _sides(part)
            ids = part.column("id").combine_chunks().to_numpy(zero_copy_only=False)
            label = np.arange(len(one.size))
            alone = np.ones(len(one.size), bool)
            for a, b, met in _tiles(one, one, width, True, holds):
                if a == b:
                    alone[a : a + TILE] = ~met.diagonal()
                _closed(met, a, b, label)
            of = np.repeat(np.arange(len(one.size)), one.count)
            mine, rows = label[of], ids[one.rows]
            # Rows of a set that doesn't hold with itself are linked through another set only.
            mine = np.where(alone[of] & (np.bincount(label, minlength=len(label))[mine] == 1), len(label) + np.arange(len(rows)), mine)
            order = np.lexsort((rows, mine))
            mine, rows = mine[order], rows[order]
            starts = np.flatnonzero(np.r_[True, mine[1:] != mine[:-1]]) if len(mine) else np.zeros(0, np.int64)
            least = np.repeat(rows[starts], np.diff(np.r_[starts, len(rows)]))
            keep = rows != least
            yield pa.RecordBatch.from_arrays([pa.array(least[keep]), pa.array(rows[keep])], names=["src", "dst"])

    return run


def _counts(holds):
    def run(batches):
        for part in _whole_blocks(batches, 2):
            group = part.column("group").combine_chunks().to_numpy(zero_copy_only=False)
            one, _, width, _ = _sides(part)
            firsts = group[one.rows[one.begin[:-1]]]
            got: dict[tuple[int, int, bool], int] = {}
            for a, b, met, shared in _tiles(one, one, width, True, holds, counts=True):
                x, y = one.count[a : a + TILE], one.count[b : b + TILE]
                n = x[:, None] * y[None, :]
                if a == b:
                    n = np.triu(n, 1) + np.diag(x * (x - 1) // 2)
                i, j = np.nonzero(met & (n > 0))
                least = np.minimum(one.size[a + i], one.size[b + j])
                code = (shared[i, j].astype(np.int64) * (int(least.max(initial=0)) + 1) + least) * 2 + (firsts[a + i] == firsts[b + j])
                base = int(least.max(initial=0)) + 1
                total = np.bincount(code, weights=n[i, j])
                for c in np.flatnonzero(total).tolist():
                    key = (c // 2 // base, c // 2 % base, bool(c % 2))
                    got[key] = got.get(key, 0) + int(total[c])
            columns = [pa.array([k[0] for k in got], pa.int64()), pa.array([k[1] for k in got], pa.int64()), pa.array([k[2] for k in got], pa.bool_()), pa.array(list(got.values()), pa.int64())]
            yield pa.RecordBatch.from_arrays(columns, names=["shared", "least", "same", "n"])

    return run


def _balls(holds, order):
    def run(batches):
        for part in _whole_blocks(batches, 2):
            one, _, width, _ = _sides(part)
            ids = part.column("id").combine_chunks().to_numpy(zero_copy_only=False)[one.rows]
            label, count = np.arange(len(one.size)), len(one.size)
            firsts, seconds = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for a, b, met in _tiles(one, one, width, True, holds):
                _closed(met, a, b, label)
                x, y = np.nonzero(met)
                firsts += [x + a] if a == b else [x + a, y + b]
                seconds += [y + b] if a == b else [y + b, x + a]
            first, second = np.concatenate(firsts), np.concatenate(seconds)
            by = np.argsort(first, kind="stable")
            first, second = first[by], second[by]
            begin = np.searchsorted(first, np.arange(count + 1))
            linked = np.zeros(count, bool)  # to another row: by another set, or by its own
            linked[first[(first != second) | (one.count[first] > 1)]] = True
            of = np.repeat(np.arange(count), one.count)
            rows = np.flatnonzero(linked[of])
            rows = rows[np.lexsort((ids[rows], label[of[rows]]))]
            mine = label[of[rows]]
            alive, to = np.ones(len(ids), bool), ids.copy()
            starts = np.flatnonzero(np.r_[True, mine[1:] != mine[:-1]]) if len(mine) else []
            for a, b in zip(starts, [*starts[1:], len(mine)], strict=True):
                members = rows[a:b]
                for u in members[order(int(ids[members[0]]), len(members))].tolist():
                    if not alive[u]:
                        continue
                    alive[u] = False
                    sets = second[begin[of[u]] : begin[of[u] + 1]].tolist()
                    peers = np.concatenate([np.array([u]), *[np.arange(one.begin[s], one.begin[s + 1]) for s in sets]])
                    ball = np.append(peers[alive[peers]], u)
                    alive[ball] = False
                    to[ball] = ids[ball].min()
            yield pa.RecordBatch.from_arrays([pa.array(ids[rows]), pa.array(to[rows])], names=["node", "root"])

    return run


def _group_sums(holds, score):
    def run(batches):
        for part in _whole_blocks(batches, 2):
            groups, group = np.unique(part.column("group").combine_chunks().to_numpy(zero_copy_only=False), return_inverse=True)
            one, _, width, _ = _sides(part)
            of = group[one.rows[one.begin[:-1]]]
            inside, leaving = np.zeros(len(groups), np.int64), np.zeros(len(groups), np.int64)
            least_inside, any_inside = np.full(len(groups), np.iinfo(np.int64).max), np.zeros(len(groups), np.int64)
            for a, b, met, shared in _tiles(one, one, width, True, holds, counts=True):
                x, y = one.count[a : a + TILE], one.count[b : b + TILE]
                n = x[:, None] * y[None, :]
                if a == b:
                    n = np.triu(n, 1) + np.diag(x * (x - 1) // 2)
                i, j = np.nonzero(met & (n > 0))
                value = score(shared[i, j], np.minimum(one.size[a + i], one.size[b + j]))
                total, ga, gb = value * n[i, j], of[a + i], of[b + j]
                good, bad = (ga == gb) & (value > 0), (ga != gb) & (value < 0)
                np.add.at(inside, ga[good], total[good])
                np.add.at(any_inside, ga[good], 1)
                np.minimum.at(least_inside, ga[good], value[good])
                np.add.at(leaving, ga[bad], total[bad])
                np.add.at(leaving, gb[bad], total[bad])
            none = any_inside == 0
            columns = [pa.array(groups, pa.int64()), pa.array(inside), pa.array(least_inside, mask=none), pa.array(leaving)]
            yield pa.RecordBatch.from_arrays(columns, names=["group_id", "inside", "least", "leaving"])

    return run


def _dealt(rows: DataFrame, block: Block, id_col: str, asks: bool | None, more: list[Column]) -> DataFrame:
    of = lambda f: F.col("rep").getField(f)
    rows = rows.where(block.of(of).isNotNull() & of(block.tokens).isNotNull())
    cols = [block.of(of).alias("block"), F.col(id_col).cast("long").alias("id"), of(block.tokens).alias("tokens"), F.lit(bool(asks)).alias("asks")]
    rows = rows if block.made else rows.where(F.size(of(block.tokens)) > 0)
    return rows.select(*cols, *([F.lit(True).alias("own")] if asks is None else []), *more)


def _by_block(dealt: DataFrame, made: str | None = None) -> DataFrame:
    out = dealt.repartition(int(dealt.sparkSession.conf.get("spark.sql.shuffle.partitions")), "block").sortWithinPartitions("block")
    return out.withColumn("tokens", F.expr(made)).where(F.size("tokens") > 0) if made else out


def block_pairs(rows: DataFrame, block: Block, id_col: str, fields: tuple[str, ...] = (), probe: DataFrame | None = None) -> DataFrame:
    """(src, dst, l, r) of pairs, src < dst, with structs of the asked fields; with probe, src is a probe row and dst a row."""
    of = lambda f: F.col("rep").getField(f)
    more = [of(f).alias(f"f{n}") for n, f in enumerate(fields)]
    dealt = _dealt(rows, block, id_col, None if probe is None else False, more)
    if probe is not None:
        dealt = dealt.unionByName(_dealt(probe, block, id_col, True, more))
    kinds = {f: rows.schema["rep"].dataType[f].dataType for f in fields}
    schema = StructType().add("src", "long").add("dst", "long")
    for side in "lr":
        for n, f in enumerate(fields):
            schema = schema.add(f"{side}{n}", kinds[f])
    got = _by_block(dealt, block.made).mapInArrow(_pairs(block.holds, [f"f{n}" for n in range(len(fields))]), schema)
    sides = [F.struct(*[F.col(f"{side}{n}").alias(f) for n, f in enumerate(fields)]).alias(side) for side in "lr"] if fields else []
    return got.select("src", "dst", *sides)


def neighbour_sums(rows: DataFrame, block: Block, id_col: str, weight: str, probe: DataFrame | None = None) -> DataFrame:
    """(group_id, others): summed weights of each row's neighbours, or of each probe row's among rows of another id."""
    dealt = _dealt(rows, block, id_col, None if probe is None else False, [F.col(weight).cast("double").alias("weight")])
    if probe is None and block.made:
        return _sums_by_text(rows, block, id_col, weight)
    if probe is not None:
        dealt = dealt.unionByName(_dealt(probe, block, id_col, True, [F.lit(0.0).alias("weight")]))
    return _by_block(dealt, block.made).mapInArrow(_sums(block.holds), "group_id long, others double")


def _sums_by_text(rows: DataFrame, block: Block, id_col: str, weight: str) -> DataFrame:
    """(group_id, others) where tokens are made of a text: rows of equal texts are summed before they are shuffled, and a text is looked at once."""
    of = lambda f: F.col("rep").getField(f)
    keyed = rows.select(F.col(id_col).cast("long").alias("group_id"), block.of(of).alias("block"), of(block.tokens).alias("tokens"), F.col(weight).cast("double").alias("weight"))
    keyed = keyed.where("block is not null and tokens is not null")
    if block.few:
        keyed = keyed.withColumn("tokens", F.expr(block.made)).where(F.size("tokens") > 0)
    keyed = keyed.withColumnRenamed("tokens", "text")
    texts = keyed.groupBy("block", "text").agg(F.sum("weight").alias("weight")).select("block", "text", F.col("text").alias("tokens"), "weight", F.lit(False).alias("asks"), F.lit(True).alias("own"))
    kind = "array<string>" if block.few else "string"
    near = _by_block(texts, None if block.few else block.made).mapInArrow(_near(block.holds), f"block string, text {kind}, near double, own boolean")
    return keyed.join(near, ["block", "text"]).select("group_id", (F.col("near") - F.when(F.col("own"), F.col("weight")).otherwise(0.0)).alias("others"))


def block_links(rows: DataFrame, block: Block, id_col: str) -> DataFrame:
    """(src, dst), src < dst: each row with the least row that pairs reach from it, where that is another. No pair is made; at most one link a row."""
    dealt = _dealt(rows, block, id_col, None, [])
    return _by_block(dealt, block.made).mapInArrow(_links(block.holds), "src long, dst long").distinct()


def block_balls(rows: DataFrame, block: Block, id_col: str, order: Callable[[int, int], np.ndarray]) -> DataFrame:
    """(node, root): each row that has a pair with the least row of its ball. A ball is a row and what is left of its peers; order(least id, rows) says in which order a component's rows, by id, are taken.

    A task holds the links of one block between its sets of tokens; no pair of rows is made.
    """
    return _by_block(_dealt(rows, block, id_col, None, []), block.made).mapInArrow(_balls(block.holds, order), "node long, root long")


def block_counts(rows: DataFrame, block: Block, id_col: str, grouping: DataFrame) -> DataFrame:
    """(shared, least, same, n): pairs by the tokens that they share, by the smaller row's, and by whether a grouping (record_id, group_id) holds them together.

    Ids don't repeat. No pair is made.
    """
    got = _by_block(_grouped(rows, block, id_col, grouping), block.made).mapInArrow(_counts(block.holds), "shared long, least long, same boolean, n long")
    return got.groupBy("shared", "least", "same").agg(F.sum("n").alias("n"))


def block_group_sums(rows: DataFrame, block: Block, id_col: str, grouping: DataFrame, score: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> DataFrame:
    """(group_id, inside, least, leaving) of a grouping (record_id, group_id): sum and least of the positive scores of pairs inside a group, and sum of the negative ones of pairs that leave it.

    score: whole numbers by the tokens that a pair shares and the smaller row's, so sums are exact. Ids don't repeat. No pair is made.
    """
    got = _by_block(_grouped(rows, block, id_col, grouping), block.made).mapInArrow(_group_sums(block.holds, score), "group_id long, inside long, least long, leaving long")
    return got.groupBy("group_id").agg(F.sum("inside").alias("inside"), F.min("least").alias("least"), F.sum("leaving").alias("leaving"))


def _grouped(rows: DataFrame, block: Block, id_col: str, grouping: DataFrame) -> DataFrame:
    of = grouping.select(F.col("record_id").alias(id_col), F.col("group_id").cast("long").alias("of_group"))
    met = rows.select(F.col(id_col), "rep").join(of, id_col)
    return _dealt(met, block, id_col, None, [F.col("of_group").alias("group")])


def _likeness(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Cosines of rows, summed from left to right as the column function does; -inf where one has no length."""
    dot = lambda p, q: np.cumsum(p * q, axis=1)[:, -1]
    size = np.sqrt(dot(x, x) * dot(y, y))
    return np.where(size == 0, -np.inf, dot(x, y) / np.where(size == 0, 1.0, size))


def _cosines(least: float):
    def run(batches):
        for part in _whole_blocks(batches, 2, 0):
            ids = part.column("id").combine_chunks().to_numpy(zero_copy_only=False)
            lists = part.column("vector").combine_chunks()
            sizes = np.asarray(pc.list_value_length(lists))
            for width in np.unique(sizes[sizes > 0]).tolist():  # vectors of other lengths have no cosine
                at = np.flatnonzero(sizes == width)
                flat = lists.take(pa.array(at)).flatten()
                gaps = np.asarray(pc.is_null(flat)).reshape(-1, width).any(axis=1)
                x = flat.fill_null(0).to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, width)[~gaps]
                own = ids[at][~gaps]
                with np.errstate(all="ignore"):
                    unit = x / np.sqrt((x * x).sum(axis=1, keepdims=True))
                    for a in range(0, len(x), TILE):
                        for b in range(a, len(x), TILE):
                            # What is near the bound, or no number, is left to the exact sum.
                            i, j = np.nonzero(~(unit[a : a + TILE] @ unit[b : b + TILE].T < least - 1e-6))
                            i, j = i + a, j + b
                            keep = (i < j) & (own[i] != own[j])
                            i, j = i[keep], j[keep]
                            for n in range(0, len(i), PAIRS):
                                p, q = i[n : n + PAIRS], j[n : n + PAIRS]
                                like = _likeness(x[p], x[q])
                                met = ~(like < least)
                                p, q = own[p[met]], own[q[met]]
                                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q)), pa.array(like[met])], names=["a", "b", "likeness"])

    return run


def cosine_pairs(rows: DataFrame, block: str, id_col: str, vector: str, least: float) -> DataFrame:
    """(a, b, likeness), a < b: rows of one block whose vectors have a cosine of at least ``least``, by products of tiles of unit vectors; each pair that may reach it is summed exactly."""
    dealt = rows.where(F.col(block).isNotNull() & F.col(vector).isNotNull()).select(F.col(block).alias("block"), F.col(id_col).cast("long").alias("id"), F.col(vector).alias("vector"))
    return _by_block(dealt).mapInArrow(_cosines(least), "a long, b long, likeness double")
