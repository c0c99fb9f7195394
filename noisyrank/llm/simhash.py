"""Near duplicates by SimHash, compared through tables of distances to reference fingerprints.

Documents with one fingerprint are one node, so what is compared are distinct fingerprints. Its distances to the
references are computed with it, and travel with it. A fingerprint is filed under every three of its six bit bands: two
fingerprints that differ in at most three bits agree on three bands at least. Within a file rows stand in order of
their distance to the first reference, and a pair is discarded as soon as its distances to any reference differ by more
than the radius (the triangle inequality); only survivors are compared bit by bit. A file emits links that span its
components instead of all pairs. A file of more rows than FILE_MOST is filed again under the bands of its open bits,
which leaves 16 bits open and hence FILE_MOST rows at most, so what a task holds is bounded. Nothing but counters
reaches the driver.
"""

from __future__ import annotations

import re
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.llm.text import LOWER, NON_SPACE_RUN, UPPER, documents, numbered, tasks
from noisyrank.operators.components import connected_components
from noisyrank.plans.scratch import Stored

RADIUS, BANDS, REFERENCES, FILE_ROWS, FILE_MOST = 3, 6, 8, 4096, 1 << 16
_WORD = re.compile(NON_SPACE_RUN)
_FOLD = str.maketrans(UPPER, LOWER)


def reference_fingerprints(count: int = REFERENCES) -> np.ndarray:
    """Fixed pseudorandom fingerprints that distances are measured to; a row's distances to eight of them fill one long."""
    return np.random.Generator(np.random.PCG64(20)).integers(0, 1 << 63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def fingerprint(text: str | None, width: int = 3) -> int:
    """Majority bits of the XXH64 of all shingles of ``width`` words, repeats included; 0 for a text without words."""
    from xxhash import xxh64_intdigest

    words = _WORD.findall((text or "").translate(_FOLD))
    if not words:
        return 0
    if len(words) <= width:
        shingles = [" ".join(words)]
    else:
        shingles = list(map(" ".join, zip(*[words[i:] for i in range(width)])))
    hashes = np.array([xxh64_intdigest(s, 42) for s in shingles], dtype=">u8")
    over = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 65536):
        part = hashes[at : at + 65536]
        over += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * over > len(hashes)).tobytes(), "big")


def distance_tables(prints: np.ndarray) -> np.ndarray:
    """Distances of fingerprints to the references, a byte each, as one long per fingerprint."""
    return np.ascontiguousarray(np.bitwise_count(prints[:, None] ^ reference_fingerprints()[None, :])).view(np.int64).ravel()


def _print_batches(width: int):
    def run(batches):
        for batch in batches:
            out = np.array([fingerprint(t.as_py(), width) for t in batch.column(1)], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out.view(np.int64)), pa.array(distance_tables(out))], names=["doc_id", "print", "far"])

    return run


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """(doc_id, print, far): the fingerprint's 64 bits as a signed long, and its distances to the references."""
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(_print_batches(width), "doc_id long, print long, far long")


def band_edges(bits: int, bands: int = BANDS) -> list[tuple[int, int]]:
    ends = [bits * i // bands for i in range(bands + 1)]
    return [(a, b - a) for a, b in zip(ends, ends[1:], strict=False)]


def _masks(positions: list[int]) -> list[int]:
    """A mask for each choice of BANDS - RADIUS of the bands that the given bit positions are cut in."""
    parts = [sum(1 << positions[i] for i in range(a, a + n)) for a, n in band_edges(len(positions))]
    return [sum(chosen) for chosen in combinations(parts, BANDS - RADIUS)]


class _Spanning:
    """Union-find over positions; keeps the links that joined two sets."""

    def __init__(self, n: int):
        self.root = np.arange(n)
        self.links: list[tuple[int, int]] = []

    def find(self, x: int) -> int:
        root = self.root
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return int(x)

    def add(self, a: np.ndarray, b: np.ndarray) -> None:
        if len(a) > 64:
            flat = self.root
            while True:
                deeper = flat[flat]
                if np.array_equal(deeper, flat):
                    break
                flat = deeper
            self.root = flat.copy()
            new = self.root[a] != self.root[b]
            a, b = a[new], b[new]
        for x, y in zip(a.tolist(), b.tolist(), strict=True):
            p, q = self.find(x), self.find(y)
            if p != q:
                self.root[max(p, q)] = min(p, q)
                self.links.append((x, y))


def _sweep(prints: np.ndarray, files: np.ndarray, tables: np.ndarray, where: np.ndarray, union: _Spanning, tally: dict | None = None) -> None:
    """Compare rows of the same file whose first distances differ by RADIUS at most. Rows must stand in order of file, first distance."""
    n, lag = len(prints), 1
    live = np.arange(n - 1)
    first = tables[0]
    while len(live):
        live = live[live + lag < n]
        live = live[(files[live] == files[live + lag]) & (first[live + lag] - first[live] <= RADIUS)]
        pick = live
        for table in tables[1:]:
            if not len(pick):
                break
            pick = pick[np.abs(table[pick] - table[pick + lag]) <= RADIUS]
        if tally is not None:
            tally["compared"] = tally.get("compared", 0) + len(pick)
        if len(pick):
            pick = pick[np.bitwise_count(prints[pick] ^ prints[pick + lag]) <= RADIUS]
            if len(pick):
                union.add(where[pick], where[pick + lag])
        lag += 1


def links_of_files(files: np.ndarray, prints: np.ndarray, far: np.ndarray, fixed: np.ndarray, tally: dict | None = None) -> list[tuple[int, int]]:
    """Spanning links, as positions in the sorted distinct prints, among rows that share a file.

    far: distance tables; fixed: per row, the bits that its file agrees on. tally, if given, counts the pairs that meet
    in a file and those that the tables leave to be compared (of files that aren't cut again).
    """
    distinct, node = np.unique(prints, return_inverse=True)
    union = _Spanning(len(distinct))
    tables = np.ascontiguousarray(far).view(np.uint8).reshape(-1, REFERENCES).T.astype(np.int16)
    order = np.lexsort((prints, tables[0], files))
    files_o = files[order]
    starts = np.flatnonzero(np.r_[True, files_o[1:] != files_o[:-1]])
    sizes = np.diff(np.r_[starts, len(files_o)])
    chosen = order[np.repeat(sizes <= FILE_ROWS, sizes)]
    if tally is not None:
        small = sizes[sizes <= FILE_ROWS].astype(float)
        tally["met"] = tally.get("met", 0) + int((small * (small - 1) / 2).sum())
    _sweep(prints[chosen], files[chosen], tables[:, chosen], node[chosen], union, tally)
    for start, size in zip(starts[sizes > FILE_ROWS].tolist(), sizes[sizes > FILE_ROWS].tolist(), strict=True):
        rows = order[start : start + size]
        open_bits = [i for i in range(64) if not int(fixed[rows[0]]) >> i & 1]
        for mask in _masks(open_bits):
            if len({union.find(x) for x in node[rows].tolist()}) == 1:
                break  # what is left could only repeat links
            keys = prints[rows] & np.uint64(mask)
            again = np.lexsort((tables[0][rows], keys))
            at = rows[again]
            _sweep(prints[at], keys[again], tables[:, at], node[at], union)
    return union.links


def file_masks() -> list[int]:
    """Bits that the files of each choice agree on: three of the six bands; and, for the second filing, three bands of the open bits more."""
    first = _masks(list(range(64)))
    return first + [m | more for m in first for more in _masks([i for i in range(64) if not m >> i & 1])]


def _link_batches(batches):
    """Rows come in order of choice and file; whole files are linked together as soon as enough rows are there."""
    masks = np.array(file_masks(), dtype=np.uint64)

    def linked(files, prints, far, choice):
        change = np.r_[False, (files[1:] != files[:-1]) | (choice[1:] != choice[:-1])]
        pairs = links_of_files(np.cumsum(change), prints.view(np.uint64), far, masks[choice])
        distinct = np.unique(prints.view(np.uint64)).view(np.int64)
        a, b = (distinct[np.array([p[i] for p in pairs], dtype=np.int64)] for i in (0, 1))
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], names=["src", "dst"])

    held: list[tuple] = []
    count = 0
    for batch in batches:
        now = tuple(batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
        if not len(now[0]):
            continue
        held.append(now)
        count += len(now[0])
        if count < 4 * FILE_MOST:
            continue
        files, prints, far, choice = (np.concatenate(x) for x in zip(*held, strict=True))
        last = (files == files[-1]) & (choice == choice[-1])
        yield linked(files[~last], prints[~last], far[~last], choice[~last])
        held, count = [(files[last], prints[last], far[last], choice[last])], int(last.sum())
    if held:
        yield linked(*(np.concatenate(x) for x in zip(*held, strict=True)))


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def filed(prints: DataFrame, most: int = FILE_MOST) -> DataFrame:
    """(file, print, far, choice) of distinct prints: under three bands each, and files of more than ``most`` rows under three bands of their open bits instead."""
    masks = file_masks()
    under = lambda codes: F.explode(F.array(*[F.struct(F.lit(i).alias("choice"), F.col("print").bitwiseAND(F.lit(_signed(masks[i]))).alias("file")) for i in codes]))
    first = range(len(_masks(list(range(64)))))
    rows = prints.select("print", "far", under(first).alias("f")).select("f.file", "print", "far", "f.choice")
    large = Stored(rows.groupBy("choice", "file").agg(F.count("*").alias("n")).where(F.col("n") > most).select("choice", "file"), "large").df
    if not large.limit(1).count():
        return rows
    out = rows.join(large.hint("merge"), ["choice", "file"], "left_anti")
    for c in first:
        mine = prints.withColumn("file", F.col("print").bitwiseAND(F.lit(_signed(masks[c])))).join(large.where(F.col("choice") == c).hint("merge"), "file", "left_semi")
        codes = range(len(first) * (1 + c), len(first) * (2 + c))
        out = out.unionByName(mine.select("print", "far", under(codes).alias("f")).select("f.file", "print", "far", "f.choice"))
    return out.select("file", "print", "far", "choice")


def near_links(prints: DataFrame, most: int = FILE_MOST) -> DataFrame:
    """(src, dst): links that span the components of distinct prints (print, far) at RADIUS differing bits or fewer."""
    parted = filed(prints, most).repartition(tasks(prints), "choice", "file").sortWithinPartitions("choice", "file", "print")
    return parted.mapInArrow(_link_batches, "src long, dst long").where("src <> dst").distinct()


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """One row per row of docs: doc_id, fingerprint (16 hex digits), component_id (the smallest doc_id reachable).

    A null text has no words; texts without words have fingerprint zero and are linked like any others. Rows that share
    an id are rows of their own. Null ids are reached but never name a component unless it holds no other. Empty tables
    give empty results.
    """
    marked = Stored(fingerprints(docs, id_col, text_col, width), "prints").df
    nodes = Stored(marked.groupBy("print", "far").agg(F.min("doc_id").alias("least")), "nodes").df
    roots = connected_components(near_links(nodes.select("print", "far")))
    rooted = nodes.join(roots, nodes["print"] == roots["node"], "left").select("print", "least", F.coalesce("root", "print").alias("root"))
    named = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    of = Stored(rooted.join(named, "root").select("print", "component_id"), "named").df
    return marked.join(of, "print").select("doc_id", F.lpad(F.lower(F.hex("print")), 16, "0").alias("fingerprint"), "component_id")


def keep_one_of_each_group(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 3) -> DataFrame:
    """The rows of docs whose id names their component, with all columns, whatever their names.

    Rows that share such an id all stay; a null id names a component of null ids alone. An empty table gives an empty one.
    """
    own, (id_, text) = numbered(docs, id_col, text_col)
    names = near_groups(own, id_, text, width).where(F.col("doc_id").eqNullSafe(F.col("component_id"))).select(F.col("doc_id").alias("name")).distinct()
    marked = own.withColumn("own_id", F.col(id_).cast("long"))
    return marked.join(names, F.col("own_id").eqNullSafe(F.col("name")), "left_semi").select(*own.columns).toDF(*docs.columns)


def op10_simhash_near_dedup(spark, sf_dir):
    return near_groups(documents(spark, sf_dir))
