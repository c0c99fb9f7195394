"""Exact duplicates by recipes of content-defined chunks.

Each normalised text is cut where a hash of its last eight bytes says so, hence equal texts get equal cuts. Chunks are
grouped by SHA-256, their bytes are compared within each group, and the first place that holds a chunk becomes its
identifier. Documents are equal when their ordered lists of identifiers are. Bytes move once, combined on the map
side; what moves after that is lists of identifiers, about one for each 4 KB.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from noisyrank.llm.text import SPACE_CLASS, documents, numbered, spread_join
from noisyrank.plans.scratch import Stored

LEAST, MASK_BITS, MOST = 2048, 12, 65536
_MIX = np.uint64(0x9E3779B97F4A7C15)
_SPACES = re.compile(SPACE_CLASS + "+")


def normalised(text: str | None) -> str:
    return _SPACES.sub(" ", text or "")


def cuts(data: bytes) -> list[int]:
    """Ends of the chunks of data: content-defined, at least LEAST and at most MOST bytes apart (the last may be shorter)."""
    n = len(data)
    if n <= LEAST:
        return [n]
    marks = []
    for shift in range(8):
        words = np.frombuffer(data, "<u8", (n - shift) // 8, shift)
        marks.append(np.flatnonzero((words * _MIX) >> np.uint64(64 - MASK_BITS) == 0) * 8 + shift + 8)
    out, last = [], 0
    for mark in np.sort(np.concatenate(marks)).tolist():
        while mark - last > MOST:
            last += MOST
            out.append(last)
        if mark - last >= LEAST and mark < n:
            out.append(mark)
            last = mark
    while n - last > MOST:
        last += MOST
        out.append(last)
    return [*out, n]


_OCCURRENCE = pa.schema([("doc", pa.int64()), ("text_sha256", pa.string()), ("seq", pa.int32()), ("n", pa.int32()), ("chunk_key", pa.binary()), ("bytes", pa.binary())])


def _chunker(with_bytes: bool):
    def run(batches):
        for batch in batches:
            rows: list[list] = [[] for _ in _OCCURRENCE]
            held = 0
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                data = normalised(text.as_py()).encode()
                sha, start, ends = hashlib.sha256(data).hexdigest(), 0, cuts(data)
                for seq, end in enumerate(ends):
                    piece = data[start:end]
                    for column, value in zip(rows, (doc, sha, seq, len(ends), hashlib.sha256(piece).digest(), piece if with_bytes else None), strict=True):
                        column.append(value)
                    start = end
                held += len(data)
                if held > 8_000_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(rows, _OCCURRENCE, strict=True)], schema=_OCCURRENCE)
                    rows, held = [[] for _ in _OCCURRENCE], 0
            if rows[0]:
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(rows, _OCCURRENCE, strict=True)], schema=_OCCURRENCE)

    return run


def occurrences(docs: DataFrame, id_col: str, text_col: str, with_bytes: bool) -> DataFrame:
    kind = "doc long, text_sha256 string, seq int, n int, chunk_key binary, bytes binary"
    out = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text")).mapInArrow(_chunker(with_bytes), kind)
    return out if with_bytes else out.drop("bytes")


def chunk_dictionary(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(chunk_key, chunk_id): one row per distinct chunk, its bytes compared with those of every chunk of that key.

    chunk_id is the first (document, position) that holds the chunk. Two chunks of one SHA-256 with unlike bytes end the
    job with an error: nothing is merged on a hash alone.
    """
    seen = occurrences(docs, id_col, text_col, True)
    by_key = seen.groupBy("chunk_key").agg(F.min("bytes").alias("low"), F.max("bytes").alias("high"), F.min(F.struct("doc", "text_sha256", "seq")).alias("first"))
    same = F.when(F.col("low") == F.col("high"), F.struct("first.doc", "first.text_sha256", "first.seq")).otherwise(F.raise_error(F.lit("two chunks share a SHA-256")))
    return by_key.select("chunk_key", same.alias("chunk_id"))


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are compared with each run of white space as one space; null counts as empty. group_size counts rows. Rows
    that share id and text are told apart by nothing: exactly one of them is kept. A null id sorts first, so such a
    row stays when its text repeats. Empty tables give empty results.
    """
    ids = Stored(chunk_dictionary(docs, id_col, text_col), "chunks").df
    placed = occurrences(docs, id_col, text_col, False).join(ids, "chunk_key")
    # An identifier is a place in the corpus; its text hash tells repeated ids apart and isn't needed in the list.
    lists = placed.groupBy("doc", "text_sha256", "n").agg(
        F.array_sort(F.collect_set(F.struct("seq", F.struct("chunk_id.doc", F.xxhash64("chunk_id.text_sha256").alias("tag"), F.col("chunk_id.seq").alias("at")).alias("id")))).alias("pairs"), F.count("*").alias("seen")
    )
    recipe = F.transform("pairs", lambda p: p["id"])
    recipes = Stored(lists.select("doc", "text_sha256", recipe.alias("recipe"), F.xxhash64(recipe).alias("short"), (F.col("seen") / F.col("n")).cast("long").alias("times")), "recipes").df
    # One group per hash of a recipe, then whole recipes are compared: a row whose recipe is another one of that hash is set apart.
    least = F.min(F.struct(F.col("doc").isNotNull().alias("known"), "doc"))
    groups = recipes.groupBy("short", "recipe").agg(least.alias("least"), F.sum("times").alias("group_size"), F.count("*").alias("rows"))
    by_hash = groups.groupBy("short").agg(F.sum("rows").alias("rows"), F.collect_list(F.struct(F.col("recipe").alias("its"), "least", "group_size")).alias("groups"))
    met = spread_join(recipes, Stored(by_hash, "recipe_groups").df, "short", "rows", F.struct("doc", "text_sha256"))
    met = met.withColumn("own", F.filter("groups", lambda g: g["its"] == F.col("recipe"))[0]).select("doc", "text_sha256", "times", "own.least", "own.group_size")
    return met.select(
        F.col("doc").alias("doc_id"), F.col("least.doc").alias("keep_id"), "group_size", F.explode(F.transform(F.sequence(F.lit(1), "times"), lambda i: i == 1)).alias("first_copy"),
        F.col("doc").eqNullSafe(F.col("least.doc")).alias("is_least"), "text_sha256",
    ).select("doc_id", "keep_id", "group_size", (F.col("is_least") & F.col("first_copy")).alias("kept"), "text_sha256")


def drop_exact_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that exact_groups keeps, with all columns, whatever their names.

    Null texts count as empty, a null id comes before all others, and of rows alike in id and text one stays. An empty
    table gives an empty one.
    """
    own, (id_, text) = numbered(docs, id_col, text_col)
    keys = exact_groups(own, id_, text).where("kept").select(F.col("doc_id").alias("kept_id"), F.col("text_sha256").alias("kept_sha"))
    marked = own.withColumns({"own_id": F.col(id_).cast("long"), "own_sha": F.sha2(F.regexp_replace(F.coalesce(F.col(text), F.lit("")), SPACE_CLASS + "+", " "), 256)})
    met = marked.join(keys, F.col("own_id").eqNullSafe(F.col("kept_id")) & (F.col("own_sha") == F.col("kept_sha")), "left_semi")
    return met.dropDuplicates(["own_id", "own_sha"]).select(*own.columns).toDF(*docs.columns)


def op5_exact_dedup(spark, sf_dir):
    return exact_groups(documents(spark, sf_dir))


SQL = r"""
WITH n AS (
  SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents
)
SELECT doc_id, min(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
  doc_id = min(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM n
"""
