"""Signatures of short text fields, as columns."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType


def normal(c: Column, squash: bool = False) -> Column:
    """Lower case, letters and digits kept, anything else one space; squash drops the spaces. Null becomes empty."""
    out = F.trim(F.regexp_replace(F.lower(F.coalesce(c, F.lit(""))), r"[^\p{L}\p{N}]+", " "))
    return F.replace(out, F.lit(" "), F.lit("")) if squash else out


def words(c: Column) -> Column:
    return F.filter(F.split(normal(c), " "), lambda w: w != "")


def grams(c: Column, q: int = 3, squash: bool = False) -> Column:
    """Distinct substrings of length q of the normalised text; a shorter text is its own single gram."""
    s = normal(c, squash)
    n = F.char_length(s)
    return F.when(n == 0, F.expr("cast(array() as array<string>)")).when(n <= q, F.array(s)).otherwise(F.array_distinct(F.transform(F.sequence(F.lit(1), n - (q - 1)), lambda i: F.substring(s, i, F.lit(q)))))


def initials(c: Column) -> Column:
    """First letters of the words, in order, as one string."""
    return F.array_join(F.transform(words(c), lambda w: F.left(w, F.lit(1))), "")


def initial_set(c: Column) -> Column:
    return F.array_distinct(F.transform(words(c), lambda w: F.left(w, F.lit(1))))


def last_word(c: Column) -> Column:
    return F.try_element_at(words(c), F.lit(-1))


def content_words(c: Column, stop: list[str]) -> Column:
    """Distinct words without those of the stop list."""
    return F.array_except(F.array_distinct(words(c)), F.array(*[F.lit(w) for w in stop]) if stop else F.expr("cast(array() as array<string>)"))


def word_counts(df: DataFrame, field: Column) -> DataFrame:
    """(word, df): how many rows hold each word."""
    return df.select(F.explode(F.array_distinct(words(field))).alias("word")).groupBy("word").agg(F.count("*").alias("df"))


def idf_table(df: DataFrame, field: Column, base: float = 2.0) -> DataFrame:
    """(word, df, idf): log of rows over rows with the word."""
    total = df.agg(F.count("*").alias("rows"))
    return word_counts(df, field).crossJoin(F.broadcast(total)).select("word", "df", (F.log(F.col("rows") / F.col("df")) / F.log(F.lit(float(base)))).alias("idf"))


def stop_words(df: DataFrame, field: Column, share: float) -> DataFrame:
    """Words that more than ``share`` of the rows hold."""
    return idf_table(df, field, 2.0).where(F.col("idf") < -F.log2(F.lit(float(share)))).select("word")


def with_rarity(df: DataFrame, id_col: str, tokens: str, out: str) -> DataFrame:
    """df with the tokens of each row in order of (rows with the token, token). Only ids and tokens are shuffled."""
    seen = df.select(id_col, F.explode(tokens).alias("token"))
    rows = seen.groupBy("token").agg(F.count("*").alias("df"))
    listed = seen.join(rows, "token").groupBy(id_col).agg(F.transform(F.array_sort(F.collect_list(F.struct("df", "token"))), lambda t: t["token"]).alias(out))
    return df.join(listed, id_col, "left").withColumn(out, F.coalesce(out, F.expr("cast(array() as array<string>)")))


#: Rows whose words are hashed at a time.
_ROWS = 512


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _runs_of(lists: pa.ListArray, n: int) -> pa.ListArray:
    sizes = np.asarray(pc.fill_null(pc.list_value_length(lists), 0)).astype(np.int64)
    words = lists.flatten().dictionary_encode()
    of = pd.util.hash_array(np.array(words.dictionary.to_pylist(), object), categorize=False) if len(words.dictionary) else np.zeros(0, np.uint64)
    # Words that don't exist, at the end of a shorter row, hash as 0.
    own, begins = np.maximum(sizes - (n - 1), 1), np.cumsum(sizes) - sizes
    row = np.repeat(np.arange(len(sizes)), own)
    start = np.arange(int(own.sum())) - np.repeat(np.cumsum(own) - own, own) + begins[row]
    hashes = np.r_[of[words.indices.to_numpy(zero_copy_only=False)], np.zeros(n, np.uint64)]
    got = np.minimum(sizes, n).astype(np.uint64)[row]
    for j in range(n):
        got = _mixed(got + np.where(j < sizes[row], hashes[np.minimum(start + j, len(hashes) - 1)], np.uint64(0)) + np.uint64(0x9E3779B97F4A7C15))
    order = np.lexsort((got, row))
    row, got = row[order], got[order]
    first = np.r_[True, (row[1:] != row[:-1]) | (got[1:] != got[:-1])] if len(row) else np.zeros(0, bool)
    ends = np.r_[0, np.cumsum(np.bincount(row[first], minlength=len(sizes)))]
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(got[first].view(np.int64)))


def shingles(df: DataFrame, words_col: str, n: int, out: str) -> DataFrame:
    """df with the distinct hashes (of 64 bits) of each row's runs of n words in place of the words; fewer words are one run."""
    names = [c for c in df.columns if c != words_col]

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, _ROWS):
                part = batch.slice(at, _ROWS)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), _runs_of(part.column(words_col), n)], names=[*names, out])

    return df.select(*names, words_col).mapInArrow(run, df.select(*names).schema.add(out, ArrayType(LongType())))


def shared_tokens(df: DataFrame, id_col: str, tokens: str, out: str) -> DataFrame:
    """(id_col, out): of rows with distinct long tokens, those that a row of another id has too, the rarest first, in one order for all. Ids without any are left out."""
    w = W.partitionBy("token")
    seen = df.select(id_col, F.explode(tokens).alias("token"))
    met = seen.select(id_col, "token", F.count("*").over(w).alias("df"), F.min(id_col).over(w).alias("low"), F.max(id_col).over(w).alias("high")).where("low <> high")
    return met.groupBy(id_col).agg(F.transform(F.array_sort(F.collect_set(F.struct("df", "token"))), lambda t: t["token"]).alias(out))


def with_own_idf(rows: DataFrame, id_col: str, words_col: str, idf: DataFrame) -> DataFrame:
    """rows with idf, a map of their own words' weights, and max_idf: pairs are then compared without the whole vocabulary."""
    own = rows.select(id_col, F.explode(F.array_distinct(words_col)).alias("word")).join(idf.select("word", "idf"), "word")
    maps = own.groupBy(id_col).agg(F.map_from_entries(F.collect_list(F.struct("word", "idf"))).alias("idf"))
    top = F.lit(idf.agg(F.max("idf")).first()[0])
    return rows.join(maps, id_col, "left").withColumn("max_idf", top.cast("double"))
