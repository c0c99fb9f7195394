"""Pieces that several operators of this subpackage share."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# The white space and the letters that the contracts of these operators name.
SPACE_CHARS = " \t\n\x0b\x0c\r"
SPACE_CLASS = r"[\x20\x09-\x0D]"
NON_SPACE_RUN = r"[^\x20\x09-\x0D]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def ascii_lower(text: Column) -> Column:
    return F.translate(text, UPPER, LOWER)


def documents(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def numbered(docs: DataFrame, *names: str) -> tuple[DataFrame, list[str]]:
    """docs with its columns renamed c0, c1, ... so that no internal name clashes, and the new names of some; ``toDF`` undoes it."""
    new = [f"c{i}" for i in range(len(docs.columns))]
    return docs.toDF(*new), [new[docs.columns.index(n)] for n in names]


#: A key with more than this share of all rows is spread over SALTS tasks; so no more keys are than its reciprocal.
HOT_SHARE, SALTS = 0.001, 64


def spread_join(rows: DataFrame, groups: DataFrame, key: str, count: str, by: Column) -> DataFrame:
    """Inner join of rows with groups, one row per key, that deals the rows of a hot key by the hash of ``by``.

    groups must be stored: it is read three times. count says how many rows each key has. At most 1 / HOT_SHARE keys are
    hot, which bounds what is broadcast.
    """
    least = float(groups.agg(F.sum(count)).first()[0] or 0) * HOT_SHARE
    hot = groups.where(F.col(count) > least).select(key, F.lit(True).alias("__hot"))
    salted = rows.join(F.broadcast(hot), key, "left").withColumn("__salt", F.when(F.col("__hot"), F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int")).otherwise(0)).drop("__hot")
    every = F.when(F.col(count) > least, F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    return salted.join(groups.withColumn("__salt", F.explode(every)), [key, "__salt"]).drop("__salt")


def tasks(df: DataFrame) -> int:
    """Partitions for work that its bytes understate: adaptive execution leaves a stated number as it is."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
