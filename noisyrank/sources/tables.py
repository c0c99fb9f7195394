"""Reading mentions from files of any built-in kind, and writing answers and groups."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from noisyrank.plans.records import MentionTable


def read_rows(spark: SparkSession, path: str, kind: str | None = None, schema: str | None = None, **options) -> DataFrame:
    """Rows of Parquet, ORC, CSV, JSON or text files; the kind is the path's suffix unless given. CSV and JSON need a schema."""
    kind = kind or path.rstrip("/").rpartition(".")[2].lower()
    if kind not in ("parquet", "orc", "csv", "json", "text", "txt"):
        raise ValueError(f"unknown kind of file: {kind}")
    if kind in ("csv", "json") and not schema:
        raise ValueError("CSV and JSON are read with a schema, never by inference over the whole input")
    reader = spark.read.options(**options)
    if schema:
        reader = reader.schema(schema)
    return reader.format("text" if kind == "txt" else kind).load(path)


def read_mentions(spark: SparkSession, path: str, id_col: str, weight_col: str | None, fields: tuple[str, ...], **how) -> DataFrame:
    return MentionTable(read_rows(spark, path, **how), id_col, weight_col, fields).mentions()


def write_answers(answers: DataFrame, path: str, by: list[str] | None = None, kind: str = "parquet") -> None:
    """Answers as files, in folders by columns such as k or level. What is there is replaced."""
    writer = answers.write.mode("overwrite").format(kind)
    (writer.partitionBy(*by) if by else writer).save(path)


def write_bucketed(groups: DataFrame, table: str, key: str, buckets: int) -> None:
    """Groups as a table bucketed and sorted by a block key, so that later joins on it need no shuffle."""
    groups.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
