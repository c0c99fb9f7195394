"""Lines that many documents share are dropped from all but one of them. DataFrame functions only.

Lines are hashed where they are read. What is shuffled is a 16-byte hash with the document's id; the text itself moves
once, when the positions to drop meet it. Counting has a partial aggregate before its shuffle, and lines that more than
a thousandth of all repeated lines are equal to are spread over many tasks when they meet their count.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from noisyrank.llm.text import SPACE_CHARS, ascii_lower, documents, numbered, spread_join
from noisyrank.plans.scratch import Stored


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(SPACE_CHARS)))


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _ids_repeat(docs: DataFrame, id_col: str) -> bool:
    return bool(docs.where(F.col(id_col).isNotNull()).groupBy(id_col).count().where("count > 1").limit(1).count())


def drop_repeated_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = 20, min_docs: int = 3, unique_ids: bool | None = None) -> DataFrame:
    """All columns of docs with its text rewritten, and n_lines and n_dropped.

    A line's key is the trimmed, lower-cased line. Keys of at least ``min_chars`` code points that at least
    ``min_docs`` documents hold are dropped everywhere but in the largest id that holds them. Rows that share an id
    are one document when documents are counted, each keeps its own text. A null text is one empty line; a row with a
    null id is not counted and loses nothing; empty tables give empty results. ``unique_ids`` says whether ids are
    known to be unique; None looks (a count of ids alone). Other columns are carried along, but for n_lines and n_dropped,
    which are written anew.
    """
    own, (id_, text) = numbered(docs, id_col, text_col)
    if unique_ids is None:
        unique_ids = not _ids_repeat(own, id_)
    src = own.select(F.col(id_).alias("id"), F.col(text).alias("text"))
    hashes = F.transform(
        F.filter(F.transform(_lines(F.col("text")), line_key), lambda k: F.char_length(k) >= min_chars), lambda k: F.unhex(F.md5(k))
    )
    held = src.where("id is not null").select("id", F.explode(F.array_distinct(hashes)).alias("hash"))
    if not unique_ids:
        held = held.distinct()
    repeated = held.groupBy("hash").agg(F.count("*").alias("n"), F.max("id").alias("keep")).where(F.col("n") >= min_docs)
    repeated = Stored(repeated, "repeated").df

    key = line_key(F.col("line"))
    placed = (
        src.where("id is not null")
        .select("id", F.xxhash64("text").alias("tag"), F.posexplode(_lines(F.col("text"))).alias("pos", "line"))
        .where(F.char_length(key) >= min_chars)
        .select("id", "tag", "pos", F.unhex(F.md5(key)).alias("hash"))
    )
    met = spread_join(placed, repeated, "hash", "n", F.struct("id", "pos"))
    drops = met.where("id <> keep").groupBy("id", "tag").agg(F.collect_set("pos").alias("drop"))

    marked = own.withColumns({"id": F.col(id_), "tag": F.xxhash64(text)})
    met = marked.join(drops, ["id", "tag"], "left").withColumn("lines", _lines(F.col(text)))
    stay = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("drop"))
    kept = F.when(F.col("drop").isNull(), F.coalesce(F.col(text), F.lit(""))).otherwise(F.array_join(F.transform(stay, lambda i: F.get(F.col("lines"), i)), "\n"))
    counts = {"n_lines": F.size("lines").cast("long"), "n_dropped": F.coalesce(F.size("drop"), F.lit(0)).cast("long")}
    out = {c: kept if f"c{i}" == text else F.col(f"c{i}") for i, c in enumerate(docs.columns) if c not in counts} | counts
    return met.select(*[v.alias(k) for k, v in out.items()])


def op2_line_dedup(spark, sf_dir):
    out = drop_repeated_lines(documents(spark, sf_dir).select("doc_id", "text"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("text"), 256).alias("kept_sha256"))


SQL = r"""
WITH lines AS (
  SELECT doc_id, generate_subscripts(a, 1) AS pos, unnest(a) AS line
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS a FROM documents)
), keyed AS (
  SELECT doc_id, pos, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
    'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines
), hot AS (
  SELECT k, max(doc_id) AS keep FROM keyed WHERE length(k) >= 20 GROUP BY k HAVING count(DISTINCT doc_id) >= 3
), marked AS (
  SELECT keyed.*, (hot.k IS NOT NULL AND keep <> doc_id) AS gone FROM keyed LEFT JOIN hot ON keyed.k = hot.k
)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (gone))::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
