"""A mix of sources with target weights, drawn in fixed-length blocks of words. DataFrame functions only.

Each source's words, in a pseudorandom order of its documents, are cut in blocks of ``block_words``. A source's target
says how many slots of the mix it fills: every whole pass over the source fills one with each block, and the rest is
drawn from the blocks of one more pass until the words suffice. Each output shard draws how many of a source's slots
it holds: multinomial counts held to the source's total, drawn down a tree over ranges of shards, so that no slot is
needed for it. Slots go through a keyed permutation of the source's block numbers, one per pass, and the blocks are
joined by their numbers. Only sizes and numbers are shuffled for that, and a source of any size is spread over buckets
of documents and over its blocks. Texts are met once, with all the spans drawn from a document, and cut where blocks
end. One row per source, no more, is ever looked at by a single task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from noisyrank.llm.text import NON_SPACE_RUN, SPACE_CLASS, documents, numbered, tasks
from noisyrank.plans.scratch import Stored

# The weights by place of a source, the share of all words that is drawn, and the most passes.
WEIGHTS = (5, 2, 1)
SHARE = 1.5
MOST = 2.0
BLOCK_WORDS, SHARD_SLOTS, ROUNDS, TURNS, FAN = 256, 4096, 8, 3, 64
#: A prime below 2**31: products of two numbers below it fit a long.
PRIME = 2147483647
#: A word with the white space after it.
_PIECE = NON_SPACE_RUN + SPACE_CLASS + "*"


class Permutation:
    """SQL, in Spark's or DuckDB's spelling, of a keyed permutation of 0..n-1 by swaps with partners or not.

    Round i's partner of a is turn_i - a (mod n), whose partner is a itself; both see one coin, so a round is its own
    inverse and the rounds in reverse order undo the permutation. Keys are numbers below 2**32.
    """

    def __init__(self, spark: bool):
        self.spark = spark

    def key(self, text: str) -> str:
        return f"cast(conv(substr(md5({text}), 1, 8), 16, 10) as bigint)" if self.spark else f"cast('0x' || substr(md5({text}), 1, 8) as bigint)"

    def div(self, a: str, b) -> str:
        return f"({a} div {b})" if self.spark else f"({a} // {b})"

    def scatter(self, key: str, j: str) -> str:
        """A number below PRIME from a key and a small number."""
        f = f"((({key} % {PRIME}) * (48271 + {j})) % {PRIME})"
        return f"(({f} * {f} + {key}) % {PRIME})"

    def turn(self, key: str, i: str, n: str) -> str:
        return f"(({self.scatter(key, f'4 * {i}')} * {PRIME} + {self.scatter(key, f'4 * {i} + 1')}) % {n})"

    def factor(self, key: str, i: str) -> str:
        return f"(1048576 + {self.scatter(key, f'4 * {i} + 2')} % 66060288)"

    def offset(self, key: str, i: str) -> str:
        return self.scatter(key, f"4 * {i} + 3")

    def swapped(self, a: str, n: str, turn: str, factor: str, offset: str) -> str:
        peer = f"(({turn} - {a} + {n}) % {n})"
        high = f"greatest({a}, {peer})"
        coin = self.div(f"((({high} % {PRIME}) * {factor} + {self.div(high, PRIME)} * 69621 + {offset}) % {PRIME})", 65536)
        return f"CASE WHEN {coin} % 2 = 0 THEN {peer} ELSE {a} END"


_SPARK = Permutation(True)


def round_keys(key: str, n: str) -> str:
    """Spark SQL: the rounds of a permutation of 0..n-1 as an array of structs."""
    return f"transform(sequence(0, {ROUNDS - 1}), i -> named_struct('t', {_SPARK.turn(key, 'i', n)}, 'm', {_SPARK.factor(key, 'i')}, 'c', {_SPARK.offset(key, 'i')}))"


def permuted(x: str, n: str, rounds: str) -> str:
    """Spark SQL: where the rounds take x. Reversed rounds give the inverse."""
    return f"aggregate({rounds}, cast({x} as bigint), (a, p) -> {_SPARK.swapped('a', n, 'p.t', 'p.m', 'p.c')})"


def source_targets(sized: DataFrame, weights=WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """One row per source: place, source_size, weight, target. Weighted shares, stopped at ``most`` times the size.

    The level at which the stopped sources are known is found by running sums over sources in order of cap by weight.
    """
    by = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    place = F.row_number().over(W.orderBy(F.col("source").asc_nulls_last()))
    by = by.withColumn("place", place).withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.col("place") - 1) % len(weights) + 1).cast("int")))
    by = by.withColumn("cap", F.col("source_size") * most).withColumn("ratio", F.col("cap") / F.col("weight"))
    order, whole = W.orderBy("ratio", "place"), W.partitionBy()
    by = by.withColumns({
        "goal": F.sum("source_size").over(whole) * share,
        "caps": F.sum("cap").over(order.rowsBetween(W.unboundedPreceding, 0)),
        "later": F.sum("weight").over(whole) - F.sum("weight").over(order.rowsBetween(W.unboundedPreceding, 0)),
    })
    by = by.withColumn("full", F.col("caps") + F.col("ratio") * F.col("later") <= F.col("goal"))
    level = (F.col("goal") - F.sum(F.when(F.col("full"), F.col("cap")).otherwise(0.0)).over(whole)) / F.sum(F.when(~F.col("full"), F.col("weight"))).over(whole)
    return by.select("source", "place", "source_size", "weight", F.when(F.col("full"), F.col("cap")).otherwise(F.least(F.col("cap"), level * F.col("weight"))).alias("target"))


_ROW = ["doc_id", "print", "source", "place", "b", "nth", "size", "source_size", "target"]


def source_slots(sized: DataFrame, block_words: int, seed: str) -> DataFrame:
    """source_targets with goal (words to take), blocks, slots, passes, rest (words of the last slot), rounds of each pass's permutation.

    Whole passes take every block. The pass after them takes slots until their words, of which those of the source's
    last, shorter block are fewer, reach the goal; its place in that pass is found by the inverse permutation.
    """
    b = block_words
    src = source_targets(sized).selectExpr("*", "cast(floor(round(target, 6) + 0.5) as bigint) AS goal", f"cast(ceil(source_size / {b}) as bigint) AS blocks")
    key = _SPARK.key(f"concat('{seed}/', cast(place as string), '/', cast(turn as string))")
    src = src.selectExpr("*", "goal div greatest(source_size, 1) AS passes", f"transform(transform(sequence(0, {TURNS - 1}), turn -> {key}), k -> {round_keys('k', 'greatest(blocks, 1)')}) AS rounds")
    src = src.selectExpr("*", "goal - passes * source_size AS left", f"greatest(blocks, 1) * {b} - source_size AS missing")
    src = src.selectExpr("*", permuted("greatest(blocks, 1) - 1", "greatest(blocks, 1)", f"reverse(rounds[cast(least(passes, {TURNS - 1}) as int)])") + " AS short_at")
    src = src.selectExpr("*", f"cast(CASE WHEN short_at < ceil(left / {b}) THEN ceil((left + missing) / {b}) ELSE ceil(left / {b}) END as bigint) AS part")
    src = src.selectExpr("*", "passes * blocks + part AS slots", f"left - greatest(part - 1, 0) * {b} + CASE WHEN short_at < part - 1 THEN missing ELSE 0 END AS rest")
    return src.drop("left", "missing", "short_at")


def shard_counts(src: DataFrame, shards: int, seed: str) -> DataFrame:
    """src with shard, n (slots of the source in the shard) and base (the first of them): multinomial counts that sum to slots.

    A range of shards deals its count to FAN parts by binomial draws, each given what is left; ranges without slots are
    dropped, so there are never more rows than FAN times slots.
    """
    uniform = lambda salt: f"(pmod(xxhash64('{seed}/shards', {salt}, place, k.lo, k.hi), 9007199254740992L) / 9007199254740992.0D)"
    p = "((k.hi - k.lo) / a.s)"
    z = f"(sqrt(-2 * ln(1 - {uniform(1)})) * cos(2 * pi() * {uniform(2)}))"
    few = f"cast(size(filter(sequence(1L, greatest(a.n, 1L)), t -> t <= a.n AND {uniform('t + 2')} < {p})) as bigint)"
    many = f"cast(least(a.n, greatest(0, round(a.n * {p} + sqrt(a.n * {p} * (1 - {p})) * {z}))) as bigint)"
    draw = f"CASE WHEN k.hi - k.lo = a.s THEN a.n WHEN a.n <= 32 THEN {few} ELSE {many} END"
    part = "named_struct('lo', k.lo, 'hi', k.hi, 'n', m, 'base', a.base)"
    step = f"transform(array({draw}), m -> named_struct('n', a.n - m, 's', a.s - (k.hi - k.lo), 'base', a.base + m, 'out', concat(a.out, array({part}))))[0]"
    kids = f"filter(transform(sequence(0L, {FAN - 1}L), c -> named_struct('lo', lo + ((hi - lo) * c) div {FAN}, 'hi', lo + ((hi - lo) * (c + 1)) div {FAN})), k -> k.hi > k.lo)"
    none = "cast(array() as array<struct<lo: bigint, hi: bigint, n: bigint, base: bigint>>)"
    dealt = f"aggregate({kids}, named_struct('n', n, 's', hi - lo, 'base', base, 'out', {none}), (a, k) -> {step}, a -> a.out)"
    out = src.where("slots > 0").selectExpr("*", "0L AS lo", f"cast({shards} as bigint) AS hi", "slots AS n", "0L AS base")
    width, rest = shards, [c for c in src.columns]
    while width > 1:
        out = out.select(*rest, F.explode(F.expr(dealt)).alias("k")).where("k.n > 0").select(*rest, "k.lo", "k.hi", "k.n", "k.base")
        out = out.repartition(tasks(src), "place", "lo")
        width = -(-width // FAN)
    return out.withColumnRenamed("lo", "shard").drop("hi")


def _drawn(docs: DataFrame, id_col: str, text_col: str, source_col: str, block_words: int, shard_slots: int, seed: str) -> DataFrame:
    """The columns _ROW of each row of docs, with shard, slot, at, first and words of each span drawn from it; null in a row without any.

    print is a hash of all columns of docs: rows that share it and the id are alike, and nth tells them apart.
    """
    n_tasks = tasks(docs)
    sized = Stored(
        docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), F.coalesce(F.regexp_count(F.col(text_col), F.lit(NON_SPACE_RUN)), F.lit(0)).cast("long").alias("size"), F.xxhash64(*docs.columns).alias("print")), "sizes"
    ).df
    src = Stored(source_slots(sized, block_words, seed), "sources").df
    shards = max(1, -(-(src.agg(F.sum("slots")).first()[0] or 0) // shard_slots))
    counts = shard_counts(src.select("place", "slots", "blocks", "passes", "rest", "rounds"), shards, seed)

    # A shard's slots of a source, through the permutation of their pass.
    slotted = counts.repartition(n_tasks, "place", "shard").selectExpr("*", "explode(sequence(base, base + n - 1)) AS slot")
    used = slotted.selectExpr(
        "place", "shard", "slot", permuted("slot % blocks", "blocks", "rounds[cast(slot div blocks as int)]") + " AS block",
        f"CASE WHEN slot = slots - 1 AND slot div blocks = passes THEN rest ELSE {block_words} END AS most",
    )

    # Documents laid end to end in their source, by buckets; then cut where blocks end.
    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    laid = sized.withColumn("mark", key).withColumn("bucket", F.substring("mark", 1, 3))
    totals = laid.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    totals = totals.withColumn("before", F.sum("bucket_size").over(W.partitionBy("source").orderBy("bucket").rowsBetween(W.unboundedPreceding, 0)) - F.col("bucket_size"))
    totals = _with_source(totals, src)
    order = W.partitionBy("source", "bucket").orderBy("mark", "doc_id", "size", "print")
    laid = laid.withColumns({"within": F.sum("size").over(order.rowsBetween(W.unboundedPreceding, 0)) - F.col("size"), "nth": F.row_number().over(order)})
    t = totals.select(F.coalesce("source", F.lit("")).alias("s"), F.col("source").isNull().alias("s_null"), F.col("bucket").alias("b"), "before", "place", "source_size", "target")
    laid = laid.withColumns({"s": F.coalesce("source", F.lit("")), "s_null": F.col("source").isNull(), "b": F.col("bucket")}).join(t, ["s", "s_null", "b"])
    laid = laid.select("doc_id", "print", "source", "place", "b", "nth", "size", "source_size", "target", (F.col("before") + F.col("within")).alias("start"))
    spans = F.when(F.col("size") > 0, F.expr(f"sequence(start div {block_words}, (start + size - 1) div {block_words})"))
    cut = laid.select("*", F.explode_outer(spans).alias("block")).selectExpr(
        "*", f"greatest(start - block * {block_words}, 0) AS low", f"least(start + size - block * {block_words}, {block_words}) AS high"
    )
    # Sizes of exploded rows are underestimated; neither side is small, so neither may be broadcast.
    met = cut.join(used.hint("merge"), ["place", "block"], "left")
    words = F.greatest(F.least("high", "most") - F.col("low"), F.lit(0))
    return met.select(*_ROW, "shard", "slot", F.col("low").alias("at"), F.expr(f"block * {block_words} + low - start").alias("first"), F.when(F.col("most").isNotNull(), words).alias("words"))


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block_words: int = BLOCK_WORDS, shard_slots: int = SHARD_SLOTS, seed: str = "mix") -> DataFrame:
    """One row per row of docs: doc_id, size, source_size, target, taken, source and its place.

    A null text has size 0; null sources are one source, the last. Rows that share an id each count. A source's taken
    words are its target, rounded, and no block is drawn more than twice. Empty tables give empty results. Equal inputs
    give equal draws, whatever the number of partitions.
    """
    drawn = _drawn(docs, id_col, text_col, source_col, block_words, shard_slots, seed)
    return drawn.groupBy(*_ROW).agg(F.coalesce(F.sum("words"), F.lit(0)).cast("long").alias("taken")).select("doc_id", "size", "source_size", "target", "taken", "source", "place")


def _with_source(totals: DataFrame, src: DataFrame) -> DataFrame:
    a = totals.withColumns({"s": F.coalesce("source", F.lit("")), "s_null": F.col("source").isNull()})
    b = src.select(F.coalesce("source", F.lit("")).alias("s"), F.col("source").isNull().alias("s_null"), "place", "source_size", "target")
    return a.join(b, ["s", "s_null"]).drop("s", "s_null")


def drawn_blocks(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", block_words: int = BLOCK_WORDS, shard_slots: int = SHARD_SLOTS, seed: str = "mix") -> DataFrame:
    """The mix itself, a row per span of a document in a drawn block: docs' columns with the span as text, shard, slot, at, first, words (with _ where docs has the name).

    slot numbers a source's draws over its shards; at is the span's place in the block and first its place in the
    document, in words. The spans of a shard, source and slot, in order of at, are the block. White space stays with
    the word before it. Sums of words by row of docs are what ``mix`` calls taken.
    """
    own = _spans(docs, id_col, text_col, source_col, block_words, shard_slots, seed)
    taken = {c.lower() for c in docs.columns}
    names = [n + "_" * (n in taken) for n in ("shard", "slot", "at", "first", "words")]
    kept = [f"c{i}" for i in range(len(docs.columns))]
    return own.select(*kept, "span.shard", "span.slot", "span.at", "span.first", "span.words").toDF(*docs.columns, *names)


def _spans(docs: DataFrame, id_col: str, text_col: str, source_col: str, block_words: int, shard_slots: int, seed: str) -> DataFrame:
    """docs with its columns numbered, a row per drawn span, which is its text; and the struct span."""
    own, (id_, text, source) = numbered(docs, id_col, text_col, source_col)
    spans = _drawn(own, id_, text, source, block_words, shard_slots, seed)
    span = F.when(F.col("words") > 0, F.struct("shard", "slot", "at", "first", "words"))
    # Alike rows stand next to each other in their bucket.
    of_row = spans.groupBy("doc_id", "print").agg(F.collect_list(span).alias("spans"), (F.max("nth") - F.min("nth") + 1).alias("same"))
    of_row = Stored(of_row.where(F.size("spans") > 0).select(F.col("doc_id").alias("row_id"), F.col("print").alias("row_print"), "spans", "same"), "spans").df
    marked = own.withColumns({"own_id": F.col(id_), "own_print": F.xxhash64(*own.columns)})
    met = marked.join(of_row.hint("merge"), F.col("own_id").eqNullSafe(F.col("row_id")) & (F.col("own_print") == F.col("row_print")))
    whole = met.where("same = 1")
    if of_row.where("same > 1").limit(1).count():  # alike rows: any of them stands for all
        whole = whole.unionByName(met.where("same > 1").dropDuplicates(["row_id", "row_print"]))
    # Words are found once per document: they are the one element of an array that the outer function goes over.
    piece = "struct(s.shard, s.slot, s.at, s.first, s.words, array_join(slice(w, cast(s.first + 1 as int), cast(s.words as int)), '') AS text)"
    cut = F.expr(f"transform(array(regexp_extract_all({text}, r'{_PIECE}', 0)), w -> transform(spans, s -> {piece}))[0]")
    out = whole.select(*own.columns, F.explode(cut).alias("span"))
    return out.withColumn(text, F.col("span.text"))


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The drawn spans as documents with docs' columns; n_chars, where docs has it, is the span's length.

    Words of a source are exactly what the mix takes of it. A row whose text has no word is never drawn, null ids and
    repeated rows are drawn like others, an empty table gives an empty one, and columns may have any names.
    """
    out = _spans(docs, id_col, text_col, source_col, BLOCK_WORDS, SHARD_SLOTS, "mix")
    kept = [F.length(f"c{docs.columns.index(text_col)}").cast(f.dataType) if f.name == "n_chars" else F.col(f"c{i}") for i, f in enumerate(docs.schema)]
    return out.select(*[c.alias(f"c{i}") for i, c in enumerate(kept)]).toDF(*docs.columns)


def op4_mixing(spark, sf_dir):
    return mix(documents(spark, sf_dir)).drop("place")


def _sql() -> str:
    """The same draws in DuckDB. Which shard a slot lies in doesn't change what is taken, so shards are left out."""
    d, b = Permutation(False), BLOCK_WORDS

    def chain(name: str, first: str, x: str, rounds) -> str:
        out, at, now = [], first, x
        for i in rounds:
            step = d.swapped(now, "n", d.turn("key", str(i), "n"), d.factor("key", str(i)), d.offset("key", str(i)))
            out.append(f"{name}{i} AS (SELECT *, {step} AS {name}_p{i} FROM {at})")
            at, now = f"{name}{i}", f"{name}_p{i}"
        return ",\n".join(out)

    pass_key = d.key("concat('mix/', place::VARCHAR, '/', {}::VARCHAR)")
    back = range(ROUNDS - 1, -1, -1)
    return f"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '{NON_SPACE_RUN}')), 0)::BIGINT AS size FROM documents
), by0 AS (
  SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS place FROM sized GROUP BY source
), by1 AS (
  SELECT *, (CASE (place - 1) % 3 WHEN 0 THEN 5.0 WHEN 1 THEN 2.0 ELSE 1.0 END)::DOUBLE AS weight, (source_size * 2.0)::DOUBLE AS cap FROM by0
), by2 AS (
  SELECT *, cap / weight AS ratio, sum(source_size) OVER () * 1.5::DOUBLE AS goal,
    sum(cap) OVER (ORDER BY cap / weight, place ROWS UNBOUNDED PRECEDING) AS caps,
    sum(weight) OVER () - sum(weight) OVER (ORDER BY cap / weight, place ROWS UNBOUNDED PRECEDING) AS later FROM by1
), by3 AS (SELECT *, caps + ratio * later <= goal AS is_full FROM by2
), by4 AS (
  SELECT *, CASE WHEN is_full THEN cap ELSE least(cap, (goal - sum(CASE WHEN is_full THEN cap ELSE 0.0 END) OVER ())
    / (sum(CASE WHEN NOT is_full THEN weight END) OVER ()) * weight) END AS target FROM by3
), by5 AS (
  SELECT source, place, source_size, target, floor(round(target, 6) + 0.5)::BIGINT AS want, ceil(source_size / {b})::BIGINT AS blocks FROM by4
), by6 AS (
  SELECT *, want // greatest(source_size, 1) AS passes, greatest(blocks, 1) AS n, greatest(blocks, 1) - 1 AS x FROM by5
), by7 AS (
  SELECT *, want - passes * source_size AS left_words, n * {b} - source_size AS missing, {pass_key.format(f"least(passes, {TURNS - 1})")} AS key FROM by6
), {chain("inv", "by7", "x", back)}
, by8 AS (
  SELECT place, source, source_size, target, blocks, passes, left_words, missing, inv_p0 AS short_at,
    (CASE WHEN inv_p0 < ceil(left_words / {b}) THEN ceil((left_words + missing) / {b}) ELSE ceil(left_words / {b}) END)::BIGINT AS part FROM inv0
), src AS (
  SELECT *, passes * blocks + part AS slots, left_words - greatest(part - 1, 0) * {b} + CASE WHEN short_at < part - 1 THEN missing ELSE 0 END AS rest FROM by8
), slotted AS (
  SELECT place, slots, blocks, passes, rest, unnest(range(slots)) AS slot FROM src WHERE slots > 0
), keyed AS (
  SELECT *, slot % blocks AS x, blocks AS n, {pass_key.format("(slot // blocks)")} AS key FROM slotted
), {chain("turn", "keyed", "x", range(ROUNDS))}
, used AS (
  SELECT place, turn_p{ROUNDS - 1} AS block, CASE WHEN slot = slots - 1 AND slot // blocks = passes THEN rest ELSE {b} END AS most FROM turn{ROUNDS - 1}
), laid AS (
  SELECT sized.doc_id, place, size, source_size, target, src.source,
    (sum(size) OVER (PARTITION BY place ORDER BY md5(coalesce(doc_id::VARCHAR, '')), doc_id, size ROWS UNBOUNDED PRECEDING) - size)::BIGINT AS start
  FROM sized JOIN src ON sized.source IS NOT DISTINCT FROM src.source
), cut AS (
  SELECT *, unnest(range(start // {b}, (start + size - 1) // {b} + 1)) AS block FROM laid WHERE size > 0
), got AS (
  SELECT cut.place, start, sum(greatest(least(start + size - cut.block * {b}, {b}, most) - greatest(start - cut.block * {b}, 0), 0)) AS taken
  FROM cut JOIN used ON cut.place = used.place AND cut.block = used.block GROUP BY cut.place, start
)
SELECT doc_id, size, source_size, target, coalesce(taken, 0)::BIGINT AS taken, source
FROM laid LEFT JOIN got ON laid.place = got.place AND laid.start = got.start AND size > 0
"""


SQL = _sql()
