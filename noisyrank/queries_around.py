"""Queries of the operators around the methods: streams with state, interval joins, sources and sinks, further SQL."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from noisyrank.operators.joins import interval_pairs
from noisyrank.plans.scratch import shared_path, stored
from noisyrank.queries import _KEY, _sql, query, view
from noisyrank.sources import tables
from noisyrank.streaming import feed

# --- Streams ----------------------------------------------------------------------------------------------------------


def _streamed(spark, sf):
    return feed.named_feed(feed.read_feed(spark, f"{sf}/events.parquet"), view(spark, sf, "name_dictionary"))


def _last_rows(spark, stream, key: str, mode: str = "update"):
    """What a stream wrote: all rows (append), or the last row of each key (update)."""
    out = shared_path(spark, "sink")
    feed.run_available(stream, lambda df, n: df.withColumn("_batch", F.lit(n)).write.mode("append").parquet(out), shared_path(spark, "feed"), mode)
    rows = spark.read.parquet(out)
    if mode == "append":
        return rows.drop("_batch")
    return rows.groupBy(key).agg(F.max_by(F.struct(*[c for c in rows.columns if c not in (key, "_batch")]), "_batch").alias("r")).select(key, "r.*")


HALF_LIFE_S, KEEP_S = 3 * 86_400, 60 * 86_400


@query("feed_decayed_weights", f"""
WITH x AS (SELECT {_KEY} AS key, weight, epoch_us(ts) AS us FROM {{feed_mentions}}), m AS (SELECT *, max(us) OVER (PARTITION BY key) AS latest FROM x)
SELECT key, round(sum(weight * pow(0.5, (latest - us) / {HALF_LIFE_S * 1_000_000}.0)), 4) AS weight, max(us) AS us, count(*) AS mentions FROM m GROUP BY key
""")
def _(spark, sf):
    """Weights that halve in three days, kept by a stateful operator."""
    last = _last_rows(spark, feed.decayed_weights(_streamed(spark, sf), HALF_LIFE_S, KEEP_S), "key")
    return last.select("key", F.round("weight", 4).alias("weight"), "us", "mentions")


@query("feed_closed_windows", f"""
SELECT date_trunc('day', ts)::VARCHAR AS start, {_KEY} AS key, round(sum(weight), 4) AS weight, count(*) AS mentions FROM {{feed_mentions}}
WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM {{feed_mentions}}) GROUP BY 1, 2
""")
def _(spark, sf):
    """Append mode: a day's weights once the watermark has passed its end."""
    rows = _last_rows(spark, feed.windowed_weights(_streamed(spark, sf), "1 day"), "key", "append")
    return rows.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "key", F.round("weight", 4).alias("weight"), "mentions")


_FOLLOWED = """
SELECT a.event_id AS first_id, b.event_id AS then_id FROM {events} a JOIN {events} b
ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR
"""


@query("feed_view_then_purchase", _FOLLOWED)
def _(spark, sf):
    """Stream-stream interval join: purchases within six hours of a view by the same user."""
    first, then = (feed.read_feed(spark, f"{sf}/events.parquet").where(F.col("event_type") == kind) for kind in ("view", "purchase"))
    return _last_rows(spark, feed.followed_within(first, then, "user_id", "6 HOURS"), "", "append").select("first_id", "then_id")


@query("interval_join_view_purchase", _FOLLOWED)
def _(spark, sf):
    rows = spark.read.parquet(f"{sf}/events.parquet").select("user_id", F.col("event_id").alias("id"), "ts", "event_type")
    return interval_pairs(rows.where("event_type = 'view'"), rows.where("event_type = 'purchase'"), "user_id", "ts", 6 * 3600).select(F.col("left_id").alias("first_id"), F.col("right_id").alias("then_id"))


#: A delivery holds ten days of the feed; every fifth event comes with the next delivery, every eleventh two later.
_DELIVERY = "(CAST(floor(epoch_s / 864000) AS BIGINT) - CAST(floor(first_s / 864000) AS BIGINT) + CASE WHEN event_id % 11 = 0 THEN 2 WHEN event_id % 5 = 0 THEN 1 ELSE 0 END)"


@query("feed_late_rows", f"""
WITH e AS (SELECT event_id, ts, floor(epoch(ts)) AS epoch_s, min(floor(epoch(ts))) OVER () AS first_s FROM {{events}}),
d AS (SELECT event_id, ts, {_DELIVERY} AS delivery FROM e), tops AS (SELECT delivery, max(ts) AS top FROM d GROUP BY delivery),
marks AS (SELECT delivery, max(top) OVER (ORDER BY delivery ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - INTERVAL 1 HOUR AS mark FROM tops)
SELECT delivery, count(*) AS delivered, count(*) FILTER (mark IS NULL OR date_trunc('millisecond', ts) > date_trunc('millisecond', mark)) AS kept FROM d JOIN marks USING (delivery) GROUP BY delivery
""")
def _(spark, sf):
    """Deliveries of a feed in which some rows come late: rows behind the watermark of the deliveries before are dropped.

    Each delivery is a run of the same query from its checkpoint, as after a restart.
    """
    e = spark.read.schema(feed.EVENT_SCHEMA).parquet(f"{sf}/events.parquet")
    first = e.agg(F.min(F.unix_timestamp("ts"))).first()[0] or 0
    dealt = stored(e.withColumn("epoch_s", F.unix_timestamp("ts")).withColumn("first_s", F.lit(first)).withColumn("delivery", F.expr(_DELIVERY)).drop("epoch_s", "first_s"), "deliveries")
    counts = {r["delivery"]: r["count"] for r in dealt.groupBy("delivery").count().collect()}  # a row a delivery
    folder, checkpoint, kept = shared_path(spark, "feed"), shared_path(spark, "checkpoint"), []
    for n in sorted(counts):
        feed.deliver(dealt.where(F.col("delivery") == n).drop("delivery"), folder)
        seen = []
        feed.run_available(feed.once(feed.read_feed(spark, folder, 1_000_000)), lambda df, _, seen=seen: seen.append(df.count()), checkpoint, "append")
        kept.append((n, counts[n], sum(seen)))
    return spark.createDataFrame(kept, "delivery long, delivered long, kept long")


# --- Sources and sinks ------------------------------------------------------------------------------------------------

_KINDS = ("parquet", "orc", "json", "csv")


@query("sources_round_trip", "SELECT kind, count(*) AS mentions, round(sum(c_acctbal), 2) AS weight, count(DISTINCT c_name) AS names FROM {customer} CROSS JOIN (VALUES ('parquet'), ('orc'), ('json'), ('csv')) k(kind) WHERE c_acctbal >= 0 GROUP BY kind")
def _(spark, sf):
    """Mentions written as files of each kind, in folders by nation, and read back through the mention reader."""
    rows = spark.read.parquet(f"{sf}/customer.parquet").where("c_acctbal >= 0").select("c_custkey", "c_acctbal", "c_name", "c_nationkey")
    out = []
    for kind in _KINDS:
        path = shared_path(spark, kind)
        tables.write_answers(rows, path, ["c_nationkey"], kind)
        schema = "c_custkey long, c_acctbal double, c_name string" if kind in ("json", "csv") else None
        back = tables.read_mentions(spark, path, "c_custkey", "c_acctbal", ("c_name",), kind=kind, schema=schema)
        out.append(back.agg(F.lit(kind).alias("kind"), F.count("*").alias("mentions"), F.round(F.sum("weight"), 2).alias("weight"), F.count_distinct("rep.c_name").alias("names")))
    return reduce(lambda a, b: a.unionByName(b), out)


# --- Approximate aggregates, held against exact ones ------------------------------------------------------------------


@query("approximate_counts", "SELECT event_type, count(DISTINCT user_id) AS users, true AS users_close, true AS median_close FROM {events} GROUP BY event_type")
def _(spark, sf):
    """Distinct users and median value by sketches: within a tenth of the exact count, and of rank within a hundredth of the middle."""
    e = spark.read.parquet(f"{sf}/events.parquet").select("event_type", "user_id", "value")
    sketched = e.groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("about"), F.percentile_approx("value", 0.5, 1000).alias("middle"))
    exact = e.join(sketched, "event_type").groupBy("event_type", "about").agg(
        F.count_distinct("user_id").alias("users"), F.avg((F.col("value") < F.col("middle")).cast("double")).alias("below"), F.avg((F.col("value") > F.col("middle")).cast("double")).alias("above")
    )
    return exact.select("event_type", "users", (F.abs(F.col("about") - F.col("users")) <= 0.1 * F.col("users")).alias("users_close"), (F.greatest("below", "above") <= 0.51).alias("median_close"))


@query("approximate_top_sources", "SELECT source, count(*) AS n FROM {documents} GROUP BY source ORDER BY n DESC, source LIMIT 3")
def _(spark, sf):
    """The three most frequent sources by the frequent-items sketch: exact as long as it tracks all of them."""
    top = spark.read.parquet(f"{sf}/documents.parquet").agg(F.expr("approx_top_k(source, 50, 1000)").alias("t"))
    return top.select(F.explode("t").alias("t")).select(F.col("t.item").alias("source"), F.col("t.count").alias("n")).orderBy(F.col("n").desc(), "source").limit(3)


# --- Further SQL ------------------------------------------------------------------------------------------------------

_sql("window_ranks", "SELECT c_custkey, ntile(4) OVER w AS quarter, dense_rank() OVER w AS place, first_value(c_custkey) OVER w AS best, round(percent_rank() OVER w, 6) AS share FROM {customer} WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)")
_sql("range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate RANGE BETWEEN INTERVAL 90 DAYS PRECEDING AND CURRENT ROW) AS recent FROM {orders}")
_sql("lateral_best_order", "SELECT c.c_custkey, o.o_orderkey, o.o_totalprice FROM {customer} c, LATERAL (SELECT o_orderkey, o_totalprice FROM {orders} WHERE o_custkey = c.c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 1) o")
_sql("null_safe_join", "SELECT a.source, a.lang, count(*) AS n FROM (SELECT DISTINCT source, lang FROM {documents}) a JOIN {documents} b ON a.source IS NOT DISTINCT FROM b.source AND a.lang IS NOT DISTINCT FROM b.lang GROUP BY a.source, a.lang")
_sql("scalar_predicates", "SELECT p_partkey, CASE WHEN p_brand IN ('Brand#11', 'Brand#12') THEN 'first' WHEN p_size BETWEEN 10 AND 20 THEN 'middle' ELSE 'rest' END AS kind FROM {part} WHERE p_name LIKE '%a%' OR p_retailprice > 1000")
_sql("union_by_all", "SELECT n_name AS name FROM {nation} UNION ALL SELECT r_name FROM {region} UNION ALL (SELECT n_name FROM {nation} EXCEPT ALL SELECT r_name FROM {region})")
_sql("sampled_customers", "SELECT c_custkey FROM {customer} WHERE @num(concat('s', @str(c_custkey))) % 10 = 0")
