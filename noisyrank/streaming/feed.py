"""Top-K over an evolving feed: windows, watermarks, running weights, and the reduction per micro-batch."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from noisyrank.functions import text
from noisyrank.operators.rules import MaybeRule

FEED_N = MaybeRule.overlap_small("grams", 0.6, name="feed_n")
EVENT_SCHEMA = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def sure_key(name):
    """Organisations are surely the same if their words are, without case, marks and legal forms."""
    return F.array_join(F.filter(text.words(name), lambda w: ~w.isin("inc", "ltd", "llc", "co")), " ")


def read_feed(spark: SparkSession, path: str, per_batch: int = 1) -> DataFrame:
    """A stream of event files. A folder of Parquet files, or one file."""
    folder, _, name = path.rpartition("/")
    reader = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", per_batch)
    return reader.option("pathGlobFilter", name).parquet(folder) if name.endswith(".parquet") else reader.parquet(path)


def named_feed(events: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Events with the noisy organisation that each mentions, by a join with the static dictionary."""
    a, b = dictionary.select(F.col("idx").alias("ia"), F.col("word").alias("a")), dictionary.select(F.col("idx").alias("ib"), F.col("word").alias("b"))
    noise = F.conv(F.substring(F.md5(F.concat(F.lit("f"), F.col("event_id").cast("string"))), 1, 6), 16, 10).cast("long") % 100
    met = events.join(a, F.col("ia") == F.col("user_id") % 97).join(b, F.col("ib") == F.lit(200) + F.col("user_id") % 1009)
    plain = F.concat_ws(" ", "a", "b")
    name = F.when(noise < 10, F.upper(plain)).when(noise < 20, F.concat_ws(", ", "a", "b")).when(noise < 25, F.concat_ws(" ", "a", "b", F.lit("inc"))).otherwise(plain)
    return met.select("event_id", "ts", F.col("user_id").alias("entity"), "event_type", F.greatest(F.col("value"), F.lit(0.0)).alias("weight"), name.alias("organisation"))


def windowed_weights(feed: DataFrame, window: str = "1 day", slide: str | None = None, gap: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Weight and mentions by sure key and window: tumbling, sliding (slide) or session (gap). Rows later than the delay are dropped when streaming."""
    marked = feed.withWatermark("ts", delay) if feed.isStreaming else feed
    when = F.session_window("ts", gap) if gap else F.window("ts", window, slide)
    out = marked.groupBy(when.alias("w"), sure_key(F.col("organisation")).alias("key")).agg(F.sum("weight").alias("weight"), F.count("*").alias("mentions"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "key", "weight", "mentions")


def once(feed: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each event once, as long as its repetitions are no later than the delay."""
    return feed.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def top_per_window(weights: DataFrame, k: int) -> DataFrame:
    """The k heaviest keys of each window."""
    from pyspark.sql import Window as W

    rank = F.row_number().over(W.partitionBy("start", "end").orderBy(F.col("weight").desc(), "key"))
    return weights.withColumn("rank", rank).where(F.col("rank") <= k)


def run_available(stream: DataFrame, sink: Callable[[DataFrame, int], None], checkpoint: str, mode: str = "update") -> None:
    """Drive a stream over what is there, a micro-batch after the other."""
    stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).foreachBatch(sink).trigger(availableNow=True).start().awaitTermination()


def snapshot_mentions(state: DataFrame) -> DataFrame:
    """Running weights by sure key as mentions for the reduction: floors and ceilings need the whole of a snapshot."""
    return state.select(F.xxhash64("key").alias("record_id"), F.col("weight").cast("double").alias("weight"), F.struct("key", text.grams(F.col("key"), 3).alias("grams")).alias("rep"))


def combine_decayed(part: pd.DataFrame, half_life_us: int) -> tuple[float, int, int]:
    """(weight, us, mentions) of parts (weight, us, mentions): each weight halves with every half-life up to the latest part."""
    at = int(part["us"].max())
    weight = (part["weight"] * 0.5 ** ((at - part["us"]) / half_life_us)).sum()
    return float(weight), at, int(part["mentions"].sum())


def decayed_weights(feed: DataFrame, half_life_s: int, keep_s: int, delay: str = "1 hour") -> DataFrame:
    """key, weight, us, mentions: a key's weight at its latest mention, when a mention counts half after each half-life.

    A stateful operator with three numbers a key, whatever the order in which mentions come. A key that rests longer than
    keep_s (event time) is forgotten and starts anew. Mentions are combined by key inside each Arrow batch before they are
    shuffled, so a frequent key sends a row a batch. Null times or weights take no part. Update mode; the last row of a key holds.
    """
    half_us, keep_ms = half_life_s * 1_000_000, keep_s * 1000
    keyed = feed.where("ts is not null and weight is not null").select(
        sure_key(F.col("organisation")).alias("key"), F.col("weight").cast("double").alias("weight"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us"), F.lit(1).cast("long").alias("mentions")
    )

    def combined(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            rows = [(key, *combine_decayed(of, half_us)) for key, of in part.groupby("key", dropna=False)]
            yield pd.DataFrame(rows, columns=["key", "weight", "us", "mentions"])

    def step(key, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = pd.DataFrame([state.get], columns=["weight", "us", "mentions"]) if state.exists else None
        for part in parts:
            part = part[["weight", "us", "mentions"]]
            held = pd.DataFrame([combine_decayed(part if held is None else pd.concat([held, part]), half_us)], columns=["weight", "us", "mentions"])
        if held is None:
            return
        weight, us, mentions = float(held["weight"][0]), int(held["us"][0]), int(held["mentions"][0])
        state.update((weight, us, mentions))
        state.setTimeoutTimestamp(max(us // 1000 + keep_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame([(key[0], weight, us, mentions)], columns=["key", "weight", "us", "mentions"])

    shape, held = "key string, weight double, us long, mentions long", "weight double, us long, mentions long"
    partial = keyed.mapInPandas(combined, shape).withColumn("ts", F.timestamp_micros("us")).withWatermark("ts", delay)
    return partial.groupBy("key").applyInPandasWithState(step, shape, held, "update", "EventTimeTimeout")


def followed_within(first: DataFrame, then: DataFrame, key: str, within: str, delay: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: rows of then at or after a row of first with their key, by no more than the interval.

    Both have key, event_id and ts. The bound on both times lets Spark drop state that can't meet any more.
    """
    a = first.select(key, F.col("event_id").alias("first_id"), F.col("ts").alias("first_ts")).withWatermark("first_ts", delay)
    b = then.select(F.col(key).alias("_key"), F.col("event_id").alias("then_id"), F.col("ts").alias("then_ts")).withWatermark("then_ts", delay)
    met = (F.col(key) == F.col("_key")) & (F.col("then_ts") >= F.col("first_ts")) & (F.col("then_ts") <= F.col("first_ts") + F.expr(f"INTERVAL {within}"))
    return a.join(b, met).select(key, "first_id", "then_id")


def deliver(rows: DataFrame, folder: str) -> None:
    """One more delivery of a feed: files added to its folder, as many as there are tasks."""
    rows.write.mode("append").parquet(folder)
