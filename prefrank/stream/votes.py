"""Streams of events into pairwise votes, and refreshes of the classes they touch.

Every function here takes a streaming or a batch DataFrame (event_id, user_id, ts, event_type, item, daypart) alike.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from prefrank.catalogs import daypart
from prefrank.session import seeded_uniform, shared_dir

DELAY = "2 hours"
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a stream of its files."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return choices(raw)


def choices(raw: DataFrame) -> DataFrame:
    timed = raw.withColumn("ts", F.col("ts").cast("timestamp"))
    return timed.select("event_id", "user_id", "ts", "event_type", F.get_json_object("props", "$.k").alias("item"), daypart("ts").alias("daypart"))


def deduplicated(events: DataFrame, delay: str = DELAY) -> DataFrame:
    """Re-sent events are dropped while the watermark remembers them (in batch: for good)."""
    if events.isStreaming:
        return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def marked(events: DataFrame, delay: str | None) -> DataFrame:
    """events with a watermark; None leaves the one they have."""
    return events.withWatermark("ts", delay) if delay else events


def tumbling_votes(events: DataFrame, width: str = "1 hour", delay: str | None = DELAY) -> DataFrame:
    """(start, daypart, event_type, votes): what was chosen how often, by window. Events later than delay are dropped."""
    w = marked(events, delay).groupBy(F.window("ts", width), "daypart", "event_type").agg(F.count("*").alias("votes"))
    return w.select(F.col("window.start").alias("start"), "daypart", "event_type", "votes")


def sliding_votes(events: DataFrame, width: str = "6 hours", slide: str = "1 hour", delay: str | None = DELAY) -> DataFrame:
    w = marked(events, delay).groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("votes"))
    return w.select(F.col("window.start").alias("start"), "event_type", "votes")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str | None = DELAY) -> DataFrame:
    """(user_id, start, finish, events, purchases): a user's visits."""
    w = marked(events, delay).groupBy(F.session_window("ts", gap), "user_id")
    out = w.agg(F.count("*").alias("events"), F.count(F.when(F.col("event_type") == "purchase", 1)).alias("purchases"))
    return out.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("finish"), "events", "purchases")


def views_to_purchases(events: DataFrame, within: str = "1 hour", delay: str = DELAY) -> DataFrame:
    """(user_id, viewed, bought, at): what a user bought within an hour after viewing something else: bought beats viewed."""
    views = events.where("event_type = 'view'").select(F.col("user_id").alias("viewer"), F.col("item").alias("viewed"), F.col("ts").alias("seen")).withWatermark("seen", delay)
    buys = events.where("event_type = 'purchase'").select("user_id", F.col("item").alias("bought"), F.col("ts").alias("at")).withWatermark("at", delay)
    on = F.expr(f"user_id = viewer and at >= seen and at <= seen + interval {within} and bought != viewed")
    return views.join(buys, on).select("user_id", "viewed", "bought", "at")


def session_choices(events: DataFrame, gap: str = "30 minutes", delay: str | None = DELAY) -> DataFrame:
    """(user_id, start, class_id, better, worse): in one visit of a user, what was bought beats what was only viewed, under the
    part of the day in which the visit began. A visit's items are gathered in its state; a null item is outside the domain."""
    w = marked(events.where("item is not null"), delay).groupBy(F.session_window("ts", gap), "user_id")
    kind = lambda x: F.collect_set(F.when(F.col("event_type") == x, F.col("item")))
    visits_ = w.agg(kind("purchase").alias("bought"), kind("view").alias("viewed")).select("user_id", F.col("session_window.start").alias("start"), "bought", F.array_except("viewed", "bought").alias("passed"))
    pairs = visits_.select("user_id", "start", "passed", F.explode("bought").alias("better")).select("user_id", "start", "better", F.explode("passed").alias("worse"))
    return pairs.select("user_id", "start", F.concat(F.lit("daypart="), daypart("start")).alias("class_id"), "better", "worse")


def votes_of(choices_: DataFrame) -> DataFrame:
    """(class_id, src, dst, fwd, back), src < dst, of choices (class_id, better, worse) between numbered items."""
    b, w = F.col("better").cast("int"), F.col("worse").cast("int")
    sums = choices_.select("class_id", F.least(b, w).alias("src"), F.greatest(b, w).alias("dst"), (b < w).alias("up")).where("src != dst")
    return sums.groupBy("class_id", "src", "dst").agg(F.count(F.when(F.col("up"), 1)).cast("double").alias("fwd"), F.count(F.when(~F.col("up"), 1)).cast("double").alias("back"))


def the_end(spark: SparkSession) -> DataFrame:
    """One raw event of nobody far in the future: windows close when the watermark passes them, and no real event comes after
    the last ones of a stream that has run dry."""
    return spark.sql("select cast(-1 as bigint) as event_id, timestamp_ntz'2100-01-01 00:00:00' as ts, cast(-1 as bigint) as user_id, 'end' as event_type, cast(null as double) as value, '{\"k\": \"-1\"}' as props")


def with_end(events: DataFrame) -> DataFrame:
    """A stream that comes in one batch, and the end with it. Where there are several batches the end must be in the last one
    (replayed puts it there), or all after the first would be late."""
    spark = events.sparkSession
    where = f"{shared_dir(spark)}/end-{uuid.uuid4().hex}"
    the_end(spark).coalesce(1).write.parquet(where)
    return events.unionByName(choices(spark.readStream.schema(EVENTS).parquet(where)))


def running_eff(pairs: DataFrame) -> DataFrame:
    """(a, b, fwd, back, eff) so far of chosen pairs (bought over viewed), a < b; for update mode."""
    a, b = F.least("bought", "viewed"), F.greatest("bought", "viewed")
    sums = pairs.groupBy(a.alias("a"), b.alias("b")).agg(F.sum(F.when(F.col("bought") < F.col("viewed"), 1).otherwise(0)).alias("fwd"), F.sum(F.when(F.col("bought") > F.col("viewed"), 1).otherwise(0)).alias("back"))
    return sums.withColumn("eff", F.col("fwd") / (F.col("fwd") + F.col("back")))


def with_catalog(events: DataFrame, catalog: DataFrame) -> DataFrame:
    """Stream-static join on the item's number."""
    return events.join(catalog.withColumn("item", F.col("tid").cast("string")), "item")


def run_to_table(stream: DataFrame, mode: str = "append", name: str | None = None) -> DataFrame:
    """Everything available now through the stream, as a batch table; progress is checkpointed in the shared folder.

    append writes files; complete keeps the last full result, which every batch replaces. Under an earlier run's name the
    stream goes on where that one stopped.
    """
    spark = stream.sparkSession
    name = f"{shared_dir(spark)}/stream-{name or uuid.uuid4().hex}"
    query = started(stream, mode, name)
    query.awaitTermination()
    out = spark.read.schema(stream.schema).parquet(f"{name}/rows")
    out.dropped_late = late_rows(query)
    return out


def started(stream: DataFrame, mode: str, name: str) -> StreamingQuery:
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{name}/progress").outputMode(mode)
    if mode == "append":
        return writer.format("parquet").option("path", f"{name}/rows").start()
    return writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{name}/rows")).start()


def late_rows(query: StreamingQuery) -> int:
    """What a query's stateful operators have dropped for coming behind the watermark (after partial sums, so groups count once a batch)."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])


def for_each_batch(stream: DataFrame, run: Callable[[DataFrame, int], None], mode: str = "update", name: str | None = None) -> None:
    """run(batch, number) for everything available now, for refreshes of touched classes."""
    name = f"{shared_dir(stream.sparkSession)}/stream-{name or uuid.uuid4().hex}"
    stream.writeStream.trigger(availableNow=True).option("checkpointLocation", name).outputMode(mode).foreachBatch(run).start().awaitTermination()


def live_orders(choices_: DataFrame, order: Callable[[DataFrame, DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """Orders (class_id, sig_id, rank) of numbered items, kept up while choices (class_id, better, worse) stream in.

    Every batch adds its votes to those so far and orders the classes it touches afresh; all others stay. A state is
    written under its batch's number before it is the current one, so a batch that is run again gives the same state.
    """
    spark = choices_.sparkSession
    root = f"{shared_dir(spark)}/live-{uuid.uuid4().hex}"
    state: dict[str, DataFrame] = {}

    def refresh(batch: DataFrame, number: int) -> None:
        new = votes_of(batch)
        none = spark.createDataFrame([], "class_id string, src int, dst int, fwd double, back double")
        edges = apply_votes(state.get("edges", none), new)
        edges.write.mode("overwrite").parquet(f"{root}/edges-{number}")
        edges = spark.read.schema(edges.schema).parquet(f"{root}/edges-{number}")
        old = state.get("orders", spark.createDataFrame([], "class_id string, sig_id int, rank int"))

        def fresh(touched: DataFrame) -> DataFrame:
            own = edges.join(touched, "class_id", "left_semi")
            nodes = own.select("class_id", F.explode(F.array("src", "dst")).alias("sig_id")).distinct()
            return order(nodes, own, nodes.select("sig_id", F.lit(1).cast("long").alias("cnt")).distinct()).select("class_id", "sig_id", F.col("rank").cast("int").alias("rank"))

        made = refresh_touched(old, new, fresh)
        made.write.mode("overwrite").parquet(f"{root}/orders-{number}")
        state.update(edges=edges, orders=spark.read.schema(made.schema).parquet(f"{root}/orders-{number}"))

    for_each_batch(choices_, refresh, "append")
    return state["orders"] if "orders" in state else spark.createDataFrame([], "class_id string, sig_id int, rank int")


def replayed(spark: SparkSession, sf_dir: str, files: int = 8, late_share: float = 0.05, ended: bool = False) -> DataFrame:
    """The events table as a stream of several files in time order, with a share of the events (by the hash of their id)
    arriving two files late, and the end in the last file if asked for; (stream of raw rows)."""
    events = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet")
    happened = F.unix_timestamp(F.col("ts").cast("timestamp"))
    low, high = events.select(F.min(happened), F.max(happened)).first()
    width = max(1, (high - low) // files + 1)
    arrival = happened + F.when(seeded_uniform("late", F.col("event_id")) < late_share, 2 * width).otherwise(0)
    where = f"{shared_dir(spark)}/replay-{uuid.uuid4().hex}"
    tagged = events.withColumn("file", F.floor((arrival - F.lit(low)) / width).cast("int"))
    for k in range(files + 2):  # one after the other, so that files are picked up in the order of arrival
        own = tagged.where(F.col("file") == k).drop("file")
        (own.unionByName(the_end(spark)) if ended and k == files + 1 else own).coalesce(1).write.parquet(f"{where}/{k}")
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(where)


def refresh_touched(old: DataFrame, votes: DataFrame, order: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Orders with the classes that new votes (class_id) touch ordered afresh, all others as they were."""
    touched = votes.select("class_id").distinct()
    return old.join(touched, "class_id", "left_anti").unionByName(order(touched))


def apply_votes(edges: DataFrame, votes: DataFrame) -> DataFrame:
    """edges (class_id, src, dst, fwd, back, eff) after further votes (class_id, src, dst, fwd, back)."""
    both = edges.select("class_id", "src", "dst", "fwd", "back").unionByName(votes.select("class_id", "src", "dst", "fwd", "back"))
    sums = both.groupBy("class_id", "src", "dst").agg(F.sum("fwd").alias("fwd"), F.sum("back").alias("back"))
    return sums.withColumn("eff", F.col("fwd") / (F.col("fwd") + F.col("back")))
