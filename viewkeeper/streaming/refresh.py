"""A stream of base rows as a stream of deltas: each micro-batch is one delta of one epoch.

The epoch goes into the view's manifest with the new version, so a batch that is given again after a failure changes nothing.
Late rows are deltas like any others: a view kept this way drops none, whatever a watermark would say."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.matching import SGN
from ..plans.algebra import signed_delta
from ..plans.spec import AggSpec, Branch, ViewSpec, evaluate, public
from ..sources.store import Store

EVENTS_BY_TYPE = ViewSpec(
    "events_by_type",
    (Branch((("events", "e"),), ("e.event_type", "date_trunc('day', e.ts) AS day", "cast(e.value as decimal(18,4)) AS value")),),
    group_keys=("event_type", "day"),
    aggs=(AggSpec("count", None, "n"), AggSpec("sum", "value", "total", "decimal(38,4)")),
)


def refresher(store: Store, spec: ViewSpec, source: str, sign: str | None = None, how: str = "batch") -> Callable[[DataFrame, int], None]:
    """For foreachBatch: keeps the stored view. sign: a column of 1 and -1 in streams that also take rows away."""

    def each(batch: DataFrame, epoch: int) -> None:
        rows = batch.withColumn(SGN, F.col(sign).cast("long")).drop(sign) if sign else batch.withColumn(SGN, F.lit(1).cast("long"))
        store.install_summary(spec, signed_delta(spec, {}, {}, {source: rows}), how, epoch=epoch)

    return each


def refresh_stream(stream: DataFrame, store: Store, spec: ViewSpec, source: str, checkpoint: str, sign: str | None = None, once: bool = True):
    """Keep the view from the stream; with once, what is there now and no more. Create the view before."""
    writer = stream.writeStream.foreachBatch(refresher(store, spec, source, sign)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if once else writer).start()


def _drained(stream: DataFrame, mode: str) -> DataFrame:
    """The result of a stream that is run to its end, batch by batch into files: nothing comes to the driver.

    complete: the last batch's rows; append and update: the rows of all. A batch that is given again overwrites its files."""
    from ..sources.workspace import new_path

    spark, root, last = stream.sparkSession, new_path(stream.sparkSession, "drained"), []

    def each(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{root}/rows/batch={epoch}")
        last.append(epoch)

    query = stream.writeStream.foreachBatch(each).option("checkpointLocation", f"{root}/checkpoint").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.schema(stream.schema).parquet(f"{root}/rows/batch={last[-1]}" if mode == "complete" else f"{root}/rows/batch=*")
    return rows


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream."""
    from ..sources.tables import scan

    schema = scan(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def _window_rows(df: DataFrame) -> DataFrame:
    return df.select(F.col("window.start").cast("timestamp_ntz").alias("from_ts"), F.col("window.end").cast("timestamp_ntz").alias("to_ts"), *[c for c in df.columns if c != "window"])


def tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _window_rows(_drained(_events(spark, sf_dir).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")), "complete"))


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _window_rows(_drained(_events(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")), "complete"))


def session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs of a user's events with pauses below a day, closed as no watermark passes them: complete output."""
    shape = lambda s: s.groupBy(F.session_window("ts", "1 day").alias("window"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return _window_rows(_drained(shape(_events(spark, sf_dir)), "complete")).select("user_id", "from_ts", "n")


def dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event once, however often its id arrives within a day of event time."""
    twice = lambda s: s.union(s).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id")
    return _drained(twice(_events(spark, sf_dir)), "append")


def pairs_within_a_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two streams joined: events of odd number that follow one of even number of the same user within a day."""

    def shape(s: DataFrame) -> DataFrame:
        a = s.where("event_id % 2 = 0").select(F.col("event_id").alias("first_id"), "user_id", F.col("ts").alias("t")).withWatermark("t", "2 days")
        b = s.where("event_id % 2 = 1").select(F.col("event_id").alias("then_id"), F.col("user_id").alias("u"), F.col("ts").alias("w")).withWatermark("w", "2 days")
        return a.join(b, F.expr("user_id = u AND w >= t AND w <= t + interval 1 day")).select("first_id", "then_id")

    return _drained(shape(_events(spark, sf_dir)), "append")


def running_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A state of the user's own: events by user so far, told when they change."""
    from collections.abc import Iterator

    import pandas as pd

    def count(key, batches, state) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    shape = lambda s: s.groupBy("user_id").applyInPandasWithState(count, "user_id long, n long", "n long", "update", "NoTimeout")
    return _drained(shape(_events(spark, sf_dir)), "update").groupBy("user_id").agg(F.max("n").alias("n"))


def _in_three_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of three files: the last three days, then two thirds of the earlier events, then the other third."""
    import time

    from ..sources.tables import scan
    from ..sources.workspace import new_path

    root, events = new_path(spark, "late"), scan(spark, sf_dir, "events")
    both = events.crossJoin(F.broadcast(events.agg(F.max("ts").alias("last"))))  # one row
    recent, late = F.col("ts") >= F.col("last") - F.expr("interval 3 days"), F.col("event_id") % 3 == 0
    for i, some in enumerate((recent, ~recent & ~late, ~recent & late)):
        both.where(some).drop("last").coalesce(1).write.parquet(f"{root}/part={i}")  # one file is one batch; the order is that of their times
        time.sleep(1.1)
    stream = spark.readStream.schema(spark.read.parquet(f"{root}/part=0").schema).option("maxFilesPerTrigger", 1).parquet(f"{root}/part=*")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def late_past_watermark(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by type and day where a watermark of a day closes days: open days are not told, and what comes once its day is closed is
    dropped. The watermark of the first batch closes days in the second and drops rows from the third on."""
    shape = _in_three_batches(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return _window_rows(_drained(shape, "append")).select("event_type", "from_ts", "n")


def late_through_the_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same stream into a stored view: late rows are a delta of their batch, and none is dropped."""
    from ..sources.workspace import new_path

    root = new_path(spark, "late-store")
    stream = _in_three_batches(spark, sf_dir)
    store = Store(spark, f"{root}/views")
    empty = spark.createDataFrame([], stream.schema)
    store.create(EVENTS_BY_TYPE.name, evaluate(EVENTS_BY_TYPE, {"events": empty}), EVENTS_BY_TYPE.group_keys, slices=4)
    refresh_stream(stream, store, EVENTS_BY_TYPE, "events", f"{root}/checkpoint").awaitTermination()
    return _plain(public(EVENTS_BY_TYPE, store.read(EVENTS_BY_TYPE.name)))


def late_as_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The view by type and day when a third of the events come after all others: late rows change it like any delta."""
    from ..plans.summary import maintain
    from ..sources.tables import scan

    events = scan(spark, sf_dir, "events")
    early, late = events.where("event_id % 3 > 0"), events.where("event_id % 3 = 0").withColumn(SGN, F.lit(1).cast("long"))
    view = evaluate(EVENTS_BY_TYPE, {"events": early})
    return _plain(public(EVENTS_BY_TYPE, maintain(EVENTS_BY_TYPE, view, signed_delta(EVENTS_BY_TYPE, {}, {}, {"events": late}))))


def refreshed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stored view after the events table has come as a stream."""
    from ..sources.tables import scan
    from ..sources.workspace import new_path

    root = new_path(spark, "stream")
    events = scan(spark, sf_dir, "events")
    store = Store(spark, f"{root}/views")
    store.create(EVENTS_BY_TYPE.name, evaluate(EVENTS_BY_TYPE, {"events": events.limit(0)}), EVENTS_BY_TYPE.group_keys, slices=4)
    stream = spark.readStream.schema(events.schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    refresh_stream(stream, store, EVENTS_BY_TYPE, "events", f"{root}/checkpoint").awaitTermination()
    return _plain(public(EVENTS_BY_TYPE, store.read(EVENTS_BY_TYPE.name)))


def _plain(df: DataFrame) -> DataFrame:
    return df.withColumn("day", F.col("day").cast("timestamp_ntz"))


def queries() -> dict:
    return {"stream_refresh_events": refreshed, "stream_late_as_delta": late_as_delta, "stream_late_watermark": late_past_watermark, "stream_late_stored": late_through_the_store, "stream_tumbling": tumbling, "stream_sliding": sliding, "stream_session": session, "stream_dedup": dedup, "stream_join": pairs_within_a_day, "stream_state": running_counts}


_BY_TYPE = "SELECT event_type, date_trunc('day', ts)::TIMESTAMP AS day, count(*) AS n, sum(value::DECIMAL(18,4))::DECIMAL(38,4) AS total FROM events GROUP BY ALL"


def oracle_sql() -> dict[str, str]:
    return {
        "stream_refresh_events": _BY_TYPE,
        "stream_late_as_delta": _BY_TYPE,
        "stream_late_stored": _BY_TYPE,
        "stream_late_watermark": """WITH m AS (SELECT max(ts) AS last FROM events)
SELECT event_type, from_ts, count(*) AS n FROM (SELECT event_type, date_trunc('day', ts)::TIMESTAMP AS from_ts, last FROM events, m WHERE NOT (event_id % 3 = 0 AND ts < last - INTERVAL 3 DAY))
WHERE from_ts + INTERVAL 1 DAY <= last - INTERVAL 1 DAY GROUP BY 1, 2""",
        "stream_tumbling": "SELECT date_trunc('day', ts)::TIMESTAMP AS from_ts, date_trunc('day', ts)::TIMESTAMP + INTERVAL 1 DAY AS to_ts, event_type, count(*) AS n FROM events GROUP BY ALL",
        "stream_sliding": "SELECT date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY * range AS from_ts, date_trunc('day', ts)::TIMESTAMP - INTERVAL 1 DAY * range + INTERVAL 2 DAY AS to_ts, event_type, count(*) AS n FROM events, range(2) GROUP BY ALL",
        "stream_session": "WITH p AS (SELECT *, coalesce((ts - lag(ts) OVER w > INTERVAL 1 DAY)::INT, 1) AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM p) SELECT user_id, min(ts) AS from_ts, count(*) AS n FROM s GROUP BY user_id, s",
        "stream_dedup": "SELECT event_id FROM events",
        "stream_join": "SELECT a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.event_id % 2 = 0 AND b.event_id % 2 = 1 AND a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 DAY",
        "stream_state": "SELECT user_id, count(*) AS n FROM events GROUP BY 1",
    }
