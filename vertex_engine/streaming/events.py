"""Streams of events: windows, watermarks, stateful edges, and graph snapshots."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..scratch import shared_folder

_STORE = "spark.sql.streaming.stateStore.providerClass"
SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream. Watermarks need a timestamp with time zone."""
    rows = spark.readStream.schema(SCHEMA).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there, into tables of the shared folder: one for each batch, so that a batch that runs again replaces itself. In complete mode the last is the result, in others all."""
    spark, folder = stream.sparkSession, f"{shared_folder(stream.sparkSession)}/stream-{uuid.uuid4().hex}"
    written: list[str] = []

    def close(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}-out/{number}")
        written.append(f"{folder}-out/{number}")

    stream.writeStream.foreachBatch(close).outputMode(mode).option("checkpointLocation", folder).trigger(availableNow=True).start().awaitTermination()
    if not written:
        return spark.createDataFrame([], stream.schema)
    return spark.read.schema(stream.schema).parquet(*(written[-1:] if mode == "complete" else dict.fromkeys(written)))


def stream_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drained(source(spark, sf_dir).groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")))


def tumbling_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = source(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "user_id").agg(F.count("*").alias("n"))
    return drained(w).select(F.col("window.start").cast("timestamp_ntz").alias("day"), "user_id", "n")


def sliding_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = source(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day", "6 hours")).agg(F.count("*").alias("n"))
    return drained(w).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


def session_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = source(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "1 hour"), "user_id").agg(F.count("*").alias("n"))
    return drained(w).groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


def dedup_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event twice, and once again."""
    twice = source(spark, sf_dir).withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return drained(twice.withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "append")


def stateful_edges(spark: SparkSession, sf_dir: str, stream: DataFrame | None = None) -> DataFrame:
    """From the user of an event to that of the next of its type. State is a user for each type, in a store that takes columns; a type's events of one batch are in one task, so a source bounds its files a batch."""

    # Local, so that workers get it with the plan, wherever the driver found this package.
    class LastUser(StatefulProcessor):
        """Remembers the last event of a type, and gives an edge from its user to the next."""

        def init(self, handle: StatefulProcessorHandle) -> None:
            self.last = handle.getValueState("last", "user_id long")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
            every = pd.concat(list(rows)).sort_values("event_id")
            users = every["user_id"].tolist()
            if self.last.exists():
                users.insert(0, self.last.get()[0])
            self.last.update((users[-1],))
            if len(users) > 1:
                yield pd.DataFrame({"event_type": [key[0]] * (len(users) - 1), "src": users[:-1], "dst": users[1:]})

        def close(self) -> None:
            pass

    rows = (source(spark, sf_dir) if stream is None else stream).select("event_id", "user_id", "event_type")
    edges = rows.groupBy("event_type").transformWithStateInPandas(LastUser(), outputStructType="event_type string, src long, dst long", outputMode="Append", timeMode="None")
    before = spark.conf.get(_STORE)
    spark.conf.set(_STORE, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        return drained(edges, "append")
    finally:
        spark.conf.set(_STORE, before)


def stream_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors and clicks of a user within an hour."""
    e = source(spark, sf_dir).where("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u"), F.col("ts").alias("t")).withWatermark("t", "2 hours")
    c = source(spark, sf_dir).where("event_type = 'click'").select("event_id", "user_id", "ts").withWatermark("ts", "2 hours")
    return drained(e.join(c, F.expr("u = user_id AND ts > t AND ts <= t + INTERVAL 1 HOUR")).select("error_id", F.col("event_id").alias("click_id")), "append")


def snapshot_runs(spark: SparkSession, sf_dir: str, program: Callable | None = None, stream: DataFrame | None = None) -> DataFrame:
    """The graph of steps from an event's user to the next event's, over all batches so far, with a program run on it at each batch; the last answer.

    Vertices are the users from the least to the greatest. Events are kept by batch, so one that is given again replaces
    itself, and steps across batches count, however late an event comes.
    """
    from ..functions.programs import min_label
    from ..plans.graph import Graph
    from ..plans.runner import run
    from ..sources.graphs import user_hops_edges

    folder = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    found: list[DataFrame] = []

    def close(batch: DataFrame, number: int) -> None:
        s = batch.sparkSession
        batch.select("event_id", "user_id").write.mode("overwrite").parquet(f"{folder}-events/events.parquet/batch={number}")
        low, high = s.read.parquet(f"{folder}-events/events.parquet").agg(F.min("user_id"), F.max("user_id")).first()
        if low is not None:
            g = Graph.from_edges(user_hops_edges(s, f"{folder}-events"), s.range(low, high + 1).select("id")).symmetric()
            found.append(run(g, (program or min_label)()).state)

    stream = source(spark, sf_dir) if stream is None else stream
    stream.writeStream.foreachBatch(close).option("checkpointLocation", folder).trigger(availableNow=True).start().awaitTermination()
    return found[-1] if found else spark.createDataFrame([], "id long, label long")


_DAY = "date_trunc('day', ts)"
QUERIES = {f.__name__: f for f in (stream_events, tumbling_users, sliding_users, session_users, dedup_events, stateful_edges, stream_interval, snapshot_runs)}
ORACLES = {
    "stream_events": "SELECT event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY event_type",
    "tumbling_users": f"SELECT {_DAY}::TIMESTAMP AS day, user_id, count(*) AS n FROM events GROUP BY 1, 2",
    "sliding_users": "SELECT time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01') - k * INTERVAL 6 HOUR AS start, count(*) AS n FROM events, range(4) t(k) GROUP BY 1",
    "session_users": "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 0 ELSE 1 END AS fresh FROM events) SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*) AS events FROM g GROUP BY user_id",
    "dedup_events": "SELECT event_id FROM events",
    "stateful_edges": "SELECT event_type, src, dst FROM (SELECT event_type, user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY event_id) AS dst FROM events) WHERE dst IS NOT NULL",
    "stream_interval": "SELECT a.event_id AS error_id, b.event_id AS click_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'error' AND b.event_type = 'click'",
    "snapshot_runs": "WITH RECURSIVE s AS (SELECT user_id AS src, lead(user_id) OVER (ORDER BY event_id) AS dst FROM events), e AS (SELECT src, dst FROM s WHERE dst IS NOT NULL AND src <> dst UNION SELECT dst, src FROM s WHERE dst IS NOT NULL AND src <> dst), v AS (SELECT range AS id FROM range((SELECT min(user_id) FROM events), (SELECT max(user_id) + 1 FROM events))), l(id, label) USING KEY (id) AS (SELECT id, id FROM v UNION SELECT e.dst, min(l.label) FROM l JOIN e ON l.id = e.src JOIN recurring.l r ON r.id = e.dst WHERE l.label < r.label GROUP BY e.dst) SELECT id, label FROM l",
}
