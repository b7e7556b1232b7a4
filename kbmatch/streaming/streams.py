"""Streaming forms: windows, deduplication, joins, state, late rows, feedback. Every stream drains what is there and writes Parquet."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import baselines, learn
from ..plans import fixtures as fx
from ..plans.methods import labelled_titles
from ..plans.registry import query
from ..sources.sinks import scratch_folder


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream with a watermark of one day; a pattern as the path suits a file and a folder."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).parquet(f"{sf_dir}/event[s].parquet").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day")


def drain(frame: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is available. Appended rows go to a table; complete results replace it batch by batch."""
    spark = frame.sparkSession
    path = scratch_folder(spark, name)
    writer = frame.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}/state").outputMode(mode)
    if mode == "append":
        writer = writer.format("parquet").option("path", f"{path}/out")
    else:
        writer = writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{path}/out"))
    started = writer.start()
    started.awaitTermination()
    return spark.read.schema(frame.schema).parquet(f"{path}/out")


@query("SELECT user_id AS machine_id, ts, event_type AS param, CAST(value AS DOUBLE) AS value FROM events WHERE value > 100")
def stream_settings(spark, d):
    """The stream of settings, projected and filtered."""
    return drain(events(spark, d).where("value > 100").select(F.col("user_id").alias("machine_id"), F.col("ts").cast("timestamp_ntz").alias("ts"), F.col("event_type").alias("param"), "value"), "settings")


def _windows(spark, d, window, name: str) -> DataFrame:
    counted = events(spark, d).groupBy(window.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return drain(counted.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n", "total"), name, "complete")


@query("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def stream_tumbling(spark, d):
    return _windows(spark, d, F.window("ts", "1 hour"), "tumbling")


@query("SELECT start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) - to_minutes(30 * unnest([0, 1])) AS start, event_type, value FROM events) e GROUP BY ALL")
def stream_sliding(spark, d):
    return _windows(spark, d, F.window("ts", "1 hour", "30 minutes"), "sliding")


@query("""SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session
  FROM (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 1 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS fresh FROM events) a) b GROUP BY user_id, session""")
def stream_session(spark, d):
    """Sessions of a user with gaps under an hour; tests hold them against the batch form."""
    counted = events(spark, d).groupBy(F.session_window("ts", "1 hour").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(counted.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "user_id", "n"), "session", "complete")


@query("SELECT user_id, event_type, count(*) AS n FROM (SELECT DISTINCT user_id, event_type, ts FROM events) e GROUP BY ALL")
def stream_dedupe(spark, d):
    """Repeated uploads once each."""
    return drain(events(spark, d).dropDuplicatesWithinWatermark(["user_id", "event_type", "ts"]).select("user_id", "event_type"), "dedupe").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_id, CAST(p_partkey AS BIGINT) AS rule_id FROM events JOIN part ON user_id = p_partkey AND value > p_size * 9")
def stream_match(spark, d):
    """All rules (static) against the stream, by a key and a comparison; Spark chooses the join by the rules' size."""
    rules = spark.read.parquet(f"{d}/part.parquet").select(F.col("p_partkey").alias("rule_id"), (F.col("p_size") * 9).alias("limit"))
    stream = events(spark, d)
    return drain(stream.join(rules, (F.col("user_id") == F.col("rule_id")) & (F.col("value") > F.col("limit"))).select("event_id", "rule_id"), "match")


@query("SELECT a.event_id AS change_id, b.event_id AS error_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'error' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def stream_change_error(spark, d):
    """A change followed by an error within the hour: two streams, bounded state."""
    a = events(spark, d).where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("ts").alias("t"), F.col("event_id").alias("change_id"))
    b = events(spark, d).where("event_type = 'error'").select("user_id", "ts", F.col("event_id").alias("error_id"))
    near = (F.col("u") == F.col("user_id")) & (F.col("ts") >= F.col("t")) & (F.col("ts") <= F.col("t") + F.expr("INTERVAL 1 HOUR"))
    return drain(a.join(b, near).select("change_id", "error_id"), "change")


def _latest(key: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    """The newest value of a machine's setting; a row comes out whenever it changes."""
    at, value = state.get if state.exists else (None, None)
    for part in parts:
        for row in part.sort_values(["micros", "value"]).itertuples():
            if at is None or (row.micros, row.value) >= (at, value):
                at, value = row.micros, row.value
    state.update((at, value))
    yield pd.DataFrame({"user_id": [key[0]], "event_type": [key[1]], "micros": [at], "value": [value]})


@query("SELECT user_id, event_type, max(value) AS value FROM (SELECT *, max(ts) OVER (PARTITION BY user_id, event_type) AS newest FROM events) e WHERE ts = newest GROUP BY ALL")
def stream_latest(spark, d):
    """Latest setting of every machine, in state; emitted rows are reduced to the last one."""
    stream = events(spark, d).select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("micros"), "value")
    rows = "user_id long, event_type string, micros long, value double"
    state = stream.groupBy("user_id", "event_type").applyInPandasWithState(_latest, rows, "micros long, value double", "append", "NoTimeout")
    return drain(state, "latest").groupBy("user_id", "event_type").agg(F.max_by("value", F.struct("micros", "value")).alias("value"))


@query()
def stream_late(spark, d):
    """Rows that come after the watermark: every 50th row two days late, in a file of its own at the end."""
    source, path = spark.read.parquet(f"{d}/events.parquet"), scratch_folder(spark, "late")
    on_time = source.where("event_id % 50 <> 0").coalesce(1)
    on_time.where("ts < timestamp '2024-01-20'").write.parquet(f"{path}/in/a")
    on_time.where("ts >= timestamp '2024-01-20'").write.parquet(f"{path}/in/b")
    stream = spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(f"{path}/in/*").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day")
    counted = stream.groupBy(F.window("ts", "1 hour")).count()
    for _ in range(2):
        started = counted.writeStream.outputMode("append").format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start()
        started.awaitTermination()
        if _ == 0:
            source.where("event_id % 50 = 0 AND ts < timestamp '2024-01-20'").coalesce(1).write.parquet(f"{path}/in/c")
    dropped = sum(o.get("numRowsDroppedByWatermark", 0) for p in started.recentProgress for o in p.get("stateOperators", []))
    expected = source.where("event_id % 50 = 0 AND ts < timestamp '2024-01-20'").count()
    return spark.createDataFrame([(int(dropped), int(expected))], "dropped long, late long")


def apply_feedback(labels: DataFrame, model: learn.SgdClassifier, name: str = "feedback") -> learn.SgdClassifier:
    """Labels as they come; every micro-batch is small and updates the model one label at a time."""
    path = scratch_folder(labels.sparkSession, name)

    def learn_batch(batch: DataFrame, _: int) -> None:
        model.partial_fit([(r.idx, r.label) for r in batch.orderBy("doc_id").toLocalIterator()])

    labels.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}/state").foreachBatch(learn_batch).start().awaitTermination()
    return model


@query()
def stream_feedback(spark, d):
    """F of a model that learned from a stream of labels, and of one fitted in a batch."""
    rows, path = labelled_titles(spark, d).select("doc_id", "label", "idx", "fold"), scratch_folder(spark, "labels")
    rows.where("fold < 8").repartition(4, "fold").write.parquet(f"{path}/in")
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    streamed = apply_feedback(stream, learn.SgdClassifier())
    batch = learn.SgdClassifier().fit([(r.idx, r.label) for r in rows.where("fold < 8").orderBy("doc_id").collect()])
    test = rows.where("fold >= 8").collect()
    out = []
    for name, model in (("stream", streamed), ("batch", batch)):
        got = [(model.predict(r.idx), r.label) for r in test]
        tp = got.count((1, 1))
        out.append((name, 2 * tp / max(1, 2 * tp + got.count((1, 0)) + got.count((0, 1)))))
    return spark.createDataFrame(out, "mode string, f double")


def settings_matches(settings: DataFrame, match_batch: Callable[[DataFrame], DataFrame], name: str = "diagnose") -> DataFrame:
    """Every micro-batch of settings through a batch plan, such as diagnose, whose ranking a stream can't do."""
    path = scratch_folder(settings.sparkSession, name)
    run = lambda batch, i: match_batch(batch).write.mode("overwrite").parquet(f"{path}/out/batch={i}")
    settings.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}/state").foreachBatch(run).start().awaitTermination()
    return settings.sparkSession.read.parquet(f"{path}/out").drop("batch")


@query(f"SELECT snapshot_id, line_no, rule_id FROM ({fx.TRUTH}) t")
def w15_snapshot_stream(spark, d):
    """Settings replayed as a stream against the rules, batch by batch."""
    settings, path = fx.settings(spark, d), scratch_folder(spark, "w15")
    settings.repartition(2).write.parquet(f"{path}/in")
    stream = spark.readStream.schema(settings.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in")
    rules = fx.rules(spark, d)
    return settings_matches(stream, lambda batch: baselines.rule_engine(batch, rules).select("snapshot_id", "line_no", "rule_id"))
