"""Rules on event streams: each step is a function of a DataFrame with ts (timestamp), so batch and stream share it."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulegrove.operators.rules import small

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 1, late: str = "1 hour") -> DataFrame:
    """Events of a folder of Parquet files, as they come, with a watermark."""
    rows = spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return prepared(rows).withWatermark("ts", late)


def prepared(rows: DataFrame) -> DataFrame:
    return rows.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", "value", F.get_json_object("props", "$.k").cast("int").alias("k"))


def classify(events: DataFrame, rules: DataFrame) -> DataFrame:
    """(event_id, ts, topic, score) of events whose value reaches their type's threshold; rules (event_type, topic, threshold, enabled) are few and travel."""
    return events.join(small(rules.where("enabled")), "event_type").where("value >= threshold").select("event_id", "ts", "user_id", "topic", F.round(F.col("value") - F.col("threshold"), 6).alias("score"))


def scale_down(rules: DataFrame, topic: str, factor: float) -> DataFrame:
    """A higher threshold for one topic: fewer events are taken to belong to it."""
    return rules.withColumn("threshold", F.when(F.col("topic") == topic, F.round(F.col("threshold") * factor, 6)).otherwise(F.col("threshold")))


def tumbling(hits: DataFrame, width: str = "1 day") -> DataFrame:
    return hits.groupBy(F.window("ts", width).alias("w"), "topic").agg(F.count("*").alias("n")).select(F.col("w.start").cast("string").alias("start"), "topic", "n")


def sliding(hits: DataFrame, width: str = "6 hours", step: str = "1 hour") -> DataFrame:
    return hits.groupBy(F.window("ts", width, step).alias("w"), "topic").agg(F.count("*").alias("n")).select(F.col("w.start").cast("string").alias("start"), "topic", "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return events.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("string").alias("start"), "n")


def monitor(verdicts: DataFrame, width: str = "1 day", floor: float = 0.92) -> DataFrame:
    """Precision of verdicts (ts, ok) per window, and whether it is under the floor."""
    g = verdicts.groupBy(F.window("ts", width).alias("w")).agg(F.count("*").alias("n"), F.count_if("ok").alias("k"))
    return g.select(F.col("w.start").cast("string").alias("start"), "n", F.round(F.col("k") / F.col("n"), 6).alias("precision"), (F.round(F.col("k") / F.col("n"), 6) < floor).alias("alarm"))


def deduplicated(events: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Each delivery once: within the watermark on a stream, overall on a batch."""
    return events.dropDuplicatesWithinWatermark(list(keys)) if events.isStreaming else events.dropDuplicates(list(keys))


def judged(predictions: DataFrame, verdicts: DataFrame, within: str = "1 hour") -> DataFrame:
    """Predictions beside verdicts (event_id, judged_at, ok) that come within a time: an interval join, of two streams or two tables."""
    return predictions.join(verdicts.withColumnRenamed("event_id", "of"), F.expr(f"event_id = of and judged_at >= ts and judged_at <= ts + interval {within}")).select("event_id", "topic", "ok")


def impact(hits: DataFrame, threshold: int) -> DataFrame:
    """(topic, total) once for each topic, when its hits reach the threshold; keeps one count a topic."""

    def update(key, frames, state):
        total, told = state.get if state.exists else (0, False)
        total += sum(map(len, frames))
        now = not told and total >= threshold
        state.update((total, told or now))
        if now:
            yield pd.DataFrame({"topic": [key[0]], "total": [total]})

    return hits.groupBy("topic").applyInPandasWithState(update, "topic string, total long", "total long, told boolean", "append", "NoTimeout")


def run_to_end(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """All that a stream gives for what is there now, as a table in memory; for tests and small results."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def run_to_folder(stream: DataFrame, folder: str, mode: str = "append") -> DataFrame:
    """The same through files: each micro-batch writes a folder of its own; of a complete result the last one holds."""
    last = []

    def put(df: DataFrame, epoch: int) -> None:
        df.write.mode("overwrite").parquet(f"{folder}/out/batch={epoch}")
        last.append(epoch)

    stream.writeStream.foreachBatch(put).outputMode(mode).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()
    read = stream.sparkSession.read.schema(stream.schema)
    if not last:
        return stream.sparkSession.createDataFrame([], stream.schema)
    return read.parquet(*[f"{folder}/out/batch={k}" for k in (last if mode == "append" else last[-1:])])


def write_batches(stream: DataFrame, path: str, checkpoint: str, each: Callable[[DataFrame], DataFrame]) -> None:
    """Every micro-batch through `each` to a folder of its own, so a batch that runs again replaces what it wrote."""

    def put(df: DataFrame, epoch: int) -> None:
        each(df).write.mode("overwrite").parquet(f"{path}/batch={epoch}")

    stream.writeStream.foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def classify_reloading(stream: DataFrame, rules_path: str, path: str, checkpoint: str) -> None:
    """Classifies each micro-batch with the rules that stand in `rules_path` when it starts, so a topic scaled down is so from the next batch on."""
    spark = stream.sparkSession
    write_batches(stream, path, checkpoint, lambda df: classify(df, spark.read.parquet(rules_path)))


def write_by_type(results: DataFrame, path: str) -> None:
    """Results with `batch` and `type` as folders; a batch written again replaces its own folders only."""
    results.write.partitionBy("batch", "type").mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(path)
