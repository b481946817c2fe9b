from __future__ import annotations

import time

from pyspark.sql import Window
from pyspark.sql import functions as F

from rulegrove.sources.tables import feed
from rulegrove.streaming import rules as R


def rules(spark):
    return spark.createDataFrame([(t, f"about {t}", 10.0, True) for t in ("click", "view", "purchase", "login", "search", "signup", "logout")], "event_type string, topic string, threshold double, enabled boolean")


def split_files(spark, folder, path):
    e = spark.read.parquet(f"{folder}/events.parquet")
    for k in range(3):
        e.where(F.floor(F.col("event_id") / 400) == k).coalesce(1).write.mode("append").parquet(str(path))


def rows_of(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_late_rows_are_dropped_and_counted(spark, folder, tmp_path):
    """Three files in sequence; a tenth of the third's events are far behind the watermark of an hour. Rows are judged by the watermark of the batch before, so the third batch is the first that can drop any."""
    e = spark.read.parquet(f"{folder}/events.parquet").orderBy("ts").limit(900).withColumn("n", F.row_number().over(Window.orderBy("ts", "event_id")) - 1)
    late = (F.col("n") >= 600) & (F.col("n") % 10 == 0)
    e = e.withColumn("ts", F.when(late, F.col("ts") - F.expr("interval 2000 days")).otherwise(F.col("ts"))).cache()
    for k in range(3):
        e.where(F.floor(F.col("n") / 300) == k).drop("n").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        time.sleep(1.1)  # files are taken in the order of their times
    stream = R.tumbling(R.event_stream(spark, str(tmp_path / "in"), late="1 hour").withColumn("topic", F.lit("all")))
    q = stream.writeStream.format("memory").queryName("late").outputMode("update").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    q.awaitTermination()
    dropped = sum(op["numRowsDroppedByWatermark"] for p in q.recentProgress for op in p["stateOperators"])
    kept = spark.table("late").groupBy("start").agg(F.max("n").alias("n")).agg(F.sum("n")).first()[0]
    n_late = e.where(late).count()
    # partial aggregation comes first, so what is dropped is counted by window and partition
    assert (n_late, kept) == (30, 870) and 0 < dropped <= n_late, (n_late, kept, dropped)


def test_rules_are_read_again_for_each_batch(spark, folder, tmp_path):
    split_files(spark, folder, tmp_path / "in")
    versions = [rules(spark), R.scale_down(rules(spark), "about click", 1000.0), rules(spark).withColumn("enabled", F.lit(False))]
    where = str(tmp_path / "rules")
    versions[0].write.parquet(where)
    seen = []

    def each(df):
        got = R.classify(df, spark.read.parquet(where))
        seen.append(len(seen))
        return got

    stream = R.event_stream(spark, str(tmp_path / "in"))

    def put(df, epoch):
        each(df).write.mode("overwrite").parquet(f"{tmp_path}/out/batch={epoch}")
        if epoch + 1 < len(versions):
            versions[epoch + 1].write.mode("overwrite").parquet(where)

    stream.writeStream.foreachBatch(put).option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start().awaitTermination()
    out = spark.read.parquet(f"{tmp_path}/out")
    topics = {k: {r["topic"] for r in out.where(F.col("batch") == k).select("topic").distinct().collect()} for k in range(3)}
    assert "about click" in topics[0] and topics[1] and "about click" not in topics[1] and topics[2] == set()
    # the same through the operator, with rules that stay
    versions[0].write.mode("overwrite").parquet(where)
    R.classify_reloading(stream, where, str(tmp_path / "out2"), str(tmp_path / "ck2"))
    assert rows_of(spark.read.parquet(str(tmp_path / "out2")).drop("batch")) == rows_of(R.classify(feed(spark, folder), rules(spark)))


def test_results_by_batch_and_type(spark, tmp_path):
    rows = spark.createDataFrame([(1, 0, "ring"), (2, 0, "rod"), (3, 1, "ring")], "item_id long, batch int, type string")
    path = str(tmp_path / "out")
    R.write_by_type(rows, path)
    R.write_by_type(rows.where("batch = 1").withColumn("item_id", F.lit(9).cast("long")), path)
    assert sorted((r["item_id"], r["batch"], r["type"]) for r in spark.read.parquet(path).collect()) == [(1, 0, "ring"), (2, 0, "rod"), (9, 1, "ring")]


def test_stream_equals_batch(spark, folder, tmp_path):
    split_files(spark, folder, tmp_path / "in")
    stream = R.tumbling(R.classify(R.event_stream(spark, str(tmp_path / "in"), late="40 days"), rules(spark)))
    got = {tuple(r) for r in R.run_to_end(stream, "tumbling", str(tmp_path / "ck"), "complete").collect()}
    want = {tuple(r) for r in R.tumbling(R.classify(feed(spark, folder), rules(spark))).collect()}
    assert got == want


def test_impact_is_told_once(spark, folder, tmp_path):
    split_files(spark, folder, tmp_path / "in")
    stream = R.impact(R.classify(R.event_stream(spark, str(tmp_path / "in")), rules(spark)), 30)
    rows = R.run_to_end(stream, "impact", str(tmp_path / "ck")).collect()
    n = {r["topic"]: r["n"] for r in R.classify(feed(spark, folder), rules(spark)).groupBy("topic").agg(F.count("*").alias("n")).collect()}
    assert sorted(r["topic"] for r in rows) == sorted(t for t, x in n.items() if x >= 30) and all(r["total"] >= 30 for r in rows)


def test_batches_are_written_once(spark, folder, tmp_path):
    split_files(spark, folder, tmp_path / "in")
    stream = R.event_stream(spark, str(tmp_path / "in"))
    R.write_batches(stream, str(tmp_path / "out"), str(tmp_path / "ck"), lambda df: R.classify(df, rules(spark)))
    assert spark.read.parquet(str(tmp_path / "out")).count() == R.classify(feed(spark, folder), rules(spark)).count()
