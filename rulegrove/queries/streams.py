"""The event steps run as streams over the same events as their batch twins, with the twins' SQL; results go through files in the shared folder."""

from __future__ import annotations

from pyspark.sql import functions as F

from rulegrove.queries.systems import topics
from rulegrove.registry import ORACLES, query
from rulegrove.sources.storage import shared_folder
from rulegrove.streaming import rules as R

#: As long as the given events last, so that none is late here; lateness has tests of its own.
LATE = "400 days"


def events(s, d):
    return R.prepared(s.readStream.schema(R.EVENT_SCHEMA).parquet(f"{d}/events*.parquet")).withWatermark("ts", LATE)


def hits(s, d):
    return R.classify(events(s, d), topics(s, d))


def verdicts(s, d):
    """A second stream: who judged which event, and when."""
    at = F.col("ts") + F.expr("make_dt_interval(0, cast(event_id % 4 = 0 as int) * 2, 10)")
    plain = R.prepared(s.readStream.schema(R.EVENT_SCHEMA).parquet(f"{d}/events*.parquet"))
    return plain.select("event_id", at.alias("judged_at"), (F.col("event_id") % 13 != 0).alias("ok")).withWatermark("judged_at", LATE)


def run(s, stream, mode="append"):
    return R.run_to_folder(stream, shared_folder(s), mode)


query("stream_run_classify", ORACLES["stream_classify"])(lambda s, d: run(s, hits(s, d).select("event_id", "topic", "score")))
query("stream_run_tumbling", ORACLES["stream_tumbling"])(lambda s, d: run(s, R.tumbling(hits(s, d)), "complete"))
query("stream_run_sliding", ORACLES["stream_sliding"])(lambda s, d: run(s, R.sliding(hits(s, d)), "complete"))
query("stream_run_session", ORACLES["stream_session"])(lambda s, d: run(s, R.sessions(events(s, d)), "complete"))
query("stream_run_monitor", ORACLES["stream_monitor"])(lambda s, d: run(s, R.monitor(events(s, d).withColumn("ok", F.col("event_id") % 13 != 0)), "complete"))
query("stream_run_dedup", ORACLES["stream_dedup"])(lambda s, d: run(s, R.deduplicated(events(s, d).union(events(s, d).where("event_id % 3 = 0")), ["event_id"]).select("event_id", "user_id")))
query("stream_run_join", ORACLES["stream_join"])(lambda s, d: run(s, R.judged(hits(s, d), verdicts(s, d))))


#: Hits from which on a topic is told, and what the SQL must give: every topic that reaches it.
REACHED = 12
HITS_SQL = ORACLES["stream_classify"].partition(" select event_id, topic, score")[0]


@query("stream_impact", f"{HITS_SQL} select topic, true as impactful from hits group by 1 having count(*) >= {REACHED}")
def stream_impact(s, d):
    """Topics whose hits reach REACHED, each told once."""
    found = run(s, R.impact(hits(s, d), REACHED))
    return found.groupBy("topic").agg((F.count("*") == 1).alias("impactful"))
