"""Registered streaming queries: the event table as a stream, run to its end.

Results of windows and boxes still open when the input ends stay in state, as in any append-mode query.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from seqwave.functions.alphabet import EVENTS
from seqwave.plans.registry import query
from seqwave.plans.settling import shared_folder
from seqwave.streaming import streams


def folder(spark: SparkSession) -> str:
    """A fresh checkpoint folder in the cluster's shared place."""
    return f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    # the file source wants a folder; the table is one file (or a folder of its own) beside the others
    return spark.readStream.schema(streams.EVENT).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def _run(build):
    """Append mode: rows go to files in the shared place, as there may be about as many as events."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return streams.once_to_files(build(events(spark, sf_dir)), f"{folder(spark)}-rows", folder(spark))

    return run


_COUNTED = """WITH e AS (SELECT *, time_bucket(INTERVAL '1 hour', ts) AS start FROM events)
SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM e GROUP BY start, event_type"""


@query("stream_tumbling_counts", _COUNTED)
def stream_tumbling_counts(spark, d):
    """Complete mode: every window, open ones too."""
    e = events(spark, d)
    made = streams.once(streams.counts(e).selectExpr("date_format(start, 'yyyy-MM-dd HH:mm:ss') AS start", "event_type", "n"), f"tumbling_{uuid.uuid4().hex[:8]}", folder(spark), "complete")
    return made


#: Append mode gives the windows that the watermark (ten minutes behind the last event) has passed.
_MARK = "(SELECT max(ts) - INTERVAL '10 minutes' FROM events)"
query("stream_sliding_counts", f"""WITH e AS (SELECT event_type, unnest([time_bucket(INTERVAL '1 hour', ts), time_bucket(INTERVAL '1 hour', ts) - INTERVAL '1 hour']) AS start FROM events)
SELECT strftime(start, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM e WHERE start + INTERVAL '2 hours' <= {_MARK} GROUP BY start, event_type""")(
    _run(lambda e: streams.counts(e, "2 hours", "1 hour").selectExpr("date_format(start, 'yyyy-MM-dd HH:mm:ss') AS start", "event_type", "n"))
)
query("stream_sessions", f"""WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w <= INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
h AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g)
SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM h GROUP BY user_id, s HAVING max(ts) + INTERVAL '30 minutes' <= {_MARK}""")(
    _run(lambda e: streams.sessions(e).selectExpr("date_format(start, 'yyyy-MM-dd HH:mm:ss') AS start", "user_id", "n"))
)
query("stream_distinct", "SELECT count(*) AS n FROM events")(lambda spark, d: _run(streams.distinct_events)(spark, d).groupBy().count().withColumnRenamed("count", "n"))
query("stream_boxes")(_run(lambda e: streams.box_stream(e, EVENTS, 16, 8)))
query("stream_standing_query")(_run(lambda e: streams.standing_query(e, "cepsvcepsvceps", 6)))
