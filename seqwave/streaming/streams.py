"""Structured Streaming around arriving events: counts of time windows, a stateful indexer, alerts.

The file source reads a folder of event files; ``once`` runs a query to the end of what is there
(``availableNow``), which tests and backfills use.
"""

from __future__ import annotations

import os
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from seqwave.functions.alphabet import Alphabet
from seqwave.functions.editing import _peq

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENT).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "*.parquet").parquet(path)


def once(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run to the end of the input into a memory table (small results)."""
    stream.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.table(name)


def once_to_files(stream: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """Run to the end of the input into Parquet files and read those back: results of any size never pass the driver.

    The folder gets an empty table first, so that a stream without any batch can be read too; the sink's own list of files
    leaves that out again.
    """
    spark = stream.sparkSession
    spark.createDataFrame([], stream.schema).write.parquet(path)
    to_parquet(stream, path, checkpoint).awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def to_parquet(stream: DataFrame, path: str, checkpoint: str):
    """Append-only Parquet sink; restarts go on where the checkpoint says."""
    return stream.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def idempotent(stream: DataFrame, path: str, checkpoint: str):
    """``foreachBatch`` sink: each batch has its own folder, so a batch written twice is there once."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(os.path.join(path, f"batch={number}"))

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def counts(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Letter counts of tumbling or sliding time windows: the count vector of a stretch of time."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(span.alias("span"), "event_type").agg(F.count("*").alias("n")).select(F.col("span.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("span"), "user_id").agg(F.count("*").alias("n")).select(F.col("span.start").alias("start"), "user_id", "n")


def distinct_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def box_stream(events: DataFrame, alphabet: Alphabet, w: int, capacity: int, late: str = "10 minutes") -> DataFrame:
    """Closed boxes of each user's event string, as events arrive.

    State of a user: letters seen (position), the last ``w - 1`` letters, the open box, and events not
    yet behind the watermark, kept in order.  A box comes out when ``capacity`` windows have passed; the
    open box stays in state.
    """
    letters = alphabet.letters
    cols = [f"a_{s}_{i}" for s in ("lo", "hi") for i in range(len(letters))]

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        position, tail, box_no, low, high, seen, waiting = state.get if state.exists else (0, "", 0, None, None, 0, [])
        waiting = [tuple(x) for x in waiting]
        for pdf in pdfs:
            waiting += [(int(t.timestamp() * 1e6), int(e), c) for t, e, c in zip(pdf["ts"], pdf["event_id"], pdf["letter"], strict=True)]
        waiting.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        ready, waiting = [x for x in waiting if x[0] <= mark], [x for x in waiting if x[0] > mark]
        out = []
        low, high = list(low) if low else None, list(high) if high else None
        for _, _, c in ready:
            position, text = position + 1, tail + c
            if len(text) >= w:
                text = text[-w:]
                v = [text.count(x) for x in letters]
                low, high = (v, v) if low is None else ([min(a, b) for a, b in zip(low, v, strict=True)], [max(a, b) for a, b in zip(high, v, strict=True)])
                seen += 1
                if seen == capacity:
                    out.append((key[0], box_no, box_no * capacity, *low, *high))
                    box_no, low, high, seen = box_no + 1, None, None, 0
            tail = text[-(w - 1) :]
        state.update((position, tail, box_no, low, high, seen, [list(x) for x in waiting]))
        if waiting:
            state.setTimeoutTimestamp(max(waiting[0][0] // 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["user_id", "box_no", "start_lo", *cols])

    keyed = events.withWatermark("ts", late).select("user_id", "event_id", "ts", F.substring("event_type", 1, 1).alias("letter"))
    made = "user_id long, box_no long, start_lo long, " + ", ".join(f"{c} int" for c in cols)
    kept = "position long, tail string, box_no long, low array<int>, high array<int>, seen int, waiting array<struct<t:long,e:long,c:string>>"
    return keyed.groupBy("user_id").applyInPandasWithState(step, made, kept, "append", GroupStateTimeout.EventTimeTimeout)


def standing_query(events: DataFrame, q: str, radius: int, late: str = "10 minutes") -> DataFrame:
    """Ends of answers to a standing range query in each user's event string: one DP column is the state.

    The column is kept as the two bit vectors of the bit-parallel algorithm (hex, any length).
    """
    peq, m = _peq(q), len(q)
    full, top = (1 << m) - 1, 1 << (m - 1)

    def step(key: tuple, pdfs: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        position, up, down, score, waiting = state.get if state.exists else (0, format(full, "x"), "0", m, [])
        up, down = int(up, 16), int(down, 16)
        waiting = [tuple(x) for x in waiting]
        for pdf in pdfs:
            waiting += [(int(t.timestamp() * 1e6), int(e), c) for t, e, c in zip(pdf["ts"], pdf["event_id"], pdf["letter"], strict=True)]
        waiting.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        out = []
        for _, event_id, c in [x for x in waiting if x[0] <= mark]:
            position += 1
            eq = peq.get(c, 0)
            d0 = (((eq & up) + up) ^ up) | eq | down
            hp, hn = down | ~(d0 | up) & full, up & d0
            score += bool(hp & top) - bool(hn & top)
            hp <<= 1
            up, down = (hn << 1 | ~(d0 | hp)) & full, hp & d0 & full
            if score <= radius:
                out.append((key[0], position, event_id, score))
        waiting = [list(x) for x in waiting if x[0] > mark]
        state.update((position, format(up, "x"), format(down, "x"), score, waiting))
        if waiting:
            state.setTimeoutTimestamp(max(waiting[0][0] // 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["user_id", "end_pos", "event_id", "distance"])

    keyed = events.withWatermark("ts", late).select("user_id", "event_id", "ts", F.substring("event_type", 1, 1).alias("letter"))
    kept = "position long, up string, down string, score int, waiting array<struct<t:long,e:long,c:string>>"
    return keyed.groupBy("user_id").applyInPandasWithState(step, "user_id long, end_pos long, event_id long, distance int", kept, "append", GroupStateTimeout.EventTimeTimeout)


def alerts(boxes: DataFrame, pieces: DataFrame, alphabet: Alphabet) -> DataFrame:
    """Stream-static join: closed boxes within the radius of standing pieces (u array<int>, radius)."""
    n = len(alphabet)
    over = sum((F.greatest(F.lit(0), F.col("u")[i] - F.col(f"a_hi_{i}")) for i in range(n)), F.lit(0))
    under = sum((F.greatest(F.lit(0), F.col(f"a_lo_{i}") - F.col("u")[i]) for i in range(n)), F.lit(0))
    return boxes.join(F.broadcast(pieces), F.greatest(over, under) <= F.col("radius")).select("piece_id", "user_id", "box_no", F.greatest(over, under).alias("fd"))
