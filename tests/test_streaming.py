"""Streams against batch results."""

import datetime as dt
import random

from pyspark.sql import functions as F

from seqwave.functions.alphabet import EVENTS
from seqwave.functions.editing import myers
from seqwave.sources.files import nucleotide_text, read_queries
from seqwave.streaming import streams


def events(spark, path, n=400, files=4):
    r = random.Random(5)
    t0 = dt.datetime(2024, 1, 1)
    rows = [(i, t0 + dt.timedelta(minutes=i), r.randint(1, 2), r.choice(["click", "error", "purchase", "signup", "view"]), 1.0, "{}") for i in range(n)]
    size = n // files
    for k in range(files):
        part = rows[k * size : (k + 1) * size]
        r.shuffle(part)
        spark.createDataFrame(part, streams.EVENT).coalesce(1).write.parquet(f"{path}/in/f{k}")
    # one far event moves the watermark past the others
    last = [(n, t0 + dt.timedelta(days=30), 1, "click", 1.0, "{}"), (n + 1, t0 + dt.timedelta(days=60), 1, "click", 1.0, "{}")]
    for k, x in enumerate(last):
        spark.createDataFrame([x], streams.EVENT).coalesce(1).write.parquet(f"{path}/in/g{k}")
    return rows


def text_of(rows, user):
    return "".join(r[3][0] for r in rows if r[2] == user), [r[0] for r in rows if r[2] == user]


def test_streams_equal_batches(spark, tmp_path):
    rows = events(spark, tmp_path)
    source = lambda: streams.event_stream(spark, f"{tmp_path}/in/*")
    got = streams.once(streams.box_stream(source(), EVENTS, 8, 4), "boxes_t", f"{tmp_path}/c1").collect()
    for user in (1, 2):
        text, _ = text_of(rows, user)
        letters = EVENTS.letters
        want = {}
        for b in range((len(text) - 7) // 4):
            v = [[text[s : s + 8].count(c) for c in letters] for s in range(4 * b, 4 * b + 4)]
            want[b] = [min(x[i] for x in v) for i in range(5)] + [max(x[i] for x in v) for i in range(5)]
        mine = {r["box_no"]: [r[f"a_lo_{i}"] for i in range(5)] + [r[f"a_hi_{i}"] for i in range(5)] for r in got if r["user_id"] == user}
        assert mine.keys() >= want.keys() and all(mine[b] == want[b] for b in want)
    got = streams.once(streams.standing_query(source(), "cepsv", 2), "standing_t", f"{tmp_path}/c2").collect()
    for user in (1, 2):
        text, ids = text_of(rows, user)
        want = {(e, d) for e, d in enumerate(myers("cepsv", text, free_start=True)) if e and d <= 2}
        assert {(r["end_pos"], r["distance"]) for r in got if r["user_id"] == user and r["event_id"] in ids} == want
    got = streams.once(streams.counts(source()), "counts_t", f"{tmp_path}/c3").where("start < '2024-01-20'")
    assert got.agg(F.sum("n")).first()[0] == len(rows)
    pieces = spark.createDataFrame([("p", [2, 2, 2, 1, 1], 8)], "piece_id string, u array<int>, radius int")
    assert streams.alerts(spark.table("boxes_t"), pieces, EVENTS).count() == spark.table("boxes_t").count()
    # a piece that keeps some boxes and drops others: by hand
    boxes = [r.asDict() for r in spark.table("boxes_t").collect()]
    n = len(EVENTS)

    def far(b, u):
        over = sum(max(0, u[i] - b[f"a_hi_{i}"]) for i in range(n))
        return max(over, sum(max(0, b[f"a_lo_{i}"] - u[i]) for i in range(n)))

    u = [boxes[0][f"a_lo_{i}"] for i in range(n)]
    u[0] += 1
    bounds = sorted(far(b, u) for b in boxes)
    radius = bounds[len(bounds) // 2]
    few = spark.createDataFrame([("half", u, radius)], "piece_id string, u array<int>, radius int")
    got = streams.alerts(spark.table("boxes_t"), few, EVENTS).select("user_id", "box_no", "fd").collect()
    want = [(b["user_id"], b["box_no"], far(b, u)) for b in boxes if far(b, u) <= radius]
    assert sorted(map(tuple, got)) == sorted(want) and want


def test_sinks(spark, tmp_path):
    rows = events(spark, tmp_path, 40, 2)
    s = streams.event_stream(spark, f"{tmp_path}/in/*")
    streams.to_parquet(streams.distinct_events(s), f"{tmp_path}/out", f"{tmp_path}/c1").awaitTermination()
    streams.idempotent(s, f"{tmp_path}/out2", f"{tmp_path}/c2").awaitTermination()
    assert spark.read.parquet(f"{tmp_path}/out").count() == spark.read.parquet(f"{tmp_path}/out2").count() == len(rows) + 2


def test_files(spark, tmp_path):
    (tmp_path / "a.fa").write_text(">chr1 first\nACGT\nacgtn\n>chr2\nGG\nTT\n")
    assert sorted(map(tuple, nucleotide_text(spark, str(tmp_path / "a.fa")).collect())) == [("chr1", "ACGTACGTN"), ("chr2", "GGTT")]
    (tmp_path / "q.csv").write_text("query_id,q,radius,k\na,ACGT,1,\n")
    (tmp_path / "q.json").write_text('{"query_id": "a", "q": "ACGT", "k": 3}\n')
    (tmp_path / "q.txt").write_text("ACGT\n\nGG\n")
    assert read_queries(spark, str(tmp_path / "q.csv"), "csv").first()["radius"] == 1
    assert read_queries(spark, str(tmp_path / "q.json"), "json").first()["k"] == 3
    assert read_queries(spark, str(tmp_path / "q.txt"), "text").count() == 2


def test_long_results_go_to_files(spark, tmp_path):
    """Append-mode results are read back from files, also those of a stream without any batch."""
    events(spark, tmp_path)
    seen = streams.once_to_files(streams.distinct_events(streams.event_stream(spark, f"{tmp_path}/in/*")), f"{tmp_path}/rows", f"{tmp_path}/c")
    assert seen.inputFiles() and seen.count() == seen.select("event_id").distinct().count() == 402
    spark.createDataFrame([], streams.EVENT).limit(0).write.parquet(f"{tmp_path}/none/x")
    none = spark.readStream.schema(streams.EVENT).option("pathGlobFilter", "*.nothing").parquet(f"{tmp_path}/none/x")
    assert streams.once_to_files(streams.sessions(none), f"{tmp_path}/rows2", f"{tmp_path}/c2").collect() == []


def test_registered_streams_leave_no_table_in_the_driver(spark, monkeypatch):
    from seqwave.plans.registry import QUERIES
    from seqwave.streaming import registered  # noqa: F401  (registers the queries)

    def refused(*_):
        raise AssertionError("a memory table")

    monkeypatch.setattr(streams, "once", refused)
    n = spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    assert QUERIES["stream_distinct"](spark, "/root/testdata/sf0.001").first()["n"] == n
