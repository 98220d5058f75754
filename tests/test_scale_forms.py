"""Queries in the form that holds for long inputs: same rows, nothing whole in a row, a task or the driver."""

import os

import pytest

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


def test_windows_of_the_event_log_are_cut_from_chunks(spark, monkeypatch):
    from seqwave.functions.alphabet import EVENTS
    from seqwave.operators.index import chunk_windows, slide, windows
    from seqwave.plans import methods
    from seqwave.sources import adapters as src

    whole = src.event_log(spark, SF)
    want = {r["start"]: (r["a"], r["b"]) for r in windows(whole, 64, EVENTS).collect()}
    got = {r["start"]: (r["a"], r["b"]) for r in chunk_windows(src.load_sequences(spark, SF, "event_log", 128, 63), 64, EVENTS).collect()}
    assert got == want and len(want) > 64
    with pytest.raises(ValueError):
        slide(src.load_sequences(spark, SF, "event_log", 128, 62), 64)

    def refused(*_):
        raise AssertionError("a whole string in a row")

    monkeypatch.setattr(src, "event_log", refused)
    near = {r["start"]: r["neighbor"] for r in methods.neighbor_windows(spark, SF).collect()}
    assert near == {i: want[i][0] != want[i + 1][0] for i in want if i + 1 in want}
    assert {r["start"]: r["a"] for r in methods.window_vectors(spark, SF).collect()} == {i: ",".join(map(str, a)) for i, (a, _) in want.items()}
    boxes = methods.boxes_level(spark, SF).collect()
    assert len(boxes) == -(-len(want) // 64)
    for b in boxes:
        inside = [want[i][0] for i in range(b["start_lo"], b["start_hi"] + 1)]
        assert [b[f"a_lo_{i}"] for i in range(5)] == [min(x) for x in zip(*inside)] and [b[f"a_hi_{i}"] for i in range(5)] == [max(x) for x in zip(*inside)]


def test_made_up_rows_come_from_given_tables(spark):
    from collections import Counter

    import __spark_entry__  # noqa: F401  (registers the queries)
    from seqwave.operators import cost
    from seqwave.plans.pieces import partition_query
    from seqwave.plans.registry import QUERIES

    got = {r["w"]: r["vectors"] for r in QUERIES["vector_space"](spark, SF).collect()}
    lengths = Counter(r["user_id"] for r in spark.read.parquet(f"{SF}/events.parquet").select("user_id").collect()).values()
    assert got == {n: cost.vector_space_size(n, 5) for n in lengths}
    parts: dict[int, list] = {}
    for r in QUERIES["cte_recursive"](spark, SF).where("w > 0").collect():
        parts.setdefault(r["n"], []).append((r["rest"], r["w"]))
    rests = {len(r["text"]) % 128 for r in spark.read.parquet(f"{SF}/documents.parquet").where("text is not null").select("text").collect()}
    assert parts.keys() == {n for n in rests if n >= 4}
    for n, own in parts.items():
        assert sorted(own, reverse=True) == [(at + n % 4, w) for at, w in partition_query(n, 2, 3)][::-1]
