"""The contract module, and queries against their SQL at the smallest scale."""

import glob
import os

import pytest

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="needs the given tables")


def test_entry(spark):
    import __spark_entry__ as e

    rows = e.entry(spark).collect()
    assert any(r["start"] == 100 and r["distance"] <= 2 for r in rows)
    assert set(e.oracle_sql()) <= set(e.queries())


def test_queries_against_sql(spark):
    duckdb = pytest.importorskip("duckdb")
    import __spark_entry__  # noqa: F401  (registers the queries)
    from seqwave.plans import registry

    con = duckdb.connect()
    con.sql("set TimeZone='UTC'")
    for f in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    names = ("range_search", "knn_two_phase", "index_all_levels", "index_extend", "fd_max_pairs", "wavelet_level", "join_asof", "join_range", "win_islands", "agg_pivot", "whole_match", "w8_dictionary", "range_search_short_halo", "matches_in", "fd1_triangle")
    for n in names:
        got = registry.QUERIES[n](spark, SF)
        cols = sorted(got.columns)
        want = con.execute(f"SELECT {', '.join(cols)} FROM ({registry.SQL[n]})").fetchall()
        assert sorted(map(repr, map(tuple, got.select(cols).collect()))) == sorted(map(repr, want)), n


def test_workloads_have_the_published_size(spark):
    from seqwave.plans import workloads as w

    q = w.cut_many(spark, SF, "line_flags", w.N, w.LEAST, w.MOST, "0", 10)
    assert len(q) == 100 and max(len(x.q) for x in q) > 512
    got = w.w4_cross(spark, SF).select("queries", "error_rate", "coefs", "capacity").collect()
    assert sorted(map(tuple, got)) == sorted((100, e, c, 1000) for e in (0.01, 0.025, 0.05, 0.075, 0.1) for c in (1, 2))


def test_short_phrases_are_searched(spark, tmp_path):
    from seqwave.plans import workloads as w

    long = "a passage that is longer than the smallest window of the index, so that it has pieces"
    spark.createDataFrame([(1, f"before {long} behind"), (2, "a tiny phrase here")], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(7, long), (8, "tiny phrase"), (9, ""), (10, None)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert sorted(map(tuple, w.w7_phrase_hits(spark, str(tmp_path)).collect())) == [("7", "1", 0), ("8", "2", 0)]


def test_without_the_llm_folders(tmp_path):
    """The entry module imports without the training-data subpackage."""
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    shutil.copytree(os.path.join(root, "seqwave"), tmp_path / "seqwave", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(os.path.join(root, "__spark_entry__.py"), tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'range_search' in q and not any(x.startswith('op') for x in q)"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env={**os.environ, "PYTHONPATH": str(tmp_path)}).returncode == 0
