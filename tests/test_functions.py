"""Worked examples and seeded properties of vectors, bounds and edit distances."""

import random

import pytest
from pyspark.sql import functions as F

from seqwave.functions import editing, vectors
from seqwave.functions.alphabet import Alphabet
from seqwave.operators import cost
from seqwave.plans.pieces import partition_query

DNA = Alphabet("ACGT")


def one(spark, *cols):
    return spark.range(1).select(*cols).first()


def strings(n, seed, low=1, high=24, letters="ACGT"):
    r = random.Random(seed)
    return ["".join(r.choice(letters) for _ in range(r.randint(low, high))) for _ in range(n)]


def test_worked_examples(spark):
    x, y = F.lit("ACTTAGC"), F.lit("AATGATAG")
    row = one(
        spark, editing.edit_distance(x, y).alias("ed"), vectors.freq_vector(F.lit("TACTTAG"), DNA).alias("f"), vectors.wavelet2(F.lit("TCACTTAG"), DNA).alias("w"),
        vectors.fd1(vectors.freq_vector(x, DNA), vectors.freq_vector(y, DNA)).alias("fd1"), vectors.fd2(vectors.wavelet2(x, DNA), vectors.wavelet2(y, DNA)).alias("fd2"),
    )
    assert row["ed"] == 4 and row["f"] == [2, 1, 1, 3] and sum(row["f"]) == 7
    assert row["w"]["a"] == [2, 2, 1, 3] and row["w"]["b"] == [0, 2, -1, -1]
    assert row["fd1"] == 3 and row["fd2"] == 1.5


def test_script_costs_the_distance(spark):
    rows = [(x, y) for x, y in zip(strings(40, 1), strings(40, 2))]
    df = spark.createDataFrame(rows, "x string, y string")
    for r in df.select("x", "y", editing.edit_script()("x", "y").alias("s"), F.levenshtein("x", "y").alias("d")).collect():
        assert r["s"]["cost"] == r["d"] == sum(c != " " for c in r["s"]["ops"])
        assert r["s"]["top"].replace("-", "") == r["x"] and r["s"]["bottom"].replace("-", "") == r["y"]


def test_distances_agree():
    for x, y in zip(strings(200, 3), strings(200, 4)):
        d = editing.distance_linear(x, y)
        assert editing.myers(x, y)[-1] == d
        free = editing.myers(x, y, free_start=True)
        for e in range(len(y) + 1):
            assert free[e] == min(editing.distance_linear(x, y[s:e]) for s in range(e + 1))


@pytest.mark.parametrize("a,b,score", [("ACGT", "ACGT", 8), ("TTTACGTTT", "GGGACGGGG", 6), ("AAAA", "CCCC", 0)])
def test_local_alignment(a, b, score):
    s, i, j, k, m = editing.best_local(a, b, 2, -1, -1)
    assert s == score and len(a[i:j]) == j - i and len(b[k:m]) == m - k


def test_affine_gap_prefers_one_long_gap():
    assert editing.affine_alignment_score("ACGTACGT", "ACGT", 1, -1, -2, -0.5) == 4 - 2 - 0.5 * 4


def test_bounds_are_sound_and_metric(spark):
    xs, ys, zs = strings(300, 5), strings(300, 6), strings(300, 7)
    df = spark.createDataFrame(list(zip(xs, ys, zs)), "x string, y string, z string")
    w = {c: vectors.wavelet2(F.col(c), DNA) for c in "xyz"}
    four = {c: vectors.coefficients4(F.col(c), DNA) for c in "xy"}
    bad = df.select(
        (vectors.fd(w["x"], w["y"]) > F.levenshtein("x", "y")).alias("fd"),
        (vectors.fd_multi(four["x"], four["y"], 4) > F.levenshtein("x", "y")).alias("fd4"),
        (vectors.fd1(w["x"]["a"], w["z"]["a"]) > vectors.fd1(w["x"]["a"], w["y"]["a"]) + vectors.fd1(w["y"]["a"], w["z"]["a"])).alias("triangle"),
        (vectors.sparse_fd1(vectors.sparse_counts(F.col("x")), vectors.sparse_counts(F.col("y"))) != vectors.fd1(w["x"]["a"], w["y"]["a"])).alias("sparse"),
    ).where("fd or fd4 or triangle or sparse")
    assert bad.count() == 0


def test_single_edit_changes_are_bounded():
    r = random.Random(8)

    def two(s):
        h = len(s) // 2
        c = lambda t: [t.count(x) for x in "ACGT"]
        l, q = c(s[:h]), c(s[h:])
        return [a + b for a, b in zip(l, q)] + [a - b for a, b in zip(l, q)]

    for s in strings(400, 9, 2, 30):
        i = r.randrange(len(s))
        for t in (s[:i] + r.choice("ACGT") + s[i:], s[:i] + s[i + 1 :], s[:i] + r.choice("ACGT") + s[i + 1 :]):
            gap = [a - b for a, b in zip(two(s), two(t))]
            assert sum(map(abs, gap)) <= 4 and abs(sum(gap)) <= 2


def test_wavelet_levels_and_inverse(spark):
    s = "ACGTTGCAACGTAAAA"
    row = one(spark, vectors.wavelet_level(F.lit(s), 0, DNA).alias("zero"), vectors.wavelet_level(F.lit(s), 4, DNA).alias("top"), vectors.wavelet_level(F.lit(s), 3, DNA).alias("half"))
    assert len(row["zero"]) == 16 and row["top"][0]["a"] == [s.count(c) for c in "ACGT"]
    back = one(spark, vectors.inverse_step(F.lit(row["top"][0]["a"]), F.lit(row["top"][0]["b"])).alias("h"))["h"]
    assert back == [row["half"][0]["a"], row["half"][1]["a"]]


def test_partition_and_spaces():
    assert partition_query(28, 2, 2) == [(0, 4), (4, 8), (12, 8), (20, 8)]
    assert partition_query(23, 2, 3) == [(0, 4), (4, 16)]
    assert partition_query(3, 2, 3) == []
    assert cost.vector_space_size(5, 5) == 126
    assert cost.substring_space(10, 3, 1) == 9 + 8 + 7
    n = cost.substring_space(35_000_000, 10_000, 100)
    assert 6e9 < n < 8e9


def test_fold_is_total_and_keeps_length(spark):
    a = Alphabet("abc#", "#")
    row = one(spark, a.fold(F.lit("aé]b\nx-^c")).alias("t"))
    assert row["t"] == "a##b####c"[:9] and len(row["t"]) == 9
    assert a.fold_str("aé]b\nx-^c") == row["t"]
