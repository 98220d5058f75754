"""Index and searches against exhaustive scans, on seeded strings with planted near matches."""

import random

import pytest
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet
from seqwave.functions.editing import distance_linear, myers
from seqwave.operators import baselines, cost, knn
from seqwave.operators.index import build_index, build_index_expr
from seqwave.operators.range_search import box_distance_loose, candidate_regions, piece_bounds, range_search, reached
from seqwave.plans.pieces import Query
from seqwave.plans.planner import answer, choose
from seqwave.plans.workloads import edited
from seqwave.sources.adapters import chunk, chunk_positions, items, joined, lay_out, substrings

AL = Alphabet("ACGT")
COLS = ["query_id", "seq_id", "start", "len", "distance"]


def rows(df):
    return sorted(map(tuple, df.select(*COLS).collect()))


def planted(seed=1, n=1500):
    r = random.Random(seed)
    text = [r.choice("AAACGT") for _ in range(n)]
    q = "".join(r.choice("ACGT") for _ in range(44))
    hit = list(q)
    hit[10] = "A"
    del hit[30]
    for at in (0, 300, 1000, n - 43):
        text[at : at + 43] = hit
    return "".join(text)[:n], q


@pytest.fixture(scope="module")
def data(spark):
    s, q = planted()
    seqs = spark.createDataFrame([("long", s), ("short", q[:20]), ("near", q[3:] + "AC"), ("exact", "ACGTACGTACGTACGT"), ("empty", "")], "seq_id string, body string")
    return seqs, q


@pytest.fixture(scope="module")
def index(data):
    return build_index(chunk(data[0], 256, 128), AL, 3, 3, 16, 2, 256)


def test_boxes_equal_expressions(data, index):
    expr = build_index_expr(data[0], AL, 3, 3, 16, 2)
    assert expr.exceptAll(index.boxes).count() == index.boxes.exceptAll(expr).count() == 0


def test_chunks_from_positions(spark, data):
    s = data[0].where("body <> ''")
    symbols = s.select("seq_id", F.posexplode(F.filter(F.split("body", ""), lambda c: c != "")).alias("pos", "symbol"))
    a, b = chunk_positions(symbols, 64, 100), chunk(s, 64, 100)
    key = ["seq_id", "chunk_no", "start", "body", "halo", "seq_len"]
    assert sorted(map(tuple, a.select([F.col(c).cast("string") for c in key]).collect())) == sorted(map(tuple, b.select([F.col(c).cast("string") for c in key]).collect()))


@pytest.mark.parametrize("length, halo, ranges", [(16, 0, 7), (16, 40, 7), (64, 5, 1), (1000, 1500, 3), (1, 2, 5)])
def test_laid_out_chunks_equal_whole_strings(spark, length, halo, ranges):
    """A string over all ranges, many short ones, symbols of no, one or many letters, ties, nulls, a string of nulls."""
    rng = random.Random(5)
    table = [("hot", rng.randrange(300), rng.choice(["", "a", "bc", None, "\u00e9\U0001f600x" * 9])) for _ in range(400)]
    table += [(f"s{i % 60}", i, rng.choice("acgt")) for i in range(200)] + [(None, 1, "n"), (None, None, "m"), ("void", 1, None), ("void", 2, None), ("void", 2, "")]
    rng.shuffle(table)
    rows = items(spark.createDataFrame(table, "k string, t int, x string").repartition(3), F.col("k"), F.col("x"), "t")
    told = lambda c: sorted(map(str, c.select("seq_id", "chunk_no", "start", "body", "halo", "seq_len").collect()))
    out = lay_out(rows, length, halo, ranges)
    assert told(out) == told(chunk(joined(rows), length, halo))
    assert told(lay_out(rows.where("false"), length, halo, ranges)) == []
    body = joined(rows).where("seq_id = 'hot'").first()["body"]
    cuts = [("a", "hot", 0, 5), ("b", "hot", 13, 99), ("c", "hot", len(body) - 3, 9), ("d", "hot", len(body), 4), ("e", "none", 0, 4)]
    assert substrings(out, cuts) == {"a": body[:5], "b": body[13:112], "c": body[-3:]}


@pytest.mark.parametrize("how", [{}, {"plan": "progressive"}, {"plan": "progressive", "order": "desc"}, {"coefs": 1}])
@pytest.mark.parametrize("mode", ["window", "all"])
def test_range_equals_scan(data, index, how, mode):
    q = data[1]
    queries = [Query("zero", q, 0), Query("two", q, 2), Query("five", q, 5), Query("rest", q[:43], 3), Query("brief", q[:6], 1)]
    inner = "window" if mode == "window" else "all"
    assert rows(range_search(index, queries, mode, **how)) == rows(baselines.scan_range(index.chunks, queries, inner))


def test_answer_at_the_end_of_a_string(spark):
    """A match near a string's start, where the half-difference bound alone would lose it."""
    seqs = spark.createDataFrame([("s", "GATGGAGACGTTAGC")], "seq_id string, body string")
    ix = build_index(chunk(seqs, 16, 16), AL, 3, 1, 1, 2, 16)
    got = rows(range_search(ix, [Query("q", "GATTGGAG", 1)], "all"))
    assert ("q", "s", 0, 7, 1) in got and got == rows(baselines.scan_range(ix.chunks, [Query("q", "GATTGGAG", 1)], "all"))


@pytest.mark.parametrize("seed", range(2))
def test_random_cases_lose_nothing(spark, seed):
    r = random.Random(seed)
    seqs = spark.createDataFrame([(str(i), "".join(r.choice("ACGT") for _ in range(r.randint(0, 60)))) for i in range(30)], "seq_id string, body string")
    ix = build_index(chunk(seqs, 16, 48), AL, 3, 2, 4, 2, 16)
    queries = [Query(str(i), "".join(r.choice("ACGT") for _ in range(r.randint(8, 26))), r.randint(3, 9)) for i in range(6)]
    assert rows(range_search(ix, queries, "all")) == rows(baselines.scan_range(ix.chunks, queries, "all"))


def whole_string_answers(seqs, queries, mode):
    """By plain Python on whole strings: no chunk, no halo."""
    out = []
    for r in seqs.collect():
        s = r["body"]
        for x in queries:
            m = len(x.q)
            ends = myers(x.q, s, free_start=True)
            for n in [m] if mode == "window" else range(max(1, m - x.radius), m + x.radius + 1):
                for i in range(len(s) - n + 1):
                    if ends[i + n] <= x.radius and (d := distance_linear(x.q, s[i : i + n])) <= x.radius:
                        out.append((x.query_id, r["seq_id"], i, n, d))
    return sorted(out)


@pytest.mark.parametrize("halo,marked", [(0, True), (7, False), (200, True)])
def test_queries_longer_than_the_halo(spark, halo, marked):
    """Queries that reach over three chunks: the answers are those of whole strings."""
    r = random.Random(21)
    s = "".join(r.choice("ACGT") for _ in range(260))
    q = s[50:120]
    seqs = spark.createDataFrame([("a", s), ("b", s[40:130] + q[:60]), ("c", q[1:]), ("e", "")], "seq_id string, body string")
    queries = [Query("long", q, 3), Query("mid", s[100:140], 2)]
    chunks = chunk(seqs, 32, max(halo, 31))
    chunks = chunks.withColumn("halo", F.substring("halo", F.lit(1), F.lit(halo)))
    ix = build_index(chunk(seqs, 32, 31), AL, 3, 3, 8, 2, 32)
    from dataclasses import replace

    from seqwave.sources.adapters import halo_marked

    ix = replace(ix, chunks=halo_marked(chunks, 32, halo) if marked else chunks.select(*[F.col(c).alias(c, metadata={}) for c in chunks.columns]))
    for mode in ("window", "all"):
        want = whole_string_answers(seqs, queries, mode)
        assert len(want) > 3
        assert rows(range_search(ix, queries, mode)) == want and rows(baselines.scan_range(ix.chunks, queries, mode)) == want
    assert rows(baselines.fd1_scan(ix.chunks, queries, AL)) == whole_string_answers(seqs, queries, "window")
    ends = {}
    for qid, sid, i, n, d in want:
        ends[qid, sid, i + n] = min(d, ends.get((qid, sid, i + n), d))
    for f in (baselines.nfa_scan, baselines.dp_scan):
        assert sorted(map(tuple, f(ix.chunks, queries).collect())) == sorted((*k, d) for k, d in ends.items())
    near = [Query("long", q, 70, 5)]
    best = sorted(whole_string_answers(seqs, near, "window"), key=lambda x: (x[4], x[1], x[2]))[:5]
    for f in (lambda: knn.knn_search(ix, near), lambda: knn.knn_search(ix, near, "points"), lambda: baselines.scan_knn(ix.chunks, near)):
        assert rows(f()) == sorted(best)


@pytest.mark.parametrize("verifier,mode", [("bitparallel", "window"), ("dp", "all"), ("cascade", "window"), ("cascade", "all")])
def test_verifiers_agree(data, index, verifier, mode):
    queries = [Query("zero", data[1], 0), Query("two", data[1], 2), Query("rest", data[1][:43], 3)]
    assert rows(range_search(index, queries, mode, verifier=verifier)) == rows(range_search(index, queries, mode))
    with pytest.raises(ValueError, match="verifier"):
        range_search(index, queries, mode, verifier="other")


def test_knn_of_all_lengths_and_apart(data, index):
    q = [Query("a", data[1][:30], None, 9), Query("tiny", data[1][:6], None, 4)]
    every = [r.asDict() for r in baselines.scan_range(index.chunks, [Query(x.query_id, x.q, len(x.q)) for x in q], "all").collect()]
    windows = [r for r in every if r["len"] == {"a": 30, "tiny": 6}[r["query_id"]]]
    key = lambda r: (r["distance"], r["seq_id"], r["start"], r["len"])
    for mode, pool in (("all", every), ("non_overlapping", windows)):
        want = []
        for x in q:
            taken = []
            for r in sorted((r for r in pool if r["query_id"] == x.query_id), key=key):
                if mode == "all" or all(r["seq_id"] != t["seq_id"] or r["start"] + r["len"] <= t["start"] or t["start"] + t["len"] <= r["start"] for t in taken):
                    taken.append(r)
                if len(taken) == x.k:
                    break
            want += [(x.query_id, r["seq_id"], r["start"], r["len"], r["distance"], k + 1) for k, r in enumerate(taken)]
        got = knn.knn_search(index, q, mode=mode).select("query_id", "seq_id", "start", "len", "distance", "rank")
        assert sorted(map(tuple, got.collect())) == sorted(want), mode


@pytest.mark.parametrize("mode,share", [("best_per_start", -1.0), ("best_per_end", -1.0), ("best_per_start", 1.0)])
def test_planner_gives_the_same_rows_by_both_plans(data, index, mode, share, monkeypatch):
    from seqwave.plans import planner

    monkeypatch.setattr(planner, "SCAN_SHARE", share)
    q = [Query("two", data[1], 2)]
    found, choice = planner.answer(index, q, mode)
    assert choice.plan == ("scan" if share < 0 else "index") and rows(found) == rows(range_search(index, q, mode))


def test_few_cells_read_only_their_chunks(spark, index, data, tmp_path):
    from seqwave.operators.range_search import candidate_cells, fetch

    index.write(str(tmp_path / "ix"))
    back = index.read_back(spark, str(tmp_path / "ix"))
    cells = candidate_cells(back, [Query("zero", data[1], 0)]).select("query_id", "seq_id", "cell", "m", "seq_len")
    plan = fetch(cells, back, F.col("m"), 44)._jdf.queryExecution().toString()
    pushed = plan[plan.rindex("PushedFilters") :]
    assert "In(chunk_no" in pushed.replace("In(`chunk_no`", "In(chunk_no") or "EqualTo(chunk_no" in pushed


def test_automata(data, index):
    queries = [Query("two", data[1], 2), Query("brief", data[1][:6], 1)]
    n, d = (sorted(map(tuple, f(index.chunks, queries).collect())) for f in (baselines.nfa_scan, baselines.dp_scan))
    best = sorted((r["query_id"], r["seq_id"], r["start"] + r["len"], r["distance"]) for r in range_search(index, queries, "best_per_end").collect())
    assert n == d == best
    assert rows(baselines.fd1_scan(index.chunks, queries, AL)) == rows(baselines.scan_range(index.chunks, queries))


@pytest.mark.parametrize("how", [{}, {"strategy": "points"}, {"strategy": "iterative"}, {"seed_boxes": "enough"}, {"seed_boxes": 2, "verify_all": False}, {"seed_boxes": "enough", "verify_all": "anchors"}])
def test_knn_equals_scan(data, index, how):
    queries = [Query("a", data[1], None, 7), Query("b", data[1][5:30], None, 1), Query("many", data[1][:40], None, 3000)]
    key = ["query_id", "rank", "seq_id", "start", "distance"]
    got = sorted(map(tuple, knn.knn_search(index, queries, **how).select(*key).collect()))
    assert got == sorted(map(tuple, baselines.scan_knn(index.chunks, queries).select(*key).collect()))


def test_regions_and_costs(data, index):
    q = [Query("two", data[1], 2)]
    areas = candidate_regions(index, q).collect()
    for r in range_search(index, q).collect():
        assert any(a["seq_id"] == r["seq_id"] and a["lo"] <= r["start"] and r["start"] + r["len"] <= a["hi"] for a in areas)
    c = cost.search_cost(index, q).first()
    assert 0 < c["pages"] <= c["total_pages"] and c["answers"] + c["false_hits"] == c["comparisons"]
    assert cost.lost_answers(range_search(index, q), baselines.scan_range(index.chunks, q)).count() == 0


def test_append_extend_and_files(spark, data, index, tmp_path):
    seqs = data[0]
    first = build_index(chunk(seqs.where("seq_id = 'long'"), 256, 128), AL, 3, 3, 16, 2, 256)
    more = first.append_sequences(chunk(seqs.where("seq_id <> 'long'"), 256, 128))
    assert more.boxes.exceptAll(index.boxes).count() == index.boxes.exceptAll(more.boxes).count() == 0
    cut = seqs.select("seq_id", F.substring("body", F.lit(1), F.floor(F.length("body") / 2).cast("int")).alias("body"))
    rest = seqs.select("seq_id", F.expr("substring(body, cast(floor(length(body) / 2) as int) + 1)").alias("body"))
    grown = build_index(chunk(cut, 256, 128), AL, 3, 3, 16, 2, 256).extend_sequences(rest)
    assert grown.boxes.exceptAll(index.boxes).count() == index.boxes.exceptAll(grown.boxes).count() == 0
    q = [Query("two", data[1], 2)]
    assert rows(range_search(grown, q)) == rows(range_search(index, q))
    index.write(str(tmp_path / "ix"))
    back = index.read_back(spark, str(tmp_path / "ix"))
    assert rows(range_search(back, q)) == rows(range_search(index, q))
    from seqwave.operators.range_search import piece_bounds

    plan = piece_bounds(back, q)._jdf.queryExecution().toString()
    assert "PartitionFilters: [level" in plan.replace("PartitionFilters: [((", "PartitionFilters: [").replace("PartitionFilters: [(", "PartitionFilters: [") and "a_hi_0" in plan[plan.index("PushedFilters") :]


@pytest.mark.parametrize("coefs", [1, 2])
def test_wide_bounds_equal_columns(data, index, coefs, monkeypatch):
    from seqwave.operators import range_search as rs

    for q in ([Query("two", data[1], 2), Query("five", data[1][:40], 5)], [Query("free", data[1])]):
        monkeypatch.setattr(rs, "WIDE_FROM", 99)
        plain = rs.piece_bounds(index, q, coefs)
        monkeypatch.setattr(rs, "WIDE_FROM", 0)
        wide = rs.piece_bounds(index, q, coefs)
        assert plain.dtypes == wide.dtypes and plain.exceptAll(wide).count() == wide.exceptAll(plain).count() == 0


def test_planner_and_loose_bound(data, index):
    q = [Query("two", data[1], 2)]
    assert choose(index, q, 1.0).plan in ("index", "scan")
    found, _ = answer(index, q)
    assert rows(found) == rows(baselines.scan_range(index.chunks, q))
    assert choose(index, [Query("brief", "ACG", 1)]).plan == "scan"
    assert box_distance_loose(AL) is not None


def test_trends(spark):
    """Larger boxes hold more volume and prune less; higher radii keep more."""
    r = random.Random(3)
    seqs = spark.createDataFrame([("s", "".join(r.choice("ACGT") for _ in range(4000)))], "seq_id string, body string")
    q = seqs.first()["body"][500:628]
    kept = {}
    for c in (8, 64):
        ix = build_index(chunk(seqs, 512, 256), AL, 5, 2, c, 2, 512)
        v = {x["level"]: x["avg_volume"] for x in ix.avg_volume().collect()}
        kept[c] = (v[5], [cost.search_cost(ix, [Query("q", q, e)]).first()["comparisons"] for e in (1, 4, 12)])
    assert kept[8][0] < kept[64][0]
    assert kept[8][1] == sorted(kept[8][1]) and all(a <= b for a, b in zip(kept[8][1], kept[64][1]))


@pytest.mark.parametrize("letters", ["ACGT", "ACGTBDEFHIJKLMNOPQ"])
def test_super_boxes_lose_nothing(spark, letters):
    """Super-boxes first: the same bounds and answers; distant text is not paired with pieces at all."""
    r = random.Random(5)
    own = Alphabet(letters)
    body = "".join(r.choice("AC" if i < 1500 else "GT") for i in range(3000))
    seqs = spark.createDataFrame([("s", body), ("brief", body[700:790])], "seq_id string, body string")
    ix = build_index(chunk(seqs, 512, 256), own, 5, 2, 8, 2, 512)
    q = [Query("front", body[600:696], 4), Query("end", body[-100:], 3)]
    for mode in ("window", "all") if len(letters) == 4 else ("window",):
        want = rows(range_search(ix, q, mode))
        assert want and rows(range_search(ix.coarse(4), q, mode)) == want
    near = reached(ix.coarse(4), [q[0]], 2)
    assert near.count() > 0 and near.agg(F.min("super_no")).first()[0] * 4 * 8 < 600
    assert near.where("seq_id = 's' and super_no * 32 > 1700").count() == 0
    plain, sparse = piece_bounds(ix, q), piece_bounds(ix.coarse(4), q)
    assert sorted(map(tuple, plain.collect())) == sorted(map(tuple, sparse.collect()))
    grown = ix.coarse(4).append_sequences(chunk(spark.createDataFrame([("new", body[500:900])], "seq_id string, body string"), 512, 256))
    assert grown.supers is None and ("front", "new", 100, 96, 0) in rows(range_search(grown, q))


def test_size_cells_and_radii(spark, tmp_path):
    s, q = planted(9, 1200)
    ix = build_index(chunk(spark.createDataFrame([("s", s)], "seq_id string, body string"), 256, 128), AL, 5, 1, 8, 1, 256)
    c = cost.search_cost(ix, [Query("q", q, 3)]).first()
    assert c["scan_dp_cells"] == len(q) * 1200 and len(q) * len(q) <= c["dp_cells"]
    every = cost.search_cost(ix, [Query("q", q, 44)]).first()
    assert every["dp_cells"] > c["dp_cells"] and every["dp_cells"] > every["scan_dp_cells"]  # cells' texts overlap
    ix.write(str(tmp_path / "ix"), 2)
    got = {x["level"]: x["bytes"] for x in cost.parquet_bytes(spark, str(tmp_path / "ix")).collect()}
    assert got == {k: sum(f.stat().st_size for f in (tmp_path / "ix").rglob("*.parquet") if (f"level={k}" in str(f)) == (k is not None) and ("chunks" in str(f)) == (k is None)) for k in (5, None)}
    answers = spark.createDataFrame([("a", 2), ("a", 4), ("b", 0)], "query_id string, distance int")
    assert sorted(map(tuple, cost.phase_radii({"a": 6, "b": 3}, answers).collect())) == [("a", 6, 4, 1.5), ("b", 3, 0, None)]


def test_edited_queries_stay_in_reach():
    r = random.Random(2)
    for n, rate in ((100, 0.05), (512, 0.1), (64, 0.01)):
        q = "".join(r.choice("ACGT") for _ in range(n))
        e = edited(q, rate, "ACGT")
        assert myers(q, e)[len(e)] <= int(rate * n) and (e != q) == (int(rate * n) > 0)


@pytest.mark.parametrize("coefs", [1, 2])
def test_wide_bounds_in_strips_equal_expressions(spark, monkeypatch, coefs):
    """Array bounds, cut into strips of boxes, against the plain expressions; also for pieces without a radius."""
    from seqwave.operators import range_search as rs
    from seqwave.sources.adapters import TEXT28

    r = random.Random(4)
    body = "".join(r.choice("the quick#") for _ in range(900))
    ix = build_index(chunk(spark.createDataFrame([("a", body), ("b", body[300:460])], "seq_id string, body string"), 96, 200), TEXT28, 5, 3, 16, coefs, 96)
    for radius in (6, None):
        q = [Query("x", body[100:260], radius), Query("y", body[500:580], radius)]
        monkeypatch.setattr(rs, "STRIP", 7)
        monkeypatch.setattr(rs, "WIDE_FROM", 16)
        wide = sorted(map(tuple, rs.piece_bounds(ix, q).collect()))
        monkeypatch.setattr(rs, "WIDE_FROM", 1000)
        assert wide and wide == sorted(map(tuple, rs.piece_bounds(ix, q).collect()))
