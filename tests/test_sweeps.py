"""Costs of a sweep in one pass against those of the searches themselves."""

import random

import pytest


@pytest.mark.parametrize("chunk_len,block", [(80, 1), (80, 8)])
def test_sweep_equals_single_searches(spark, monkeypatch, chunk_len, block):
    from seqwave.functions.alphabet import FLAGS
    from seqwave.operators import cost, range_search, sweeps
    from seqwave.operators.index import build_index
    from seqwave.plans import workloads as w
    from seqwave.plans.pieces import Query
    from seqwave.plans.settling import settle
    from seqwave.sources.adapters import chunk

    for where in (cost, range_search, sweeps):
        monkeypatch.setattr(where, "PAGE", 16)
    monkeypatch.setattr(sweeps, "BLOCK", block)
    r = random.Random(3)
    # strings shorter than a window, than a query, and with a repeated part
    text = "".join(r.choice("AACGTXY") for _ in range(1500))
    seqs = {"0": text, "1": "".join(r.choice("GGT") for _ in range(700)) + text[200:420], "2": text[:9], "3": text[:30], "4": "A" * 83}
    chunks = settle(chunk(spark.createDataFrame(list(seqs.items()), "seq_id string, body string"), chunk_len, 200))
    queries = [Query(f"q{i}", text[at : at + n], None, 12) for i, (at, n) in enumerate(((0, 20), (333, 61), (900, 100), (1400, 100), (250, 87)))]
    searches = [(3, 3, 10, 1, 3), (3, 3, 10, 1, 12), (3, 3, 10, 2, 12), (4, 1, 20, 2, 3), (3, 3, 40, 2, 12)]
    got = {(x["min_exp"], x["capacity"], x["coefs"], x["k"]): x for x in w.sweep_costs(chunks, FLAGS, chunk_len, queries, searches).collect()}
    assert len(got) == len(searches)
    for e, levels, c, coefs, k in searches:
        ix = build_index(chunks, FLAGS, e, levels, c, coefs, chunk_len)
        ks = [x[4] for x in searches if x[:4] == (e, levels, c, coefs)]
        want = w.knn_costs(ix, queries, ks, coefs)[ks.index(k)].first()
        mine = got[e, c, coefs, k]
        assert {x: mine[x] for x in want.asDict()} == pytest.approx(want.asDict()), (e, c, coefs, k)
    assert any(0 < x["pruned"] < 1 for x in got.values())
