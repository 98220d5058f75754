"""Searches that make wide boxes where they read the letters, against those that read boxes."""

import random
from dataclasses import replace
from pathlib import Path

import pytest


def _wide(spark, chunk_len, halo):
    from seqwave.plans.pieces import Query
    from seqwave.sources.adapters import chunk

    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghijklmnopqrstuvwxyz#") for _ in range(r.randint(2, 7)))
    words = [word() for _ in range(60)]
    text = " ".join(r.choice(words) for _ in range(500))[:2400]
    # strings shorter than a query, as long as one, across several chunks, with repeated and edited parts
    seqs = {"0": text, "1": text[900:1100] + text[40:140] + "zz" + text[140:260], "2": text[:9], "3": text[:30], "4": text[300:361], "5": "a" * 83, "6": "", "7": text[500:640].replace("e", "u")}
    chunks = chunk(spark.createDataFrame(list(seqs.items()), "seq_id string, body string"), chunk_len, halo)
    places = ((0, 20), (300, 61), (900, 100), (1400, 131), (250, 87), (2301, 99), (500, 140))
    return chunks, lambda rate: [Query.at_rate(f"q{i}", text[at : at + n], rate) for i, (at, n) in enumerate(places)]


@pytest.mark.parametrize("chunk_len,halo,e,levels,c", [(80, 300, 3, 3, 10), (80, 31, 4, 1, 16)])
def test_in_place_equals_box_searches(spark, monkeypatch, chunk_len, halo, e, levels, c):
    from seqwave.functions.alphabet import TEXT28
    from seqwave.operators import cost, in_place, range_search
    from seqwave.operators.index import build_index
    from seqwave.plans.workloads import page_cost, page_costs

    for where in (cost, range_search):
        monkeypatch.setattr(where, "PAGE", 16)
    monkeypatch.setattr(in_place, "STRIP", 40)
    chunks, asked = _wide(spark, chunk_len, halo)
    ix = build_index(chunks, TEXT28, e, levels, c, 1, chunk_len)
    mine = replace(ix, in_place=True)
    rates = (0.0, 0.04, 0.2)
    got = [x.first() for x in page_costs(mine, [asked(x) for x in rates])]
    want = [page_cost(ix, asked(x)).first() for x in rates]
    assert got == want
    assert got[0]["cells_kept"] < got[2]["cells_kept"] and got[0]["pruned"] > 0
    for rate in (0.04, 0.2):
        found = range_search.range_search(mine, asked(rate))
        assert sorted(map(tuple, found.collect())) == sorted(map(tuple, range_search.range_search(ix, asked(rate)).collect()))
    assert found.count() > 10


def test_wide_index_keeps_no_boxes_on_disk(spark, tmp_path, monkeypatch):
    from seqwave.functions.alphabet import TEXT28
    from seqwave.operators.index import build_index
    from seqwave.operators.range_search import range_search
    from seqwave.plans import settling, workloads

    chunks, asked = _wide(spark, 4096, 200)
    monkeypatch.setattr(workloads, "index_of", lambda spark: build_index(chunks, TEXT28, 4, 1, 16, 1, 4096))
    letters = chunks.agg({"seq_len": "sum"}).first()[0]
    sc = spark.sparkContext
    before = sc.getCheckpointDir() or settling.shared_folder(spark)
    sc.setCheckpointDir(str(tmp_path))
    try:
        ix = workloads.kept_index(spark)
        for x in workloads.page_costs(ix, [asked(0.0), asked(0.04)]):
            x.collect()
        range_search(ix, asked(0.04)).collect()
        assert sum(f.stat().st_size for f in Path(tmp_path).rglob("part-*")) < letters
    finally:
        sc.setCheckpointDir(before.removeprefix("file:"))
