"""Similarity joins against all pairs."""

import random


def test_similar_strings_lose_no_pair(spark):
    from seqwave.functions.editing import distance_linear
    from seqwave.operators.joins import similar_strings

    r = random.Random(9)
    made = {"", "a", "ab", "b" * 6, "b" * 7}
    for _ in range(12):
        base = "".join(r.choice("abc ") for _ in range(r.randint(20, 26)))
        made.add(base)
        for _ in range(6):
            x = list(base)
            for _ in range(r.randint(1, 7)):
                at = r.randrange(len(x))
                x[at : at + 1] = r.choice(["", r.choice("abc "), r.choice("abc ") + x[at]])
            made.add("".join(x))
    every = sorted(made)
    for most in (2, 6):
        got = similar_strings(spark.createDataFrame([(x,) for x in every], "s string").repartition(3), most)
        want = {(x, y, distance_linear(x, y)) for i, x in enumerate(every) for y in every[i + 1 :]}
        assert sorted(map(tuple, got.collect())) == sorted(x for x in want if x[2] <= most)
        # pairs are moved after their distance is known, not before
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        assert plan.index("Aggregate") < plan.index("levenshtein") and plan.count("Aggregate") == 1


def test_similar_texts_lose_no_pair(spark, monkeypatch):
    """Texts on both sides of the length where landmarks begin, with edits at their ends, repeated parts and equal texts."""
    from seqwave.functions.editing import distance_linear
    from seqwave.operators import joins

    monkeypatch.setattr(joins, "SHORT", 40)
    monkeypatch.setattr(joins, "GRAM", 4)
    r = random.Random(4)
    made = {"", "a", "ab" * 20, "ab" * 21, "a" * 37, "a" * 44, "a" * 51}
    for size in (30, 36, 39, 40, 41, 45, 48, 60, 90, 91, 140):
        base = "".join(r.choice("abcd ") for _ in range(size))
        made.add(base)
        for _ in range(5):
            x = list(base)
            for _ in range(r.randint(1, 7)):
                at = r.choice([0, len(x) - 1, r.randrange(len(x))])
                x[at : at + 1] = r.choice(["", r.choice("abcd "), r.choice("abcd ") + x[at]])
            made.add("".join(x))
        made |= {base[3:] + "xyz", "xyz" + base[:-3], base[6:], base + "xyzxyz"}
    every = sorted(made)
    rows = spark.createDataFrame([(x,) for x in every + every[::3]], "s string").repartition(3)
    want = {(x, y, distance_linear(x, y)) for i, x in enumerate(every) for y in every[i + 1 :] if abs(len(x) - len(y)) <= 6}
    for sent in (200_000, 5):
        monkeypatch.setattr(joins, "DIGESTS_SENT", sent)
        got = joins.similar_texts(rows, 6)
        assert sorted(map(tuple, got.collect())) == sorted(x for x in want if x[2] <= 6)


def test_grams_tell_substrings_apart():
    from seqwave.operators.joins import GRAM, _Grams

    r = random.Random(6)
    text = "".join(r.choice("ab #") for _ in range(5000))
    numbers = _Grams()
    for s in (text[:40], text + text, text[7:900]):
        by_text = {s[i : i + GRAM]: int(x) for i, x in enumerate(numbers(s))}
        assert [by_text[s[i : i + GRAM]] for i in range(len(s) - GRAM + 1)] == numbers(s).tolist()
        assert len(set(by_text.values())) == len(by_text) and max(by_text.values()) >> 60


def test_an_edit_turns_four_bits_of_a_sketch_at_most():
    from seqwave.operators.joins import SKETCH, _sketch

    r = random.Random(12)
    turned = lambda a, b: sum(((x ^ y) & (1 << 64) - 1).bit_count() for x, y in zip(_sketch(a), _sketch(b), strict=True))
    text = "".join(r.choice("abcdefgh #") for _ in range(900))
    for _ in range(200):
        x, at = list(text), r.choice([0, len(text) - 1, r.randrange(len(text))])
        x[at : at + 1] = r.choice(["", r.choice("abc "), r.choice("abc ") + x[at]])
        assert turned(text, "".join(x)) <= 4
    assert len(_sketch(text)) == SKETCH and turned(text, text[::-1]) > 24


def test_near_copies_differ_behind_their_openings(spark, tmp_path):
    """Whole documents are compared: those that open alike and go on apart are no near copies."""
    import __spark_entry__

    r = random.Random(8)
    opening = "".join(r.choice("abcdefgh ") for _ in range(60))
    one, two = (opening + "".join(r.choice("abcdefgh ") for _ in range(400)) for _ in "12")
    near = one[:300] + "!" + one[301:400] + one[402:]
    docs = [(0, one), (1, two), (2, near), (3, one), (4, opening), (5, None)]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = __spark_entry__.queries()["join_self_neardup"](spark, str(tmp_path)).collect()
    x, y = sorted([one, near.replace("!", "#")])
    assert [tuple(g) for g in got] == [(x, y, 3)]
