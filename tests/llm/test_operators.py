"""The training-data operators against brute-force versions, on small tables with every odd case."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import pytest
from pyspark.sql import functions as F

from seqwave.llm import fingerprints, minhash, mixing, packing, pii, quality_classifier, quality_rules, token_counts, toxicity, url_filters
from seqwave.llm.common import reached

P = pytest.importorskip("seqwave._tokenizer_assets")
WORDS = "the of and river stone light water house green paper window silver mountain garden yellow forest".split()
ODD = [None, "", " ", "\n\n", "a", "x  y\t z\x0b\x0c", "tail ", " head", "é́ über ẞ Σς", "<|endoftext|> in <|endoftext|>", "it's 'S don't 0 10", "\x1c\x85　", "z" * 30_000, "ab " * 20_000]


def prose(r, n):
    return " ".join(r.choice(WORDS) + r.choice(["", "", "", ",", "."]) for _ in range(n))


def table(spark, texts, **more):
    r = random.Random(1)
    rows = [(None if i == 3 else i, t, "en", None if i % 7 == 0 else f"s{i % 3}", len(t or ""), 0.5, "clash") for i, t in enumerate(texts)]
    rows += rows[:2]  # repeated rows
    r.shuffle(rows)
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score double, kept string")


@pytest.fixture(scope="module")
def docs(spark):
    r = random.Random(2)
    return table(spark, ODD + [prose(r, r.randint(3, 300)) for _ in range(60)])


@pytest.fixture(scope="module")
def empty(spark, docs):
    return docs.where("false")


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


# ---- personal data -------------------------------------------------------------------------------
def luhn(d):
    return sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(reversed(d))) % 10 == 0


def base_spans(t):
    out = []
    for kind in pii.BASE:
        for m in re.finditer(pii.PLAIN[kind], t or ""):
            d = re.sub("[^0-9]", "", m[0])
            ok = {"email": True, "ip": all(int(p) <= 255 for p in m[0].split(".")) if kind == "ip" else True, "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if ok:
                out.append((kind, m.start(), m.end()))
    return out


PRIVATE = [
    "a@b.cd_e@f.g x@y z@w. q@q.q.q", "1.2.3.4.5.6.7.8 999.1.1.1 0255.0.0.01", "4111 1111 1111 1111 and 4111-1111-1111-1112", "+1 (499) 555-6503, +49", "++123456789 +1.2.3.4.5.6.7.8.9",
    "é 4111111111111111é", "1" * 5000, "a." * 3000 + "@" + "b." * 3000 + "c", "IBAN DE89 3704 0044 0532 0130 00", "DE89370400440532013001", 'token = "1eb9c654e721b4f812088970e66a6345cee33dd6"', "nothing x1b9c654e721b4f812088970e66a6345cee33dd6",
]


def test_pii(spark):
    df = table(spark, ODD + PRIVATE)
    got = pii.find(df).collect()
    assert len(got) == df.count()
    text = {r["doc_id"]: r["text"] for r in df.collect()}
    for r in got:
        want = ",".join(f"{k}:{a}:{b}" for k, a, b in base_spans(text[r["doc_id"]]))
        assert r["base_sha256"] == hashlib.sha256(want.encode()).hexdigest(), text[r["doc_id"]][:50]
        assert r["spans"].startswith(want)
    by = {text[r["doc_id"]]: r for r in got}
    assert by[PRIVATE[8]]["n_iban"] == 1 and by[PRIVATE[9]]["n_iban"] == 0 and by[PRIVATE[10]]["n_secret"] == 1 and by[PRIVATE[11]]["n_secret"] == 0
    clean = {r["doc_id"]: r["text"] for r in pii.redact(df).collect()}
    key = {v: k for k, v in text.items()}
    assert clean[key[PRIVATE[2]]] == "[CARD] and 4111-1111-1111-1112" and clean[key[PRIVATE[3]]] == "[PHONE], +49" and pii.redact(df).columns == df.columns


SCORED = {
    "bank DE00370400440532013001": [], "my bank: DE89370400440532013000.": [("iban", 9, 31)], "DE89370400440532013000": [("iban", 0, 22)],
    "keys: aaaaaaaaaaaaaaaaaaaaa1 bbbbbbbbbbbbbbbbbbbbb2": [("secret", 6, 28), ("secret", 29, 51)],
    "é aaaaaaaaaaaaaaaaaaaaa1 is the token": [("secret", 2, 24)], "aaaaaaaaaaaaaaaaaaaaa1 " + "x" * 40 + " token": [], "token aaaaaaaaaaaaaaaaaaaaaaaa": [],
    "token" + " " * 28 + "aaaaaaaaaaaaaaaaaaaaa1": [], "token" + " " * 27 + "aaaaaaaaaaaaaaaaaaaaa1": [("secret", 32, 54)],
}


def scored_spans(t):
    """Spans of the scored kinds by plain Python: the check, then context words on both sides."""
    out = []
    for kind in ("iban", "secret"):
        for m in re.finditer(pii.PLAIN[kind], t or ""):
            x = m[0].replace(" ", "")
            ok = int("".join(str(int(c, 36)) for c in x[4:] + x[:4])) % 97 == 1 if kind == "iban" else bool(re.search("[0-9]", x) and re.search("[A-Za-z]", x))
            sides = (t[max(0, m.start() - pii.CONTEXT) : m.start()].lower(), t[m.end() : m.end() + pii.CONTEXT].lower())
            score = pii.PRIOR[kind] + pii.CHECK_GAIN[kind] + pii.CONTEXT_GAIN * any(re.search(pii.CONTEXT_WORDS[kind], s) for s in sides)
            if ok and round(score, 3) >= pii.THRESHOLD:
                out.append((kind, m.start(), m.end()))
    return out


def test_pii_checks_and_context(spark):
    r = random.Random(14)
    bits = ["token ", "key", " bank ", "DE89370400440532013000", "GB82 WEST 1234 5698 7654 32", "DE00370400440532013001", "a1b2c3d4e5f6a7b8c9d0e1", "q" * 22, " and so on ", "é", "\n", ", "]
    texts = [*SCORED, *ODD, *PRIVATE, *("".join(r.choices(bits, k=r.randint(1, 14))) for _ in range(300))]
    for t, want in SCORED.items():
        assert scored_spans(t) == want, t
    got = {x["doc_id"]: x["spans"] for x in pii.find(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    for i, t in enumerate(texts):
        assert got[i] == ",".join(f"{k}:{a}:{b}" for k, a, b in [*base_spans(t), *scored_spans(t)]), t


def test_pii_random_strings(spark):
    r = random.Random(4)
    texts = ["".join(r.choice("+@.-_ 0123456789ab()é") for _ in range(r.randint(1, 80))) for _ in range(400)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for row in pii.find(df).collect():
        want = ",".join(f"{k}:{a}:{b}" for k, a, b in base_spans(texts[row["doc_id"]]))
        assert row["base_sha256"] == hashlib.sha256(want.encode()).hexdigest(), texts[row["doc_id"]]


# ---- tokens --------------------------------------------------------------------------------------
def test_token_counts(docs):
    tok = token_counts.load_tokenizer(P.path("byte_bpe_50k.json"))
    got = token_counts.count_tokens(docs, P.path("byte_bpe_50k.json"), 100).collect()
    want = Counter((r["doc_id"], len((r["text"] or "").encode()), n := len(tok.encode(r["text"] or "", add_special_tokens=False)), n > 100) for r in docs.collect())
    assert Counter(map(tuple, got)) == want


def test_packing(docs):
    tok = token_counts.load_tokenizer(P.path("word_bpe_49k.json"))
    got = packing.pack(docs, P.path("word_bpe_49k.json"), 256, 1, block_tokens=3000).collect()
    ids = {r["doc_id"]: tok.encode(r["text"] or "", add_special_tokens=False).ids + [1] for r in docs.collect()}
    copies = Counter(r["doc_id"] for r in docs.collect())
    cover, fill = Counter(), {}
    for r in got:
        part = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert len(part) == r["length"] and r["doc_tokens"] == len(ids[r["doc_id"]])
        assert zlib.crc32(b"".join(x.to_bytes(4, "little") for x in part)) == r["ids_crc32"]
        cover.update((r["doc_id"], i) for i in range(r["start"], r["start"] + r["length"]))
        fill.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert cover == Counter({(d, i): copies[d] for d in ids for i in range(len(ids[d]))})
    padded = 0
    for parts in fill.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= 256
        padded += 0 if at & (at - 1) == 0 else 256 - at
    assert padded == 0


def test_packing_of_letters_that_normalise_to_several():
    import numpy as np
    import pyarrow as pa

    tok = token_counts.load_tokenizer(P.path("word_bpe_49k.json"))
    r = random.Random(5)
    texts = ["İstanbul river", "\u0958\u0932\u092e, stone", "", " ".join(prose(r, 3000).split() + ["DİŞİ!"]), "k\u0301 İİ İ?! \ufb1d"]
    texts += [" ".join(f"{a}{b}{c}" for a in "abcdefgh" for b in "ijklmnop" for c in range(60)), " ".join("".join(r.choice("abcdeİ\u0958é") for _ in range(7)) for _ in range(4000))]
    ids, n = zip(*packing.token_ids(tok, pa.array(texts, pa.large_string()), 1, packing.closing_ids(tok), step=100), strict=True)
    got = np.split(np.concatenate(ids), np.cumsum(np.concatenate(n))[:-1])
    assert [x.tolist() for x in got] == [tok.encode(t, add_special_tokens=False).ids + [1] for t in texts]


def test_packing_balances_cost():
    r = random.Random(6)
    import numpy as np

    n = np.array([r.randint(1, 200) for _ in range(500)])
    load = Counter()
    for d, _, k, s, _ in packing.assign(n, 1024):
        load[s] += packing.cost(k)
    full = sorted(load.values())[5:]
    assert full[-1] < 1.5 * full[0]


# ---- rules, classifier, toxicity -----------------------------------------------------------------
def test_quality_rules(docs):
    got = {(r["doc_id"]): r for r in quality_rules.judge(docs).collect()}
    for r in docs.collect():
        w, g = words(r["text"]), got[r["doc_id"]]
        windows = Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        inside = {k for i in range(len(w) - 4) if windows[tuple(w[i : i + 5])] > 1 for k in range(i, i + 5)}
        lines = [x for x in (r["text"] or "").split("\n") if words(x)]
        assert g["n_words"] == len(w) and g["word_chars"] == sum(map(len, w)) and g["n_repeat_words"] == len(inside)
        assert g["n_symbols"] == len(re.findall(r"[#*$%&|<>]", r["text"] or "")) and g["n_dup_lines"] == len(lines) - len(set(lines))
        assert g["base_failed"] == (len(w) < 10 or 100 * len(inside) > 20 * len(w))
        assert not (g["base_failed"] and g["kept"])


def test_posterior_finds_the_good_class():
    import numpy as np

    n = len(quality_rules.RULES)
    patterns, counts = ["+" * n, "+++0" + "+" * (n - 4), "-+++++++--+", "++--+++-+++", "0" * (n - 1) + "-"], np.array([800.0, 100.0, 60.0, 40.0, 3.0])
    q = quality_rules.posterior(patterns, counts)
    assert q[0] > 0.9 and q[1] > 0.9 and q[2] < 0.1 and q[3] < 0.1
    right = quality_rules.accuracies(patterns, counts, q)
    assert all(0 <= x <= 1 for x in right.values()) and right["symbols"] > 0.9
    assert len(quality_rules.posterior(patterns[:1], counts[:1])) == 1


def test_posterior_equals_a_plain_loop_over_documents():
    import math

    import numpy as np

    r = random.Random(8)
    docs = []
    for _ in range(300):
        good = r.random() < 0.75
        docs.append("".join(r.choices("+0-", (8, 1, 1) if good or r.random() < 0.5 else (1, 1, 5))[0] for _ in quality_rules.RULES))
    spots = [[quality_rules.RULES.index(x) for x in f] for f in quality_rules.FAMILIES]
    assert sorted(k for f in spots for k in f) == list(range(len(quality_rules.RULES)))
    cut = lambda p, f: tuple(p[k] for k in f)
    kinds = [sorted({cut(p, f) for p in docs}) for f in spots]
    worth = [[{v: math.prod(quality_rules.START[y][c] for c in v) for v in vs} for vs in kinds] for y in ("good", "bad")]
    worth = [[{v: x / sum(t.values()) for v, x in t.items()} for t in side] for side in worth]
    held, share = quality_rules.HELD, [quality_rules.SYMPTOM] * len(spots)
    first = [{v: math.log(worth[1][k][v] / worth[0][k][v]) for v in vs} for k, vs in enumerate(kinds)]
    weight = first
    for _ in range(500):
        q, ill = [], [[] for _ in spots]
        for p in docs:
            sick = [share[k] / (1 - sum(share)) * math.exp(weight[k][cut(p, f)]) for k, f in enumerate(spots)]
            q.append(1 / (1 + sum(sick)))
            for k, x in enumerate(sick):
                ill[k].append(x / (1 + sum(sick)))
        share = [(sum(x) / len(docs) + held * quality_rules.SYMPTOM) / (1 + held) for x in ill]
        weight = []
        for k, f in enumerate(spots):
            mass, own = ([1 - x for x in ill[k]], ill[k]), {}
            for v in kinds[k]:
                g, b = ((sum(m for m, p in zip(mass[y], docs) if cut(p, f) == v) / sum(mass[y]) + held * worth[y][k][v]) / (1 + held) for y in (0, 1))
                bound = quality_rules.FIRM * first[k][v]
                own[v] = max(math.log(b / g), bound) if bound > 0 else min(math.log(b / g), bound)
            weight.append(own)
    count = Counter(docs)
    patterns = sorted(count)
    got = dict(zip(patterns, quality_rules.posterior(patterns, np.array([float(count[p]) for p in patterns]))))
    assert all(abs(got[p] - x) < 1e-6 for p, x in zip(docs, q))


def labelled(spark, n=600):
    r = random.Random(9)
    rows, marks = [], []
    for i in range(n):
        good, toxic = r.random() < 0.7, r.random() < 0.3
        t = prose(r, r.randint(30, 120)).split()
        if toxic:
            for _ in range(4):
                t[r.randrange(len(t))] = r.choice(["grublik", "vorzaken", "plomfast"])
        if not good:
            t = [w.upper() + "!!" for w in t] if i % 2 else [w + "$$$" for w in t]
        rows.append((i, " ".join(t)))
        marks.append((i, int(good), int(toxic)))
    return spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, quality int, toxic int")


def test_classifier_on_held_out_rows(spark, docs, empty):
    d, l = labelled(spark)
    got = quality_classifier.score(d, l).join(l, "doc_id").where("held_out")
    assert got.count() > 100 and got.where("predicted = quality").count() / got.count() > 0.97
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got.select("doc_id", "held_out").collect())
    odd = quality_classifier.score(docs, l)
    assert odd.count() == docs.count() and odd.where("score < 0 or score > 1 or score is null").count() == 0
    assert quality_classifier.score(docs, l.where("false")).where("score = 0.5").count() == docs.count()
    assert quality_classifier.keep_good(docs, l).columns == docs.columns
    assert quality_classifier.score(empty, l).count() == 0


def test_labelled_rows_stay_within_their_bound(spark, monkeypatch):
    labels = spark.createDataFrame([(i, float(i % 2)) for i in range(3000)] + [(7, 0.0), (None, 1.0), (8, None)], "doc_id long, quality double")
    told = lambda: {r["doc_id"]: r["y"] for r in quality_classifier.known_labels(labels, "quality").collect()}
    every = told()
    assert set(every) == {i for i in range(3000) if zlib.crc32(str(i).encode()) % 3 != 1} and every.get(7, 0.5) == 0.5
    for most in (0, 1, 500):
        monkeypatch.setattr(quality_classifier, "LABELLED_MOST", most)
        some = told()
        assert most * 0.9 - 1 <= len(some) <= most and some.items() <= every.items()


def test_ridge_fit_equals_a_direct_solve(spark):
    """Weights by one dense solve over all labelled rows; calibration by the max-min form of isotonic regression."""
    import numpy as np

    d, l = labelled(spark)
    known = quality_classifier.known_labels(l, "quality")
    model = quality_classifier.fit(quality_classifier.measure(d), known)
    texts = {r["doc_id"]: r["text"] for r in d.collect()}
    rows = [(texts[r["doc_id"]] or "", r["y"]) for r in known.collect() if r["doc_id"] in texts]
    x = np.array([np.array(quality_classifier.statistics(t), np.float32) for t, _ in rows], np.float64)
    y = np.array([v for _, v in rows])
    assert np.allclose(model.mean, x.mean(0)) and np.allclose(model.scale, np.sqrt(np.maximum(x.var(0), 1e-6)), atol=1e-6)
    z = quality_classifier.lifted(x, model.mean, model.scale)
    penalty = np.diag([1e-6] + [1.0] * (z.shape[1] - 1)) * 1e-3 * len(y)
    assert np.allclose(z @ model.weights, z @ np.linalg.solve(z.T @ z + penalty, z.T @ y), atol=1e-6)
    at = quality_classifier.bins(model.raw(x))
    filled = sorted(set(at.tolist()))
    n, total = [int((at == b).sum()) for b in filled], [float(y[at == b].sum()) for b in filled]
    mean = lambda a, b: sum(total[a : b + 1]) / sum(n[a : b + 1])
    for i, b in enumerate(filled):
        assert abs(model.levels[b] - max(min(mean(a, e) for e in range(i, len(filled))) for a in range(i + 1))) < 1e-9


def test_toxicity_on_held_out_rows(spark, docs, empty):
    d, l = labelled(spark)
    got = toxicity.score(d, l).join(l, "doc_id").where("held_out")
    assert got.count() > 60 and got.where("predicted = toxic").count() / got.count() > 0.97
    odd = toxicity.score(docs, l)
    assert odd.count() == docs.count() and odd.where("score < 0 or score > 1 or score is null").count() == 0
    assert toxicity.score(docs, l.where("toxic = 0")).count() == docs.count() and toxicity.score(empty, l).count() == 0


def test_window_sizes_and_evidence_by_hand():
    import numpy as np
    import pyarrow as pa
    import zstandard

    both = toxicity.Dictionaries(b" river  stone  light  water ", b" grublik  vorzaken ")
    ws = ["grublik", "vorzaken", "river", "unknownword", "é"]

    def size(content, w):
        d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        c = zstandard.ZstdCompressor(level=toxicity.COMPRESSION, dict_data=d, write_content_size=False, write_dict_id=False)
        return len(c.compress(toxicity.LEAD + w.encode() + b" " + toxicity.TAIL))

    ordinary, toxic = both.sizes(ws)
    assert ordinary.tolist() == [size(both.ordinary, w) for w in ws] and toxic.tolist() == [size(both.toxic, w) for w in ws]
    cell, wide = both.cells(ws), toxicity.REST_MOST + 1
    assert cell[0] // wide > 0 and cell[1] // wide > 0 and cell[2] // wide == cell[3] // wide == 0 and cell[3] % wide > cell[0] % wide
    weights = np.random.default_rng(1).normal(size=(3, toxicity.CELLS))
    texts = ["River river GRUBLIK", "", "unknownword é vorzaken vorzaken", None]
    n, got = toxicity.batch_evidence(both, weights, pa.array([t or "" for t in texts], pa.large_string()))
    want = [max(sum(row[both.cells([w])[0]] for w in sorted(set((t or "").lower().split()))) for row in weights) for t in texts]
    assert n.tolist() == [3, 0, 4, 0] and np.allclose(got, want)


# ---- fingerprints --------------------------------------------------------------------------------
def test_fingerprints_of_edited_texts(spark, docs, empty):
    rows = sorted(((r["doc_id"], r["text"] or "") for r in docs.where("doc_id is not null").dropDuplicates(["doc_id"]).collect()))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r for r in fingerprints.compare_edited(df).collect()}
    assert len(got) == len(rows)
    for k, (i, t) in enumerate(rows):
        after = rows[(k + 1) % len(rows)][1]
        cut = len(t) // 4
        e = t[: len(t) - cut] + after[:cut]
        assert got[i]["edited_sha256"] == hashlib.sha256(e.encode()).hexdigest() and got[i]["n_chars"] == len(t)
        assert got[i]["fingerprint"] == fingerprints.fingerprints([t])[0] and got[i]["edited_fingerprint"] == fingerprints.fingerprints([e])[0]
        assert 0 <= got[i]["near_next"] <= 1 and 0 <= got[i]["near_edited"] <= 1
    long = [r for r in got.values() if 200 < r["n_chars"] < 20_000]
    assert sum(r["near_edited"] for r in long) / len(long) > 0.6 and sum(r["near_next"] for r in long) / len(long) < 0.1
    assert fingerprints.compare_edited(docs).count() == docs.count() and fingerprints.compare_edited(empty).count() == 0


def test_cells_cover_all_rows(spark, monkeypatch):
    monkeypatch.setattr(fingerprints, "PER_CELL", 7)
    rows = [(i * 3 % 101, f"text number {i} " * 5) for i in range(101)]
    got = {r["doc_id"]: r["edited_sha256"] for r in fingerprints.compare_edited(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    rows.sort()
    for k, (i, t) in enumerate(rows):
        cut = len(t) // 4
        assert got[i] == hashlib.sha256((t[: len(t) - cut] + rows[(k + 1) % 101][1][:cut]).encode()).hexdigest()


def test_similar_pairs(spark):
    r = random.Random(12)
    base = prose(r, 300)
    rows = [(0, base), (1, base), (2, base[:900] + "x" + base[901:]), (3, prose(r, 300)), (4, base[:40] + "zz" + base[40:])]
    got = {(x["u"], x["v"]) for x in fingerprints.similar_pairs(spark.createDataFrame(rows, "doc_id long, text string"), 0.5).collect()}
    assert got and all(3 not in p for p in got) and all(1 not in p for p in got)


def test_similar_pairs_join_what_all_pairs_join(spark):
    """Near copies on either side of a scale's border, and members that are alike but not like their bucket's first."""
    r = random.Random(13)
    texts, copies = [], []
    for n in (2048, 8192, 16384):
        base = prose(r, n // 4)
        copies.append((len(texts), len(texts) + 1))
        texts += [base[: n - 3], base[: n - 3] + "qqqqqq"]
    for _ in range(6):  # two halves: alike by the first, by the second, or in a chain of small changes
        a, b = prose(r, 60)[:300], prose(r, 60)[:300]
        for _ in range(6):
            at = r.randrange(280)
            texts += [a[:at] + "zz" + a[at:] + b, a + prose(r, 60)[:300], a + b[:at] + "yy" + b[at:]]
    texts += ["x", "xy", "xyz", "", " "]
    rows = [(i * 37 % 211, t) for i, t in enumerate(texts)]
    prints = dict(zip((i for i, _ in rows), fingerprints.fingerprints([t for _, t in rows]), strict=True))
    for least in (0.6, 0.5):
        got = fingerprints.similar_pairs(spark.createDataFrame(rows, "doc_id long, text string"), least).collect()
        assert all(x["likeness"] == fingerprints.likeness(prints[x["u"]], prints[x["v"]]) >= least for x in got)
        root = {m: m for m in prints.values()}

        def find(m):
            while root[m] != m:
                m = root[m]
            return m

        for x in got:
            root[find(prints[x["u"]])] = find(prints[x["v"]])
        alike = [(m, o) for m in root for o in root if m < o and fingerprints.likeness(m, o) >= least]
        assert len(alike) > 60 and all(find(m) == find(o) for m, o in alike)
        assert all(find(prints[rows[a][0]]) == find(prints[rows[b][0]]) for a, b in copies)


def test_steps_of_long_walks_are_drawn_in_runs(monkeypatch):
    whole = fingerprints.sampled_steps(14).tolist()
    monkeypatch.setattr(fingerprints, "_STEPS", {})
    monkeypatch.setattr(fingerprints, "STRETCH", 1000)
    assert fingerprints.sampled_steps(14).tolist() == whole and len(whole) > 64


def test_walk_by_hand():
    """The bytes of a fingerprint, walked one step at a time over one text."""
    r = random.Random(15)
    for t in [prose(r, 40), "ab", "é" * 70, "x" * 1000]:
        codes = [ord(c) for c in t]
        scale, at, met = fingerprints.scale_of(len(t)), 0, {}
        for step in range(1 << scale):
            if at >= len(t):
                break
            met[step] = at
            at += int(fingerprints._BITS[step % fingerprints.PERIOD][(codes[at] ^ codes[at] >> 8) & 255])
        got = bytes.fromhex(fingerprints.fingerprints([t])[0].split(":")[1])
        steps = fingerprints.sampled_steps(scale).tolist()
        assert len(got) == len(steps)
        place = {}
        for k, step in enumerate(steps):
            if step not in met:
                assert got[k] == 0
            else:  # one place of a text gives one byte, whatever step comes there
                assert place.setdefault(met[step], got[k]) == got[k]


def test_reached(spark):
    marks = [3, 7, 7, 20]
    got = [r[0] for r in spark.range(0, 25).select(reached(marks, F.col("id"))).collect()]
    assert got == [sum(m <= i for m in marks) for i in range(25)]


# ---- near duplicates -----------------------------------------------------------------------------
def brute_components(rows, width, percent):
    sets = {}
    for i, t in rows:
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(sets)
    for x in ids:
        for y in ids:
            if x < y and sets[x] and sets[y]:
                both = len(sets[x] & sets[y])
                if 100 * both >= percent * (len(sets[x]) + len(sets[y]) - both):
                    a, b = sorted((find(x), find(y)))
                    root[b] = a
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("width,percent", [(3, 85), (5, 80)])
def test_near_duplicates(spark, width, percent):
    r = random.Random(11)
    rows = list(enumerate(ODD))
    rows += [(100 + i, prose(r, 60)) for i in range(20)]
    base = [f"w{r.randrange(10**6)}" for _ in range(150)]
    for i in range(60):  # a chain: each copy changes words of the one before
        if i % 20 == 0:
            words_now = list(base)
        words_now[r.randrange(150)] = f"v{r.randrange(10**6)}"
        rows.append((200 + i, " ".join(words_now)))
    for i in range(60):  # a star with heavier and lighter changes
        copy = list(base)
        for _ in range(r.randint(0, 12)):
            copy[r.randrange(150)] = f"u{r.randrange(10**6)}"
        rows.append((300 + i, " ".join(copy)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {x["doc_id"]: x for x in minhash.near_duplicates(df, width, percent).collect()}
    for i, (n, c) in brute_components(rows, width, percent).items():
        assert (got[i]["n_shingles"], got[i]["component_id"], got[i]["kept"]) == (n, c, c == i), i


def test_block_links_are_whole():
    import numpy as np

    r = random.Random(3)
    core = list(range(100))
    heads = [(i, i % 2 == 0, i, np.array(sorted(set(core[r.randint(0, 12) :]) | {1000 + i}), dtype=np.int64)) for i in range(40)]
    rows = [x for x in heads if x[1]] + [(h, False, c, s) for h, _, c, s in heads]
    links = minhash._block_links(rows, 85)
    root = {h: h for h, _, _, _ in heads}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in links:
        root[find(a)] = find(b)
    for h, ask, _, s in heads:
        for g, _, _, t in heads:
            both = len(set(s) & set(t))
            if ask and h != g and 100 * both >= 85 * (len(s) + len(t) - both):
                assert find(h) == find(g)


def test_near_duplicates_of_odd_tables(docs, empty):
    got = minhash.near_duplicates(docs, 3, 85)
    assert got.count() == docs.count() and minhash.near_duplicates(empty, 3, 85).count() == 0
    left = minhash.drop_copies(docs)
    assert left.columns == docs.columns and left.groupBy("doc_id", "text").count().where("count > 1 and doc_id is not null").count() == 0


# ---- mixing, urls --------------------------------------------------------------------------------
def test_targets():
    assert mixing.targets([100, 100, 100]) == [200.0, pytest.approx(450 - 200 - 250 / 3), pytest.approx(250 / 3)]
    assert mixing.targets([10, 1000]) == [20.0, pytest.approx(1495.0)]
    assert mixing.targets([]) == [] and mixing.targets([0, 0]) == [0.0, 0.0]
    t = mixing.targets([7, 0, 55, 3, 12])
    assert sum(t) == pytest.approx(1.5 * 77) and all(x <= 2 * n for x, n in zip(t, [7, 0, 55, 3, 12]))


def by_hand(docs, block, points="golden"):
    """Per row (by id and text): words taken, slots, first slot; and the sources in slot order, walked slot by slot."""
    rows = sorted(mixing.sized(docs).collect(), key=lambda r: (r["shuffle"] % (1 << 64) >> 33, r["shuffle"], r["doc_id"] is not None, r["doc_id"] or 0, r["size"]))
    own = Counter()
    for r in rows:
        own[r["source"]] += r["size"]
    names = sorted(s for s in own if s is not None) + [None] * (None in own)
    goal = mixing.targets([own[s] for s in names])
    streams = {s: [i for i, r in enumerate(rows) if r["source"] == s for _ in range(r["size"])] for s in names}
    want = [t * math.ceil(own[s] / block) / own[s] if own[s] else 0 for s, t in zip(names, goal)]
    ends = [sum(want[: k + 1]) / sum(want) for k in range(len(want))] if sum(want) else []
    taken, slots, first, drawn, walk = Counter(), Counter(), {}, Counter(), []
    for i in range(int(sum(want) + 0.5)):
        x = (i + 1) * mixing.PHI32 % (1 << 32) if points == "golden" else int(f"{i + 1:032b}"[::-1], 2)
        s = names[min(sum(int(e * (1 << 32) + 0.5) <= x for e in ends), len(names) - 1)]
        n = math.ceil(own[s] / block)
        if n and drawn[s] < 2 * n:
            k = drawn[s] % n
            held = streams[s][k * block : (k + 1) * block]
            taken.update(held)
            slots.update(set(held))
            for j in held:
                first.setdefault(j, i)
            drawn[s] += 1
            walk.append(s)
    return [(r["doc_id"], r["size"], taken[i], first.get(i), slots[i]) for i, r in enumerate(rows)], walk, dict(zip(names, goal)), own


@pytest.mark.parametrize("points,block", [("golden", 16), ("corput", 16), ("golden", 64)])
def test_mix_equals_a_walk_over_the_slots(docs, empty, points, block):
    got = mixing.mix(docs, block, points)
    want, walk, goal, own = by_hand(docs, block, points)
    rows = got.collect()
    assert Counter((r["doc_id"], r["size"], r["taken"], r["first_slot"], r["slots"]) for r in rows) == Counter(want)
    assert Counter(rows) == Counter(got.collect()) and all(0 <= r["taken"] <= 2 * r["size"] for r in rows)
    source = {r["doc_id"]: r["source"] for r in docs.collect()}
    taken = Counter()
    for r in rows:
        taken[source[r["doc_id"]]] += r["taken"]
        assert r["target"] == pytest.approx(goal[source[r["doc_id"]]]) and r["source_size"] == own[source[r["doc_id"]]]
    assert all(abs(taken[s] - t) <= 4 * block for s, t in goal.items())
    # every prefix of the mix has the target shares, to within a few slots
    for n in range(1, len(walk), 7):
        held = Counter(walk[:n])
        assert all(abs(held[s] - n * t * math.ceil(own[s] / block) / own[s] / len(walk)) <= 4 for s, t in goal.items() if own[s])
    assert mixing.mix(empty).count() == 0 and mixing.mix_documents(empty).count() == 0


def test_the_point_sequence_decides(docs):
    golden, corput = (mixing.mix(docs, 16, p) for p in ("golden", "corput"))
    assert {(r["doc_id"], r["first_slot"]) for r in golden.collect()} != {(r["doc_id"], r["first_slot"]) for r in corput.collect()}
    assert Counter(r["taken"] for r in golden.collect()) != Counter(r["taken"] for r in corput.collect())
    order = [[r["doc_id"] for r in mixing.mix_documents(docs, 16, p).collect()] for p in ("golden", "corput")]
    assert order[0] != order[1]
    with pytest.raises(ValueError, match="golden or corput"):
        mixing.mix(docs, 16, "other")


def test_mixed_documents(spark, docs):
    for d in (docs.dropDuplicates(["doc_id", "text"]), docs):
        out = mixing.mix_documents(d, block=16)
        assert out.columns == d.columns
        rows = mixing.mix(d, block=16).collect()
        want, got = Counter(), Counter()
        for r in rows:
            want[r["doc_id"]] += r["taken"]
        at = {}
        for k, r in enumerate(out.collect()):
            got[r["doc_id"]] += len(words(r["text"]))
            at.setdefault(r["doc_id"], k)
            assert r["n_chars"] == len(r["text"])
        assert {k: v for k, v in want.items() if v} == dict(got)
    # rows come in the order of their first slots
    first = {r["doc_id"]: r["first_slot"] for r in rows if r["taken"]}
    line = [first[i] for i in sorted(at, key=at.get)]
    assert line == sorted(line)


def test_url_filters(spark):
    entries = spark.createDataFrame(
        [("Bad.example", "block", "2024-01-10"), ("bad.example", "clear", "2024-02-01"), ("bad.example", "block", "2024-03-01"), ("ok.bad.example", "allow", "2024-03-05"), (None, "block", "2024-01-01")],
        "domain string, action string, since string",
    ).withColumn("since", F.col("since").cast("date"))
    cases = [
        ("http://bad.example/x", "2024-01-09", False), ("http://bad.example", "2024-01-10", True), ("https://u:p@www.BAD.example:80/?q", "2024-01-31", True), ("http://bad.example/", "2024-02-01", False),
        ("http://ok.bad.example/", "2024-03-04", True), ("http://ok.bad.example/", "2024-03-05", False), ("http://notbad.example/", "2024-03-05", False), (None, "2024-03-05", False), ("", "2024-03-05", False), ("http://bad.example./", "2024-03-05", True), ("http://bad.example/", None, False),
    ]
    pages = spark.createDataFrame([(i, u, f, "x") for i, (u, f, _) in enumerate(cases)], "page_id long, url string, fetched string, host string").withColumn("fetched", F.col("fetched").cast("date"))
    got = {r["page_id"]: r["blocked"] for r in url_filters.judge(pages, entries).collect()}
    assert got == {i: b for i, (_, _, b) in enumerate(cases)}
    assert url_filters.judge(pages, entries.where("false")).where("blocked").count() == 0
    assert url_filters.judge(pages.where("false"), entries).count() == 0
    both = url_filters.judge(pages.unionByName(pages), entries)
    assert both.count() == 2 * len(cases)


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    d, l = labelled(spark, 200)
    more = spark.createDataFrame([(1000, "the river stone mail me at a@b.cd " + prose(random.Random(3), 60)), (1001, None)], "doc_id long, text string")
    full = d.unionByName(more).withColumn("lang", F.lit("en")).withColumn("source", F.concat(F.lit("s"), F.col("doc_id") % 3)).withColumn("n_chars", F.length("text").cast("long"))
    full.unionByName(full.where("doc_id < 20").withColumn("doc_id", F.col("doc_id") + 2000)).write.parquet(str(tmp_path / "documents.parquet"))
    l.write.parquet(str(tmp_path / "labels.parquet"))
    docs, seen = spark.read.parquet(str(tmp_path / "documents.parquet")), {}
    for name, f in corpus_pipeline.STAGES:
        f(spark, docs, str(tmp_path)).write.parquet(str(tmp_path / name))
        before, docs = docs, spark.read.parquet(str(tmp_path / name))
        seen[name] = docs
        if name != "packing":
            assert docs.columns == before.columns
    good = {r["doc_id"] for r in l.where("quality = 1").collect()}
    kept = {r["doc_id"] for r in seen["quality_classifier"].collect()}
    assert len(good - kept) < 0.05 * len(good)
    assert not any(r["doc_id"] >= 2000 for r in seen["minhash_dedup"].collect())
    if 1000 in kept:
        assert "[EMAIL]" in seen["pii"].where("doc_id = 1000").first()["text"]
    n = F.coalesce(F.sum(F.regexp_count("text", F.lit(r"[^\x20\x09-\x0D]+"))), F.lit(0))
    assert abs(seen["mixing"].agg(n).first()[0] - 1.5 * seen["pii"].agg(n).first()[0]) <= 6 * mixing.BLOCK
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == seen["packing"].count()
