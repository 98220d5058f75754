"""Personal data: patterns propose spans, checksums confirm them, context words move the score.

Only DataFrame functions are used.  Spans are in code points, end exclusive.  Four base kinds
(``email ip card phone``) follow fixed patterns and checks and are always kept; further kinds
(``iban`` by mod-97, ``secret`` keys by letters and digits) must pass their check and are kept when their
score reaches ``THRESHOLD``: a prior, plus the check's gain, plus ``CONTEXT_GAIN`` if one of the kind's
context words stands in the ``CONTEXT`` code points before the span or behind it, whatever else they hold.

Defined cases: null text counts as empty (no spans; ``redact`` leaves it null); null ``doc_id`` and
repeated rows are handled row by row; an empty table gives an empty result; ``find`` ignores extra
columns, ``redact`` keeps them as they are.

The patterns use possessive loops, which Java runs without recursion, and start only at the head of a
run (or where the last match ended), so very long runs take linear time; they match exactly what the
plain forms in ``PLAIN`` match.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "iban", "secret")
#: Fixed patterns, in RE2 and Python form.
PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
    "iban": r"[A-Z]{2}[0-9]{2}(\x20?[A-Z0-9]{4}){2,7}(\x20?[A-Z0-9]{1,3})?",
    "secret": r"[A-Za-z0-9_]{20,}",
}
_FAST = PLAIN | {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9]++(?:[\x20-][0-9]++)*+",
    "secret": r"[A-Za-z0-9_]{20,}+",
}
#: A text without this can hold no span of the kind.
_NEEDS = {"email": "@", "phone": "+"}
PART = "0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])"
IP_PARTS = rf"^{PART}\.{PART}\.{PART}\.{PART}$"
CONTEXT = 32
CONTEXT_WORDS = {"iban": "iban|account|konto|bank", "secret": "token|secret|passw|api|key|credential"}
PRIOR = {"iban": 0.3, "secret": 0.2}
CHECK_GAIN = {"iban": 0.5, "secret": 0.2}
CONTEXT_GAIN = 0.4
THRESHOLD = 0.6
_SPAN = "array<struct<kind:string,start:int,end:int>>"


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, "[^0-9]", "")


def mod97(x: Column) -> Column:
    """Remainder of the rearranged account number, letters as 10 to 35; 1 is valid."""
    plain = F.replace(x, F.lit(" "), F.lit(""))
    turned = F.concat(F.substring(plain, 5, 64), F.substring(plain, 1, 4))
    signs = F.split(turned, "")

    def step(acc: Column, c: Column) -> Column:
        code = F.ascii(c)
        return F.when(code >= 65, (acc * 100 + code - 55) % 97).when(code >= 48, (acc * 10 + code - 48) % 97).otherwise(acc)

    return F.aggregate(signs, F.lit(0), step)


def _checked(kind: str, x: Column) -> Column:
    n = F.length(_digits(x))
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        return x.rlike(IP_PARTS)
    if kind == "card":
        return n.between(13, 19) & F.call_function("luhn_check", _digits(x))
    if kind == "phone":
        return n.between(9, 15)
    if kind == "iban":
        return mod97(x) == 1
    return x.rlike("[0-9]") & x.rlike("[A-Za-z]")


def _kept(kind: str, x: Column, before: Column, behind: Column) -> Column:
    """All kinds by their check; those that are not base kinds by their score too."""
    if kind in BASE:
        return _checked(kind, x)
    near = F.lower(before).rlike(CONTEXT_WORDS[kind]) | F.lower(behind).rlike(CONTEXT_WORDS[kind])
    score = F.lit(PRIOR[kind] + CHECK_GAIN[kind]) + F.when(near, CONTEXT_GAIN).otherwise(0.0)
    return _checked(kind, x) & (F.round(score, 3) >= THRESHOLD)


def _spans(kind: str, found: Column, pieces: Column) -> Column:
    """Walk over matches and the text between them, keeping the spans that pass.

    The walk carries the last ``CONTEXT`` code points along; what follows a match is put together from the
    next pieces and matches (three matches of a scored kind are longer than the context), so no span
    is looked up in the whole text.
    """
    none = F.array().cast(_SPAN)
    scored = kind not in BASE
    part = lambda xs, i: F.coalesce(F.get(xs, i), F.lit(""))

    def pair(i: Column) -> Column:
        behind = F.concat(*[p for k in (1, 2, 3) for p in (part(pieces, i + k), part(found, i + k))]) if scored else F.lit("")
        return F.struct(F.get(found, i).alias("hit"), F.get(pieces, i).alias("piece"), F.substring(behind, 1, CONTEXT).alias("behind"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["pos"] + F.length(x["piece"])
        end = start + F.length(x["hit"])
        span = F.array(F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end")))
        before = F.substring(F.concat(acc["tail"], x["piece"]), -CONTEXT, CONTEXT) if scored else F.lit("")
        tail = F.substring(F.concat(acc["tail"], x["piece"], x["hit"]), -CONTEXT, CONTEXT) if scored else F.lit("")
        kept = _kept(kind, x["hit"], before, x["behind"])
        return F.struct(end.alias("pos"), tail.alias("tail"), F.when(kept, F.concat(acc["out"], span)).otherwise(acc["out"]).alias("out"))

    pairs = F.transform(F.sequence(F.lit(0), F.size(found) - 1), pair)
    walked = F.aggregate(pairs, F.struct(F.lit(0).alias("pos"), F.lit("").alias("tail"), none.alias("out")), step, lambda acc: acc["out"])
    return F.when(F.size(found) == 0, none).otherwise(walked)


def with_spans(df: DataFrame, text: Column, name: str) -> DataFrame:
    """``df`` with column ``name``: a struct with one array of spans for each kind."""
    t = f"__{name}_text"
    df = df.withColumn(t, F.coalesce(text, F.lit("")))
    cols = {}
    for kind in KINDS:
        pattern, some = _FAST[kind], F.col(t).contains(_NEEDS[kind]) if kind in _NEEDS else F.lit(True)
        cols[f"__{name}_f_{kind}"] = F.when(some, F.regexp_extract_all(F.col(t), F.lit(pattern), F.lit(0))).otherwise(F.array().cast("array<string>"))
    df = df.withColumns(cols)
    # the text is split only for kinds that were found in it
    df = df.withColumns({f"__{name}_p_{kind}": F.when(F.size(f"__{name}_f_{kind}") > 0, F.split(F.col(t), _FAST[kind], -1)) for kind in KINDS})
    out = F.struct(*[_spans(kind, F.col(f"__{name}_f_{kind}"), F.col(f"__{name}_p_{kind}")).alias(kind) for kind in KINDS])
    return df.withColumn(name, out).drop(t, *cols, *(c.replace("_f_", "_p_", 1) for c in cols))


def _listed(kinds: tuple[str, ...]) -> Column:
    every = F.concat(*[F.col("found")[k] for k in kinds])
    return F.array_join(F.transform(every, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def find(docs: DataFrame) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_iban, n_secret."""
    df = with_spans(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), F.col("text"), "found")
    count = {k: F.size(F.col("found")[k]).cast("long").alias(f"n_{k}") for k in KINDS}
    return df.select(
        "doc_id", *[count[k] for k in BASE], F.sha2(_listed(BASE), 256).alias("base_sha256"), _listed(KINDS).alias("spans"),
        *[count[k] for k in KINDS if k not in BASE],
    )


def redact(docs: DataFrame) -> DataFrame:
    """The documents with every span replaced by its kind in brackets (overlaps as one), all columns kept."""
    name = "__pii"
    df = with_spans(docs, F.col("text"), name)
    every = F.array_sort(F.transform(F.concat(*[F.col(name)[k] for k in KINDS]), lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind"))))

    def step(acc: Column, s: Column) -> Column:
        before = F.substring(F.col("text"), acc["pos"] + 1, s["start"] - acc["pos"])
        fresh = F.concat(acc["out"], before, F.lit("["), F.upper(s["kind"]), F.lit("]"))
        return F.struct(F.greatest(acc["pos"], s["end"]).alias("pos"), F.when(s["start"] >= acc["pos"], fresh).otherwise(acc["out"]).alias("out"))

    done = F.aggregate(every, F.struct(F.lit(0).alias("pos"), F.lit("").alias("out")), step, lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["pos"] + 1, F.length("text"))))
    clean = F.when(F.size(every) > 0, done).otherwise(F.col("text"))
    return df.withColumn("text", clean).select(*docs.columns)


def _sql_spans(kind: str) -> str:
    """DuckDB: kept spans of one kind as a list of structs, in order."""
    luhn = (
        "list_sum(list_transform(range(0, length(dg)), lambda j: "
        "CASE WHEN j % 2 = 0 THEN CAST(substr(dg, length(dg) - j, 1) AS INT) "
        "ELSE (CAST(substr(dg, length(dg) - j, 1) AS INT) * 2) // 10 + (CAST(substr(dg, length(dg) - j, 1) AS INT) * 2) % 10 END))"
    )
    dg = "regexp_replace(hit, '[^0-9]', '', 'g')"
    mod = (
        "list_reduce(list_prepend(0, list_transform(range(1, length(pl) + 1), lambda j: "
        "CAST(ascii(substr(substr(pl, 5) || substr(pl, 1, 4), j, 1)) AS INT))), lambda a, c: "
        "CASE WHEN c >= 65 THEN (a * 100 + c - 55) % 97 ELSE (a * 10 + c - 48) % 97 END)"
    )
    pl = "replace(hit, ' ', '')"
    if kind == "email":
        ok = "true"
    elif kind == "ip":
        ok = f"regexp_matches(hit, '{IP_PARTS}')"
    elif kind == "card":
        ok = f"length({dg}) BETWEEN 13 AND 19 AND {luhn.replace('dg', dg)} % 10 = 0"
    elif kind == "phone":
        ok = f"length({dg}) BETWEEN 9 AND 15"
    else:
        check = f"{mod.replace('pl', pl)} = 1" if kind == "iban" else "regexp_matches(hit, '[0-9]') AND regexp_matches(hit, '[A-Za-z]')"
        sides = f"lower(substr(text, greatest(pos - {CONTEXT}, 0) + 1, least(pos, {CONTEXT}))) || chr(10) || lower(substr(text, pos + length(hit) + 1, {CONTEXT}))"
        ok = f"{check} AND {PRIOR[kind] + CHECK_GAIN[kind]} + CASE WHEN regexp_matches({sides}, '{CONTEXT_WORDS[kind]}') THEN {CONTEXT_GAIN} ELSE 0 END >= {THRESHOLD} - 1e-9"
    pattern = PLAIN[kind]
    return f"""{kind}_m AS (
  SELECT rid, unnest(f) AS hit, unnest(p[1:len(f)]) AS piece, generate_subscripts(f, 1) AS i FROM (
    SELECT rid, regexp_extract_all(text, '{pattern}') AS f, string_split_regex(text, '{pattern}') AS p FROM d) WHERE len(f) > 0),
{kind}_p AS (
  SELECT m.rid, hit, d.text, CAST(sum(length(hit) + length(piece)) OVER (PARTITION BY m.rid ORDER BY i) AS BIGINT) - length(hit) AS pos FROM {kind}_m m JOIN d ON d.rid = m.rid),
{kind}_s AS (SELECT rid, '{kind}:' || pos || ':' || (pos + length(hit)) AS span, pos AS start FROM {kind}_p WHERE {ok}),
{kind}_l AS (SELECT rid, count(*) AS n, string_agg(span, ',' ORDER BY start) AS spans FROM {kind}_s GROUP BY rid)"""


def sql() -> str:
    parts = ",\n".join(_sql_spans(k) for k in KINDS)
    joins = "\n".join(f"LEFT JOIN {k}_l ON {k}_l.rid = d.rid" for k in KINDS)
    count = {k: f"CAST(coalesce({k}_l.n, 0) AS BIGINT) AS n_{k}" for k in KINDS}
    return f"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
{parts}
SELECT d.doc_id, {', '.join(count[k] for k in BASE)},
  sha256(concat_ws(',', {', '.join(f'{k}_l.spans' for k in BASE)})) AS base_sha256,
  concat_ws(',', {', '.join(f'{k}_l.spans' for k in KINDS)}) AS spans,
  {', '.join(count[k] for k in KINDS if k not in BASE)}
FROM d {joins}"""
