"""Quality rules by weak supervision.

Every rule votes keep (+1), drop (-1) or abstains (0).  Rules that look at the same symptom (``FAMILIES``)
are not independent: their joint vote is one observation of the family, and an abstention is a value like
any other.  A document is good or has one of the symptoms; a document with a symptom votes like a bad one
in that family and like a good one in the others, so symptoms that exclude each other (junk signs in fresh
words, repetition in clean ones) need not come together to be seen.  Expectation-maximisation over the
counts of vote patterns (their number is bounded by the rules, not by the data) estimates the share of each
symptom and how families vote with and without it, without any label, before and apart from the base rule,
and the posterior probability of "good" replaces all-must-pass filtering.  ``accuracies`` reads off how
often each rule votes right.

``judge(docs)`` returns one row per row of ``docs``: ``doc_id, n_words, word_chars, n_symbols,
n_dup_lines, n_repeat_words, base_failed, kept, posterior, votes``.  Defined cases: a null or empty text
has no words, every rule but ``length`` abstains, and it fails the base rule; null ``doc_id`` and repeated
rows are judged row by row; an empty table gives an empty result; columns other than ``doc_id`` and
``text`` are ignored.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from seqwave.llm.common import settle, slices, texts_of

#: Symbols counted, frequent function words, characters that close a sentence.
SYMBOLS = b"#*$%&|<>"
FUNCTION_WORDS = frozenset(
    b"the of and to in a is that it for on with as are this be by an was from der die und den das ist nicht "
    b"mit dem ein eine le la les de des et un une du est que dans pour el los las en y por con para una del".split()
)
CLOSERS = (b".", b"!", b"?", b":", b'"')
AROUND = SYMBOLS + b".,;:!?'\"()"
RULES = ("symbols", "word_length", "dup_lines", "repeats", "capitals", "function_words", "closed_lines", "runs", "marked_words", "bare_words", "length")
#: Rules that see the same symptom vote together.
FAMILIES = (("symbols", "marked_words", "bare_words"), ("dup_lines", "repeats", "runs"), ("word_length", "capitals"), ("function_words", "closed_lines"), ("length",))
#: How often a rule votes so without and with its symptom, before any data, and the share of all documents
#: (and of each symptom's) that this counts for; the share of documents with each symptom at the start; and how
#: much of its weight of evidence at the start a joint vote keeps at least: votes of one family alone cannot tell
#: a frequent symptom from good documents that vote so, hence rules are held to be better than chance.
START = {"good": {"+": 0.85, "0": 0.12, "-": 0.03}, "bad": {"+": 0.15, "0": 0.15, "-": 0.7}}
SYMPTOM, FIRM = 0.05, 0.75
HELD = 0.02
SIGNS = re.compile(rb"[A-Za-z0-9\x80-\xff]")
SCHEMA = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, votes string"
NO_SPACE = bytes(range(9, 14)) + b" "
UPPER = bytes(range(65, 91))
LOWER = bytes(range(97, 123))


def repeat_words(words: list[bytes], width: int = 5) -> int:
    """Words that lie in a window of ``width`` words found at least twice."""
    n = len(words) - width + 1
    if n < 2:
        return 0
    windows = list(zip(*(words[k : n + k] for k in range(width)), strict=True))
    if len(set(windows)) == n:
        return 0
    count = Counter(windows)
    covered, end = 0, 0
    for i, w in enumerate(windows):
        if count[w] > 1:
            covered += i + width - max(i, end)
            end = i + width
    return covered


def vote(x: float, keep: float, drop: float) -> int:
    """+1 at or under ``keep``, -1 at or over ``drop``, else 0."""
    return 1 if x <= keep else -1 if x >= drop else 0


def facts(text: str) -> tuple[int, int, int, int, int, bool, str]:
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    n = len(words)
    chars = len(text) - (len(raw) - len(raw.translate(None, NO_SPACE)))
    symbols = len(raw) - len(raw.translate(None, SYMBOLS))
    lines = [x for x in raw.split(b"\n") if x.split(None, 1)]
    dup = len(lines) - len(set(lines))
    repeats = repeat_words(words)
    failed = n < 10 or 100 * repeats > 20 * n
    if not n:
        return 0, 0, symbols, dup, repeats, failed, "0" * (len(RULES) - 1) + "-"
    upper, lower = (len(raw) - len(raw.translate(None, x)) for x in (UPPER, LOWER))
    common = sum(w.strip(AROUND).lower() in FUNCTION_WORDS for w in words) / n  # the signs around a word are other rules' matter
    closed = sum(x.rstrip().endswith(CLOSERS) for x in lines) / len(lines)
    runs = sum(a == b for a, b in zip(words, words[1:], strict=False)) / n
    length = chars / n
    marked = sum(len(w.translate(None, SYMBOLS)) < len(w) for w in words) / n if symbols else 0
    bare = sum(1 for w in words if not SIGNS.search(w)) / n
    votes = (
        vote(symbols / n, 0.05, 0.2),
        1 if 3 <= length <= 10 else -1 if length < 2 or length > 14 else 0,
        vote(dup / len(lines), 0.1, 0.3),
        vote(repeats / n, 0.05, 0.2),
        vote(upper / (upper + lower) if upper + lower else 0, 0.2, 0.5),
        0 if n < 30 else -vote(common, 0.01, 0.06),
        0 if len(lines) < 2 else -vote(closed, 0.1, 0.5),
        vote(runs, 0.05, 0.2),
        vote(marked, 0.05, 0.25),
        vote(bare, 0.03, 0.2),
        1 if n >= 20 else -1 if n < 10 else 0,
    )
    return n, chars, symbols, dup, repeats, failed, "".join("-0+"[v + 1] for v in votes)


def _facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for part in slices(whole):
            cols = list(zip(*map(facts, texts_of(part).to_pylist()), strict=True))
            names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
            yield pa.RecordBatch.from_arrays(
                [part.column("doc_id").cast(pa.int64()), *(pa.array(c, pa.int64()) for c in cols[:5]), pa.array(cols[5], pa.bool_()), pa.array(cols[6], pa.string())],
                names=["doc_id", *names, "base_failed", "votes"],
            )


def joint_votes(patterns: list[str]) -> list[tuple[np.ndarray, list[str]]]:
    """Per family: the number of each pattern's joint vote, and the joint votes."""
    out = []
    for family in FAMILIES:
        at = [RULES.index(r) for r in family]
        own = ["".join(p[k] for k in at) for p in patterns]
        votes = sorted(set(own))
        out.append((np.array([votes.index(v) for v in own]), votes))
    return out


def posterior(patterns: list[str], counts: np.ndarray, rounds: int = 500) -> np.ndarray:
    """P(good | votes) of each pattern by expectation-maximisation.

    ``START`` says what a joint vote is worth before any data (the product over its rules) and keeps a
    weight of ``HELD``; the learned weight of evidence may grow, or fall to ``FIRM`` of that at the start.  So
    "good" stays the class that rules vote to keep, at every size of the corpus.
    """
    seen = joint_votes(patterns)
    first = [tuple(np.array([np.prod([START[y][c] for c in v]) for v in votes]) for y in ("good", "bad")) for _, votes in seen]
    first = [(g / g.sum(), b / b.sum()) for g, b in first]
    least = [FIRM * np.log(b / g) for g, b in first]
    weight = [np.log(b / g) for g, b in first]
    n, share, q = counts.sum(), np.full(len(seen), SYMPTOM), np.zeros(len(patterns))
    for _ in range(rounds):
        # each symptom against "good": the other families vote alike and cancel out
        odds = np.array([p / (1 - share.sum()) * np.exp(w)[at] for p, (at, _), w in zip(share, seen, weight, strict=True)])
        new = 1 / (1 + odds.sum(axis=0))
        if np.abs(new - q).max() < 1e-9:
            break
        q = new
        ill = odds * q
        share = (ill @ counts / n + HELD * SYMPTOM) / (1 + HELD)
        for k, (at, votes) in enumerate(seen):
            g, b = ((np.bincount(at, counts * x, minlength=len(votes)) / (counts @ x) + HELD * f) / (1 + HELD) for x, f in zip((1 - ill[k], ill[k]), first[k], strict=True))
            weight[k] = np.where(least[k] > 0, np.maximum(np.log(b / g), least[k]), np.minimum(np.log(b / g), least[k]))
    return q


def accuracies(patterns: list[str], counts: np.ndarray, q: np.ndarray) -> dict[str, float]:
    """Share of each rule's votes (abstentions aside) that agree with the posterior; 0.5 for a rule that never votes."""
    out = {}
    for k, rule in enumerate(RULES):
        keep, drop = (np.array([p[k] == c for p in patterns]) * counts for c in "+-")
        out[rule] = float((keep @ q + drop @ (1 - q) + 1) / (keep.sum() + drop.sum() + 2))
    return out


def judge(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    seen = settle(docs.select("doc_id", "text").mapInArrow(_facts, SCHEMA))
    counted = seen.groupBy("votes").count().orderBy("votes").collect()  # at most 3 ** len(RULES) rows
    patterns = [r["votes"] for r in counted]
    q = posterior(patterns, np.array([float(r["count"]) for r in counted])) if counted else []
    spark = docs.sparkSession
    table = spark.createDataFrame([(p, float(x)) for p, x in zip(patterns, q, strict=True)], "votes string, posterior double")
    return seen.join(F.broadcast(table), "votes", "left").select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed",
        (~F.col("base_failed") & (F.col("posterior") >= threshold)).alias("kept"), "posterior", "votes",
    )
