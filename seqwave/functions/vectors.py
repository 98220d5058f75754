"""Letter-count vectors, half-difference (wavelet) vectors and their lower bounds, as Columns.

All vectors are ``array<int>``.  Strings are cut at ``floor(n / 2)``, so odd and short lengths work.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from seqwave.functions.alphabet import Alphabet


def letter_count(text: Column, letter: str) -> Column:
    return F.length(text) - F.length(F.replace(text, F.lit(letter), F.lit("")))


def freq_vector(text: Column, alphabet: Alphabet) -> Column:
    """How often each letter occurs, in the alphabet's order."""
    return F.array(*[letter_count(text, c) for c in alphabet.letters])


def freq_total(v: Column) -> Column:
    return F.aggregate(v, F.lit(0), lambda acc, x: acc + x)


def minus(u: Column, v: Column) -> Column:
    return F.zip_with(u, v, lambda x, y: x - y)


def plus(u: Column, v: Column) -> Column:
    return F.zip_with(u, v, lambda x, y: x + y)


def surplus(u: Column, v: Column) -> Column:
    """By how much ``u`` lies above ``v``, summed over the dimensions where it does."""
    return F.aggregate(F.zip_with(u, v, lambda x, y: F.greatest(x - y, F.lit(0))), F.lit(0), lambda acc, x: acc + x)


def fd1(u: Column, v: Column) -> Column:
    """Least number of unit steps (up, down, or one up and one down) between two count vectors."""
    return F.greatest(surplus(u, v), surplus(v, u))


def halves(text: Column, alphabet: Alphabet) -> tuple[Column, Column]:
    half = F.floor(F.length(text) / 2).cast("int")
    left = F.substring(text, F.lit(1), half)
    right = F.substring(text, half + 1, F.length(text) - half)
    return freq_vector(left, alphabet), freq_vector(right, alphabet)


def wavelet2(text: Column, alphabet: Alphabet) -> Column:
    """struct(a, b): sum and difference of the counts of the two halves."""
    left, right = halves(text, alphabet)
    return F.struct(plus(left, right).alias("a"), minus(left, right).alias("b"))


def wavelet_level(text: Column, level: int, alphabet: Alphabet) -> Column:
    """All (a, b) of blocks of ``2 ** level`` letters; at level 0 the differences are zero."""
    size = 1 << level
    blocks = F.floor(F.length(text) / size).cast("int")

    def block(i: Column) -> Column:
        s = F.substring(text, i * size + 1, F.lit(size))
        a = freq_vector(s, alphabet)
        if not level:
            return F.struct(a.alias("a"), F.array_repeat(F.lit(0), len(alphabet)).alias("b"))
        left = freq_vector(F.substring(s, F.lit(1), F.lit(size // 2)), alphabet)
        right = freq_vector(F.substring(s, F.lit(size // 2 + 1), F.lit(size // 2)), alphabet)
        return F.struct(a.alias("a"), minus(left, right).alias("b"))

    return F.when(blocks > 0, F.transform(F.sequence(F.lit(0), blocks - 1), block))


def inverse_step(a: Column, b: Column) -> Column:
    """The count vectors of the left and the right half, from sum and difference."""
    return F.array(F.transform(plus(a, b), lambda x: (x / 2).cast("int")), F.transform(minus(a, b), lambda x: (x / 2).cast("int")))


def coefficients4(text: Column, alphabet: Alphabet) -> Column:
    """Sum, difference, and the differences inside the left and the right half."""
    n = F.length(text)
    half = F.floor(n / 2).cast("int")
    left = F.substring(text, F.lit(1), half)
    right = F.substring(text, half + 1, n - half)
    top = wavelet2(text, alphabet)
    return F.array(top["a"], top["b"], wavelet2(left, alphabet)["b"], wavelet2(right, alphabet)["b"])


def fd2(p: Column, q: Column) -> Column:
    """Bound from two coefficients: ``max(|pos - neg| / 2, (pos + neg) / 4)`` over both vectors."""
    pos = surplus(p["a"], q["a"]) + surplus(p["b"], q["b"])
    neg = surplus(q["a"], p["a"]) + surplus(q["b"], p["b"])
    return F.greatest(2 * F.abs(pos - neg), pos + neg) / 4.0


#: Largest change of the L1 norm of 1, 2 and 4 coefficients by one edit.
STEP = {1: 2, 2: 4, 4: 11}


def fd_multi(p: Column, q: Column, count: int) -> Column:
    """Bound from ``count`` coefficients (arrays of vectors): L1 norm over the most one edit changes."""
    total = F.lit(0)
    for k in range(count):
        total = total + surplus(p[k], q[k]) + surplus(q[k], p[k])
    return total / float(STEP[count])


def fd(p: Column, q: Column) -> Column:
    """The larger of both bounds on the edit distance."""
    return F.greatest(fd1(p["a"], q["a"]).cast("double"), fd2(p, q))


def can_prune(radius: Column, bound: Column) -> Column:
    """True if a bound shows that the edit distance exceeds the radius (answers at it are kept)."""
    return bound > radius


def is_neighbor(u: Column, v: Column) -> Column:
    return fd1(u, v) == 1


def sparse_counts(text: Column) -> Column:
    """Letter counts as a map, for wide alphabets."""
    letters = F.array_distinct(F.filter(F.split(text, ""), lambda c: c != ""))
    return F.map_from_arrays(letters, F.transform(letters, lambda c: F.length(text) - F.length(F.replace(text, c, F.lit("")))))


def sparse_fd1(u: Column, v: Column) -> Column:
    gaps = F.map_values(F.map_zip_with(u, v, lambda _, x, y: F.coalesce(x, F.lit(0)) - F.coalesce(y, F.lit(0))))
    up = F.aggregate(gaps, F.lit(0), lambda acc, x: acc + F.greatest(x, F.lit(0)))
    down = F.aggregate(gaps, F.lit(0), lambda acc, x: acc + F.greatest(-x, F.lit(0)))
    return F.greatest(up, down)


def box_agg(v: Column, size: int) -> Column:
    """Aggregate: struct(lo, hi) of the smallest and largest value of each dimension, by built-in aggregates alone."""
    side = lambda f, name: F.array(*[f(v[i]) for i in range(size)]).alias(name)
    return F.struct(side(F.min, "lo"), side(F.max, "hi"))


def register_sql(spark, alphabet: Alphabet | None = None) -> None:
    """SQL functions that Catalyst sees through: ``sw_fd1(u, v)``, ``sw_fd2(ua, ub, va, vb)``, ``sw_fd(ua, ub, va, vb)``
    (the larger of both) and, with an alphabet, ``sw_freq(text)``."""
    up = "aggregate(zip_with({0}, {1}, (x, y) -> greatest(x - y, 0)), 0, (s, x) -> s + x)"
    one = f"greatest({up.format('ua', 'va')}, {up.format('va', 'ua')})"
    pos = f"({up.format('ua', 'va')} + {up.format('ub', 'vb')})"
    neg = f"({up.format('va', 'ua')} + {up.format('vb', 'ub')})"
    two = f"cast(greatest(2 * abs({pos} - {neg}), {pos} + {neg}) as double) / 4"
    four = "ua ARRAY<INT>, ub ARRAY<INT>, va ARRAY<INT>, vb ARRAY<INT>"
    made = {
        "sw_fd1(ua ARRAY<INT>, va ARRAY<INT>) RETURNS INT": one,
        f"sw_fd2({four}) RETURNS DOUBLE": two,
        f"sw_fd({four}) RETURNS DOUBLE": f"greatest(cast({one} as double), {two})",
    }
    if alphabet is not None:
        quoted = ["'" + c.replace("\\", "\\\\").replace("'", "\\'") + "'" for c in alphabet.letters]
        made["sw_freq(x STRING) RETURNS ARRAY<INT>"] = "array(" + ", ".join(f"length(x) - length(replace(x, {c}, ''))" for c in quoted) + ")"
    for head, body in made.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
