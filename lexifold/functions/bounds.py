"""Bit counts of string sets as Column expressions.  All logarithms are binary.

K strings, N characters, E characters of the compact trie, t its nodes, sigma symbols.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

LOG2_E = math.log2(math.e)


def _col(x: Column | str | float) -> Column:
    return F.col(x) if isinstance(x, str) else x if isinstance(x, Column) else F.lit(float(x))


def log2(x: Column | str | float) -> Column:
    return F.log2(_col(x).cast("double"))


def log2_binom(m: Column | str | float, n: Column | str | float) -> Column:
    """log2 of m choose n.

    Where all three factorials are large the leading terms are subtracted by hand, so that no
    digits are lost at 10**13 and beyond.  The arguments are bound once, as the fields of a
    lambda's variable: they are long expressions themselves, and each occurs a dozen times.
    """
    pair = F.struct(_col(m).cast("double").alias("m"), (_col(m) - _col(n)).cast("double").alias("r"), _col(n).cast("double").alias("n"))
    return F.element_at(F.call_function("transform", F.array(pair), F.expr(f"x -> {_BINOM}")), 1)


def _series_sql(n: str) -> str:
    return f"(1 / (12 * {n}) - 1 / (360 * {n} * {n} * {n}) + 1 / (1260 * {n} * {n} * {n} * {n} * {n}))"


def _factorial_sql(n: str) -> str:
    small = f"aggregate(sequence(1, cast(greatest(least({n}, 32D), 1D) as int)), 0D, (a, i) -> a + log2(i))"
    big = f"greatest({n}, 1D)"
    return f"(case when {n} < 32 then {small} else ({big} * ln({big}) - {big} + 0.5D * ln({2 * math.pi}D * {big}) + {_series_sql(big)}) / {math.log(2)}D end)"


def _binom_sql() -> str:
    """The body as text: parsed at once, where thousands of calls would build it node by node."""
    m, n, r = (f"greatest(x.{c}, 1D)" for c in "mnr")
    fine = f"({n} * ln({m} / {n}) + {r} * ln({m} / {r}) + 0.5D * ln({m} / ({2 * math.pi}D * {n} * {r})) + {_series_sql(m)} - {_series_sql(n)} - {_series_sql(r)}) / {math.log(2)}D"
    return f"case when x.n >= 32 and x.r >= 32 then {fine} else {_factorial_sql('x.m')} - {_factorial_sql('x.n')} - {_factorial_sql('x.r')} end"


_BINOM = _binom_sql()


def lt(e: Column | str, t: Column | str, sigma: Column | str) -> Column:
    """Lower bound for a prefix-free sorted set: label characters, and where the nodes cut them."""
    return _col(e) * log2(sigma) + log2_binom(e, _col(t) - 1)


def lt_parts(e: Column | str, t: Column | str, k: Column | str, sigma: Column | str) -> dict[str, Column]:
    """The two countings that the bound rests on."""
    e, t, k = _col(e), _col(t), _col(k)
    return {
        "rest_characters": (e - t + 1) * log2(sigma) + log2_binom(e, t - 1),
        "tree_and_branching": t + k * log2_binom(sigma, 2.0),
        "branching_characters": (t - 1) * log2(sigma),
    }


def cardinal(e: Column | str, sigma: Column | str, form: str = "exact") -> Column:
    """The uncompacted trie as a cardinal tree: exact count, its floor, and its limit for large alphabets."""
    e, s = _col(e).cast("double"), _col(sigma).cast("double")
    if form == "exact":
        return log2_binom(e * s + 1, e) - F.log2(e * s + 1)
    if form == "floor":
        return e * F.log2(s) + e - F.log2(e * s)
    return e * F.log2(s) + e * F.lit(LOG2_E)


def naive(n: Column | str, k: Column | str, sigma: Column | str) -> Column:
    """All characters and their splits into strings; no bound of anything."""
    return _col(n) * log2(sigma) + log2_binom(_col(n) + _col(k) - 1, _col(k) - 1)


def tree_plus_labels(e: Column | str, t: Column | str, sigma: Column | str) -> Column:
    """Lower bound plus the shape of the tree spelled out."""
    return lt(e, t, sigma) + log2_binom(2 * _col(t), t)


def front_lower(e: Column | str, k: Column | str, sigma: Column | str, log_lcp: Column | str) -> Column:
    return _col(e) * log2(sigma) + log2_binom(e, _col(k) - 1) + _col(log_lcp)


def front_upper(e: Column | str, k: Column | str, n: Column | str, sigma: Column | str) -> Column:
    return _col(e) * log2(sigma) + log2_binom(e, _col(k) - 1) + log2_binom(n, _col(k) - 1)


def front_gap(k: Column | str, n: Column | str) -> Column:
    return _col(k) * log2(_col(n) / _col(k))


def rear_upper(e: Column | str, k: Column | str, sigma: Column | str) -> Column:
    return _col(e) * log2(sigma) + 2 * log2_binom(e, _col(k) - 1)


def rear_constant(sigma: Column | str) -> Column:
    """How much more than the lower bound rear coding can take."""
    return 1 + 4 * (1 + F.lit(LOG2_E)) / (2 * log2(sigma) + 1)


def separator_cost(e: Column | str, k: Column | str) -> Column:
    return log2_binom(e, _col(k) - 1)


def restart(front: Column, eps: float) -> Column:
    return (1 + eps) * front


def flat(e: Column | str, t: Column | str, k: Column | str, sigma: Column | str) -> Column:
    """Lower bound plus four bits a string; the centroid layout takes the same."""
    return lt(e, t, sigma) + 4 * _col(k)


def oblivious_dynamic(front: Column, k: Column | str, n: Column | str, eps: float) -> Column:
    return restart(front, eps) + _col(k) * log2(n)


def pointers(n: Column | str, k: Column | str, sigma: Column | str) -> Column:
    """All characters and a pointer for each string: disk string trees and static oblivious tries."""
    return _col(n) * log2(sigma) + _col(k) * log2(n)
