"""The eightfold symmetry of integrals: which member of an orbit is computed, and what it stands for."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def parity(a: Column, b: Column) -> Column:
    """One of (a, b) and (b, a), about as often in each row: a >= b with an even sum, or a < b with an odd one."""
    even = F.pmod(a + b, F.lit(2)) == 0
    return F.when(a >= b, even).otherwise(~even)


def parity_printed(a: Column, b: Column) -> Column:
    """The rule with a strict first comparison, which loses every pair (a, a)."""
    even = F.pmod(a + b, F.lit(2)) == 0
    return F.when(a > b, even).when(a < b, ~even).otherwise(F.lit(False))


def triangular(a: Column, b: Column) -> Column:
    return a >= b


def unique_quartet(m: Column, p: Column, n: Column, q: Column, check=parity) -> Column:
    """Whether (m p | n q) is the member of its orbit that is computed; for m = n the kets decide."""
    return check(m, n) & check(m, p) & check(n, q) & ((m != n) | check(p, q))


def images(i: Column, j: Column, k: Column, l: Column) -> Column:  # noqa: E741
    """The distinct index tuples that share the value of (i j | k l)."""
    one = [(i, j, k, l), (j, i, k, l), (i, j, l, k), (j, i, l, k)]
    both = one + [(c, d, a, b) for a, b, c, d in one]
    return F.array_distinct(F.array(*[F.struct(a.alias("i"), b.alias("j"), c.alias("k"), d.alias("l")) for a, b, c, d in both]))


def image_count(i: Column, j: Column, k: Column, l: Column) -> Column:  # noqa: E741
    """How many they are: a factor of two for each equality that does not hold."""
    same = ((i == k) & (j == l)) | ((i == l) & (j == k))
    return F.when(i == j, 1).otherwise(2) * F.when(k == l, 1).otherwise(2) * F.when(same, 1).otherwise(2)


def unique_counts(n: Column) -> tuple[Column, Column]:
    """Integrals of n functions that differ, and the estimate n^4 / 8."""
    u = n * (n + 1) / 2
    return (u * (u + 1) / 2).cast("long"), F.pow(n.cast("double"), 4) / 8
