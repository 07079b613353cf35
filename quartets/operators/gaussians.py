"""Contracted s functions: overlap, kinetic energy, nuclear attraction and integrals, as sums over rows of primitive pairs.

funcs: f, x, y, z, exps, coefs (of normalised primitives). nuclei: x, y, z, charge.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quartets.operators import integrals


def functions_of(atoms: DataFrame) -> DataFrame:
    """One function of one primitive an atom."""
    return atoms.select(F.col("atom").alias("f"), "x", "y", "z", F.array("e").alias("exps"), F.array(F.lit(1.0)).alias("coefs"))


def primitive_pairs(funcs: DataFrame, *, tol: float = 0.0) -> DataFrame:
    """i >= j and, for each pair of their primitives, p, mu, r2, the centre x, y, z and the prefactor k.

    tol: pairs of primitives whose prefactor is below it are dropped before any integral is computed.
    """
    prim = funcs.select("f", "x", "y", "z", F.explode(F.arrays_zip("exps", "coefs")).alias("w")).select("f", "x", "y", "z", F.col("w.exps").alias("e"), (F.col("w.coefs") * F.pow(2 * F.col("w.exps") / math.pi, F.lit(0.75))).alias("c"))
    left = prim.select(F.col("f").alias("i"), *[F.col(c).alias(c + "1") for c in ("x", "y", "z", "e", "c")])
    right = prim.select(F.col("f").alias("j"), *[F.col(c).alias(c + "2") for c in ("x", "y", "z", "e", "c")])
    p, r2 = F.col("e1") + F.col("e2"), sum((F.col(c + "1") - F.col(c + "2")) * (F.col(c + "1") - F.col(c + "2")) for c in "xyz")
    mu = F.col("e1") * F.col("e2") / p
    out = left.join(right, F.col("i") >= F.col("j")).select("i", "j", p.alias("p"), mu.alias("mu"), r2.alias("r2"), *[((F.col("e1") * F.col(c + "1") + F.col("e2") * F.col(c + "2")) / p).alias(c) for c in "xyz"], (F.col("c1") * F.col("c2") * F.exp(-mu * r2)).alias("k"))
    return out.where(F.abs("k") >= tol) if tol else out


def both_ways(half: DataFrame) -> DataFrame:
    """A symmetric matrix (i, j, v) from its lower half."""
    return half.unionByName(half.where("i > j").select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))


def _overlap():
    return F.col("k") * F.pow(math.pi / F.col("p"), F.lit(1.5))


def overlap(pp: DataFrame) -> DataFrame:
    return both_ways(pp.groupBy("i", "j").agg(F.sum(_overlap()).alias("v")))


def kinetic(pp: DataFrame) -> DataFrame:
    return both_ways(pp.groupBy("i", "j").agg(F.sum(_overlap() * F.col("mu") * (3 - 2 * F.col("mu") * F.col("r2"))).alias("v")))


def attraction(pp: DataFrame, nuclei: DataFrame) -> DataFrame:
    """Nuclear attraction: each primitive pair meets each nucleus; sums leave a task once for each (i, j)."""
    at = nuclei.select(*[F.col(c).alias("n" + c) for c in "xyz"], "charge")
    d2 = sum((F.col(c) - F.col("n" + c)) * (F.col(c) - F.col("n" + c)) for c in "xyz")
    term = -F.col("charge") * 2 * math.pi / F.col("p") * F.col("k") * integrals.boys_f0(F.col("p") * d2)
    return both_ways(pp.join(at).groupBy("i", "j").agg(F.sum(term).alias("v")))


def core_hamiltonian(pp: DataFrame, nuclei: DataFrame) -> DataFrame:
    return kinetic(pp).unionByName(attraction(pp, nuclei)).groupBy("i", "j").agg(F.sum("v").alias("v"))


def repulsion(nuclei: DataFrame) -> DataFrame:
    """Nuclear repulsion of nuclei (atom, x, y, z, charge): one row."""
    other = nuclei.select(F.col("atom").alias("b"), *[F.col(c).alias(c + "2") for c in "xyz"], F.col("charge").alias("q2"))
    r = F.sqrt(sum((F.col(c) - F.col(c + "2")) * (F.col(c) - F.col(c + "2")) for c in "xyz"))
    return nuclei.join(other, F.col("atom") > F.col("b")).agg(F.coalesce(F.sum(F.col("charge") * F.col("q2") / r), F.lit(0.0)).alias("v"))


def _integral(a: str, b: str):
    """Of primitive pairs in structs a and b."""
    u, w = (lambda c: F.col(f"{a}.{c}")), (lambda c: F.col(f"{b}.{c}"))
    p, q = u("p"), w("p")
    r2 = sum((u(c) - w(c)) * (u(c) - w(c)) for c in "xyz")
    return 2 * math.pi**2.5 / (p * q * F.sqrt(p + q)) * u("k") * w("k") * integrals.boys_f0(p * q / (p + q) * r2)


def contracted_pairs(pp: DataFrame) -> DataFrame:
    """i >= j, its primitive pairs as an array, and the pair value v = (ij|ij)."""
    one = pp.groupBy("i", "j").agg(F.collect_list(F.struct("p", "x", "y", "z", "k")).alias("prims"))  # contraction lengths squared
    each = one.select("i", "j", F.explode("prims").alias("a"), "prims").select("i", "j", "a", F.explode("prims").alias("b"))
    return one.join(each.groupBy("i", "j").agg(F.sum(_integral("a", "b")).alias("v")), ["i", "j"])


def values(quartets: DataFrame) -> DataFrame:
    """bra, ket (structs of contracted pairs) -> i, j, k, l, v."""
    key = [F.col("bra.i").alias("i"), F.col("bra.j").alias("j"), F.col("ket.i").alias("k"), F.col("ket.j").alias("l")]
    rows = quartets.select(*key, F.explode("bra.prims").alias("a"), F.col("ket.prims").alias("more")).select("i", "j", "k", "l", "a", F.explode("more").alias("b"))
    return rows.groupBy("i", "j", "k", "l").agg(F.sum(_integral("a", "b")).alias("v"))
