"""Integral kernels: the exact factorised tensor of order tables, and s Gaussians of one primitive in closed form."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Terms of the series of the Boys function below SPLIT; above, the asymptote is exact to double precision.
TERMS, SPLIT = 100, 30.0


def boys_f0(t: Column) -> Column:
    """F0(t): exp(-t) * sum of (2t)^k / (2k+1)!!, or half the root of pi / t.

    The sum is taken by Horner's rule within blocks of ten terms and over them, so the expression stays
    shallow; all terms are positive.
    """
    coefficient = [1.0]
    for k in range(1, TERMS):
        coefficient.append(coefficient[-1] * 2.0 / (2 * k + 1))
    total, high = None, F.pow(t, F.lit(10.0))
    for block in range(TERMS - 10, -1, -10):
        acc = F.lit(coefficient[block + 9])
        for k in range(block + 8, block - 1, -1):
            acc = F.lit(coefficient[k]) + acc * t
        total = acc if total is None else acc + total * high
    return F.when(t < SPLIT, F.exp(-t) * total).otherwise(0.5 * F.sqrt(F.lit(math.pi) / t))


def usage(lineitem: DataFrame, orders: DataFrame, part: DataFrame) -> DataFrame:
    """r (order), g (its month, from 0), i (brand number), a (quantity ordered)."""
    brand = part.select(F.col("p_partkey").alias("l_partkey"), F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("int").alias("i"))
    month = orders.select(F.col("o_orderkey").alias("l_orderkey"), ((F.year("o_orderdate") - 1990) * 12 + F.month("o_orderdate") - 1).alias("g"))
    lines = lineitem.select("l_orderkey", "l_partkey", "l_quantity").join(brand, "l_partkey").join(month, "l_orderkey")
    return lines.groupBy(F.col("l_orderkey").alias("r"), "g", "i").agg(F.sum(F.col("l_quantity").cast("long")).alias("a"))


def pair_factor(use: DataFrame) -> DataFrame:
    """i, j, g, b: the sum over the orders of a month of a_i * a_j, in both orders of i and j."""
    other = use.select("r", "g", F.col("i").alias("j"), F.col("a").alias("a2"))
    return use.join(other, ["r", "g"]).groupBy("i", "j", "g").agg(F.sum(F.col("a") * F.col("a2")).alias("b"))


def pair_payload(factor: DataFrame) -> DataFrame:
    """i >= j, their factors by month (a map) and the pair value v = (ij|ij)."""
    return factor.where("i >= j").groupBy("i", "j").agg(F.map_from_entries(F.collect_list(F.struct("g", "b"))).alias("b"), F.sum(F.col("b") * F.col("b")).alias("v"))


def factorised(bra: Column, ket: Column) -> Column:
    """The value of a quartet from the payloads of its two pairs."""
    return F.aggregate(F.map_entries(bra), F.lit(0).cast("long"), lambda s, e: s + e["value"] * F.coalesce(F.try_element_at(ket, e["key"]), F.lit(0).cast("long")))


def gaussian_pair(atoms: DataFrame) -> DataFrame:
    """i >= j with p (sum of exponents), x, y, z (of their centre), k (prefactor) and v = (ij|ij)."""
    left = atoms.select(F.col("atom").alias("i"), *[F.col(c).alias(c + "1") for c in ("x", "y", "z", "e")])
    right = atoms.select(F.col("atom").alias("j"), *[F.col(c).alias(c + "2") for c in ("x", "y", "z", "e")])
    both = left.join(right, F.col("i") >= F.col("j"))
    p = F.col("e1") + F.col("e2")
    r2 = sum((F.col(c + "1") - F.col(c + "2")) * (F.col(c + "1") - F.col(c + "2")) for c in "xyz")
    norm = F.pow(2 * F.col("e1") / math.pi, 0.75) * F.pow(2 * F.col("e2") / math.pi, 0.75)
    out = both.select("i", "j", p.alias("p"), *[((F.col("e1") * F.col(c + "1") + F.col("e2") * F.col(c + "2")) / p).alias(c) for c in "xyz"], (norm * F.exp(-F.col("e1") * F.col("e2") / p * r2)).alias("k"))
    return out.withColumn("v", 2 * math.pi**2.5 / (F.col("p") * F.col("p") * F.sqrt(2 * F.col("p"))) * F.col("k") * F.col("k"))


def gaussian_s_parts(bra: str = "bra", ket: str = "ket") -> tuple[Column, Column]:
    """The factor in front of the Boys function and its argument, to be bound as columns of their own before use."""
    b, k = (lambda c: F.col(f"{bra}.{c}")), (lambda c: F.col(f"{ket}.{c}"))
    p, q = b("p"), k("p")
    r2 = sum((b(c) - k(c)) * (b(c) - k(c)) for c in "xyz")
    return 2 * math.pi**2.5 / (p * q * F.sqrt(p + q)) * b("k") * k("k"), p * q / (p + q) * r2


def gaussian_s(bra: str = "bra", ket: str = "ket") -> Column:
    """(ij|kl) of normalised s functions from the structs of two pairs."""
    front, t = gaussian_s_parts(bra, ket)
    return front * boys_f0(t)
