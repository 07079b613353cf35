"""Atoms to shells and functions by a polarised double-zeta rule."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Angular momentum of each shell of a heavy and of a light atom.
HEAVY, LIGHT = (0, 0, 0, 1, 1, 2), (0, 0, 1)


def atoms_of_formula(spark: SparkSession, carbon: int, hydrogen: int) -> DataFrame:
    """atom, heavy: the carbons first."""
    return spark.range(carbon + hydrogen).select(F.col("id").alias("atom"), (F.col("id") < carbon).alias("heavy"))


def expand(atoms: DataFrame) -> DataFrame:
    """atom, shell (within the atom), l, nfunc for each shell of atoms (atom, heavy)."""
    rule = F.when(F.col("heavy"), F.array(*map(F.lit, HEAVY))).otherwise(F.array(*map(F.lit, LIGHT)))
    return atoms.select("atom", F.posexplode(rule).alias("shell", "l")).withColumn("nfunc", 2 * F.col("l") + 1)


def census(shells: DataFrame, *by: str) -> DataFrame:
    return shells.groupBy(*by).agg(F.count(F.when(F.col("shell") == 0, 1)).alias("atoms"), F.count(F.lit(1)).alias("shells"), F.sum("nfunc").cast("long").alias("functions"))
