"""Atoms (atom, x, y, z, e) of point clouds, chains, planes, hexagonal flakes and linear alkanes."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Bond lengths in bohr: carbon ring, carbon chain, carbon to hydrogen.
RING, CHAIN, HYDROGEN = 2.68, 2.91, 2.06


def atoms_from_embeddings(vectors: DataFrame, *, scale: float, planar: bool = False) -> DataFrame:
    """Every row a point by its first three components (two, if planar); exponents by label."""
    x = [F.col("embedding")[k].cast("double") * scale for k in range(3)]
    return vectors.select(F.col("vec_id").alias("atom"), x[0].alias("x"), x[1].alias("y"), (F.lit(0.0) if planar else x[2]).alias("z"), (F.lit(0.5) + F.lit(0.15) * F.col("label")).alias("e"))


def centres(vectors: DataFrame, parts: int, *, scale: float, planar: bool = False) -> DataFrame:
    """Mean points of the rows of each label, dealt to ``parts`` groups: a cloud of bounded size that all rows make."""
    group = (F.col("label") * parts + F.pmod("vec_id", F.lit(parts))).cast("long").alias("atom")
    mean = lambda k: (F.avg(F.col("embedding")[k].cast("double")) * scale)
    by = vectors.groupBy(group, "label").agg(mean(0).alias("x"), mean(1).alias("y"), (F.lit(0.0) if planar else mean(2)).alias("z"))
    return by.select("atom", "x", "y", "z", (F.lit(0.5) + F.lit(0.15) * F.col("label")).alias("e"))


def ranked(rows: DataFrame, group: str, *order: str) -> DataFrame:
    """rows with rank, from 0 over all groups in order: groups are counted first, so no task ranks all rows."""
    sizes = rows.groupBy(group).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy(group).rowsBetween(Window.unboundedPreceding, -1)  # one row a group
    first = sizes.select(group, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_first"))
    place = F.row_number().over(Window.partitionBy(group).orderBy(*order))
    return rows.join(first, group).withColumn("rank", F.col("_first") + place - 1).drop("_first")


def chain(ranks: DataFrame, exponent) -> DataFrame:
    """A zigzag chain of rows (rank, ...)."""
    r = F.col("rank")
    return ranks.select(r.cast("long").alias("atom"), (r * 2.4).alias("x"), ((r % 2) * 0.6).alias("y"), F.lit(0.0).alias("z"), exponent.alias("e"))


def hex_flake(spark: SparkSession, k: int) -> DataFrame:
    """atom, heavy, x, y, z of the hexagonal flake with k rings a side: 6 k^2 carbons, 6 k hydrogens on its rim.

    Carbons are the corners of the rings at most k - 1 steps from the centre; a carbon with two neighbours holds one hydrogen.
    """
    one = spark.range(1 - k, k).select(F.col("id").alias("u"))
    rings = one.join(one.select(F.col("u").alias("v"))).where(F.abs(F.col("u") + F.col("v")) <= k - 1)
    # corners in thirds of the lattice of ring centres
    turn = F.array(*[F.struct(F.lit(p).alias("p"), F.lit(q).alias("q")) for p, q in ((1, 1), (-2, 1), (1, -2), (-1, -1), (2, -1), (-1, 2))])
    corners = rings.select("u", "v", F.inline(turn)).select((3 * F.col("u") + F.col("p")).alias("a"), (3 * F.col("v") + F.col("q")).alias("b")).distinct()
    carbons = corners.select(((F.col("a") + F.col("b") / 2) / math.sqrt(3) * RING).alias("x"), (F.col("b") / 2 * RING).alias("y"))
    two = carbons.select(F.col("x").alias("x2"), F.col("y").alias("y2"))
    d2 = (F.col("x") - F.col("x2")) ** 2 + (F.col("y") - F.col("y2")) ** 2
    near = carbons.join(two, (d2 > 0.01) & (d2 < (1.1 * RING) ** 2)).groupBy("x", "y").agg(F.count(F.lit(1)).alias("n"), F.avg("x2").alias("mx"), F.avg("y2").alias("my"))
    rim = near.where("n = 2").withColumn("w", HYDROGEN / F.sqrt((F.col("x") - F.col("mx")) ** 2 + (F.col("y") - F.col("my")) ** 2))
    hydrogens = rim.select((F.col("x") + (F.col("x") - F.col("mx")) * F.col("w")).alias("x"), (F.col("y") + (F.col("y") - F.col("my")) * F.col("w")).alias("y"), F.lit(False).alias("heavy"))
    every = near.where("n >= 2").select("x", "y", F.lit(True).alias("heavy")).unionByName(hydrogens)
    return every.select(F.monotonically_increasing_id().alias("atom"), "heavy", "x", "y", F.lit(0.0).alias("z"))


def linear_alkane(spark: SparkSession, m: int) -> DataFrame:
    """atom, heavy, x, y, z of a zigzag of m carbons with two hydrogens each and one more at both ends."""
    i = F.col("id")
    cos, sin = CHAIN * math.cos(math.radians(35.25)), CHAIN * math.sin(math.radians(35.25))
    y = F.when(i % 2 == 0, 0.0).otherwise(sin)
    out = F.when(i % 2 == 0, -0.58 * HYDROGEN).otherwise(0.58 * HYDROGEN)
    row = lambda heavy, x, yy, z: F.struct(F.lit(heavy).alias("heavy"), x.alias("x"), yy.alias("y"), F.lit(z).alias("z"))
    x = i * cos
    sides = F.array(row(True, x, y, 0.0), row(False, x, y + out, 0.82 * HYDROGEN), row(False, x, y + out, -0.82 * HYDROGEN))
    ends = F.concat(F.filter(F.array(row(False, x - HYDROGEN, y, 0.0)), lambda _: i == 0), F.filter(F.array(row(False, x + HYDROGEN, y, 0.0)), lambda _: i == m - 1))
    return spark.range(m).select(i.alias("c"), F.inline(F.concat(sides, ends))).select(F.monotonically_increasing_id().alias("atom"), "heavy", "x", "y", "z")


def near_pairs(points: DataFrame, cutoff: float) -> DataFrame:
    """Pairs (a, b), a >= b, of points (atom, x, y, z) at most cutoff apart: an equi-join of cells, no pair of far cells is made."""
    cell = [F.floor(F.col(c) / cutoff).cast("long") for c in "xyz"]
    here = points.select(F.col("atom").alias("a"), *[F.col(c).alias(c + "1") for c in "xyz"], *[c.alias(f"c{k}") for k, c in enumerate(cell)])
    around = F.array(*map(F.lit, (-1, 0, 1)))
    there = points.select(F.col("atom").alias("b"), *[F.col(c).alias(c + "2") for c in "xyz"], *[c.alias(f"c{k}") for k, c in enumerate(cell)])
    for k in range(3):
        there = there.withColumn("_d", F.explode(around)).withColumn(f"c{k}", F.col(f"c{k}") + F.col("_d")).drop("_d")
    r2 = sum((F.col(c + "1") - F.col(c + "2")) ** 2 for c in "xyz")
    return here.join(there, ["c0", "c1", "c2"]).where((F.col("a") >= F.col("b")) & (r2 <= cutoff * cutoff)).select("a", "b")
