"""Renumbering of shells by place: cells in natural, Z or axis order, or none, and the quality of an order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quartets.operators import tasks
from quartets.operators.geometry import ranked

BITS = 10  # of a cell number on each axis in Z order


def spread(c: Column) -> Column:
    """The bits of a small number with two zeros after each."""
    out = F.lit(0).cast("long")
    for b in range(BITS):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("long")), 3 * b))
    return out


def cells(points: DataFrame, *, edge: float, order: str = "natural") -> DataFrame:
    """points (atom, x, y, z, ...) with rank, the new number; ids are arbitrary within a cell, ties go by atom.

    order: none keeps the given numbers, random shuffles them by a fixed rule, axis sorts by x alone,
    natural goes through the cells of a cube by x, y, z, morton interleaves the bits of the three.
    """
    low = points.agg(*[F.min(c).alias("l" + c) for c in "xyz"])  # one row
    at = points.join(F.broadcast(low))
    cell = {c: F.floor((F.col(c) - F.col("l" + c)) / edge).cast("long") for c in "xyz"}
    if order == "none":
        key = F.lit(0).cast("long")
        at = at.withColumn("_tie", F.col("atom"))
    elif order == "random":
        key = F.pmod(F.col("atom") * 7919, F.lit(104729))
        at = at.withColumn("_tie", F.col("atom"))
    elif order == "axis":
        key = cell["x"]
        at = at.withColumn("_tie", F.col("x"))
    elif order == "natural":
        key = (cell["x"] * 1024 + cell["y"]) * 1024 + cell["z"]
        at = at.withColumn("_tie", F.col("atom"))
    elif order == "morton":
        key = F.shiftleft(spread(cell["x"]), 2).bitwiseOR(F.shiftleft(spread(cell["y"]), 1)).bitwiseOR(spread(cell["z"]))
        at = at.withColumn("_tie", F.col("atom"))
    else:
        raise ValueError(order)
    return ranked(at.withColumn("cell", key), "cell", "_tie", "atom").drop("lx", "ly", "lz", "_tie")


def quality(neighbours: DataFrame) -> DataFrame:
    """Of sets (m, p): mean size, mean span, mean number shared with the next set, and runs of consecutive members."""
    size = neighbours.groupBy("m").agg(F.count(F.lit(1)).alias("size"), (F.max("p") - F.min("p") + 1).alias("span"))
    shared = neighbours.join(neighbours.select((F.col("m") - 1).alias("m"), "p"), ["m", "p"]).groupBy("m").agg(F.count(F.lit(1)).alias("shared"))
    runs = tasks.islands(neighbours, ["m"], "p")
    return size.join(shared, "m", "left").join(runs, "m").agg(F.avg("size").alias("size"), F.avg("span").alias("span"), F.avg(F.coalesce("shared", F.lit(0))).alias("shared"), F.sum("runs").cast("long").alias("runs"))
