"""Pair values, significance, neighbour sets and the Cauchy-Schwarz screen without a Cartesian product."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Ways that the rows of one bucket of pair values are dealt to tasks.
SALT = 8
#: Steps an octave by which the counting screen groups pair values.
FINE = 32


def max_value(pairs: DataFrame) -> DataFrame:
    return pairs.agg(F.max("v").cast("double").alias("m"))


def significant(pairs: DataFrame, tau: float, *, relative: bool = False, convention: str = "rooted") -> DataFrame:
    """Pairs (with un-rooted value v) that may matter in some quartet; tau2 is added, the squared tolerance.

    rooted: sqrt(v) >= tau / sqrt(max), as a product of roots is compared with tau; printed: v >= tau / max, as
    a product of un-rooted values is. relative: tau is a multiple of the greatest such product, max or max^2.
    """
    top = F.broadcast(max_value(pairs))
    t = F.lit(float(tau)) * (1.0 if not relative else F.col("m") if convention == "rooted" else F.col("m") * F.col("m"))
    kept = pairs.join(top, F.lit(True)).withColumn("tau2", t * t)
    v = F.col("v").cast("double")
    return kept.where(v * F.col("m") >= F.col("tau2") if convention == "rooted" else v * F.col("m") >= t).drop("m")


def phi(pairs: DataFrame) -> DataFrame:
    """m, p for every significant pair in both orders."""
    return pairs.select(F.explode(F.array_distinct(F.array(F.struct(F.col("i").alias("m"), F.col("j").alias("p")), F.struct(F.col("j").alias("m"), F.col("i").alias("p"))))).alias("s")).select("s.m", "s.p")


def phi_stats(neighbours: DataFrame) -> DataFrame:
    """Per shell: size and span of its set, and what it shares with the set of the next shell."""
    size = neighbours.groupBy("m").agg(F.count(F.lit(1)).alias("size"), (F.max("p") - F.min("p") + 1).cast("long").alias("span"))
    shared = neighbours.join(neighbours.select((F.col("m") - 1).alias("m"), "p"), ["m", "p"]).groupBy("m").agg(F.count(F.lit(1)).alias("shared"))
    return size.join(shared, "m", "left").select("m", "size", "span", F.coalesce("shared", F.lit(0)).cast("long").alias("shared"))


def screened(pairs: DataFrame, *, salt: int = SALT, carry: bool = False) -> DataFrame:
    """bra, ket (structs of pairs) of each unordered pair of pairs whose value product reaches tau2.

    Pairs are bucketed by the exponent of v; a bra meets only the buckets that can reach the tolerance,
    by an equi-join; salt deals a crowded bucket to several tasks. What is made is in proportion to what is
    kept: products within a bucket pair differ by a factor of four at most. Only (i, j, v) take part; what else
    the pairs carry is joined to the survivors, or goes along (carry), which is less to move where it is a few
    numbers and most pairs have many partners.
    """
    more = [c for c in pairs.columns if c not in ("i", "j", "v", "tau2")]
    if more and not carry:
        slim = screened(pairs.select("i", "j", "v", "tau2"), salt=salt)
        for side in ("bra", "ket"):
            whole = pairs.select(F.struct(*[c for c in pairs.columns if c != "tau2"]).alias("_whole"))
            slim = slim.join(whole, (F.col(f"{side}.i") == F.col("_whole.i")) & (F.col(f"{side}.j") == F.col("_whole.j"))).withColumn(side, F.col("_whole")).drop("_whole")
        return slim.select("bra", "ket")
    cols = ["i", "j", "v", *more]
    e = F.floor(F.log2(F.col("v").cast("double"))).cast("int")
    some = pairs.where(F.col("v") > 0).withColumn("_e", e)
    range_ = some.agg(F.min("_e").alias("lo"), F.max("_e").alias("hi"))
    bra = some.join(F.broadcast(range_), F.lit(True)).select(F.struct(*cols).alias("bra"), "tau2", F.pmod(F.xxhash64("i", "j"), F.lit(salt)).alias("_s"), "_e", "lo", "hi")
    least = F.greatest(F.col("lo"), F.when(F.col("tau2") > 0, F.ceil(F.log2("tau2")) - 2 - F.col("_e")).otherwise(F.col("lo")).cast("int"))
    bra = bra.withColumn("_least", least).where("_least <= hi").withColumn("_k", F.explode(F.sequence("_least", "hi"))).drop("_e", "lo", "hi", "_least")
    ket = some.select(F.struct(*cols).alias("ket"), F.col("_e").alias("_k"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salt - 1).cast("long"))).alias("_s"))
    out = bra.join(ket, ["_k", "_s"])
    above = (F.col("bra.i") > F.col("ket.i")) | ((F.col("bra.i") == F.col("ket.i")) & (F.col("bra.j") >= F.col("ket.j")))
    return out.where(above & (F.col("bra.v").cast("double") * F.col("ket.v").cast("double") >= F.col("tau2"))).select("bra", "ket")


def atom_pair_values(pairs: DataFrame, atom_of) -> DataFrame:
    """The greatest value of the shell pairs of two atoms; atom_of maps a shell column to its atom."""
    a, b = atom_of(F.col("i")), atom_of(F.col("j"))
    return pairs.groupBy(F.greatest(a, b).alias("atom_m"), F.least(a, b).alias("atom_n")).agg(F.max("v").alias("v"))


def unique_quartet_count(pairs: DataFrame) -> DataFrame:
    """kept: how many unordered pairs of pairs screened() would make, without making them.

    Values are counted by FINE steps of their logarithm an octave. Steps whose sum lies safely above the
    tolerance count as a whole; only the few at the border are compared, through counts of equal values.
    """
    v = F.col("v").cast("double")
    step = lambda x: F.log2(x) * FINE
    values = pairs.where("v > 0").groupBy(v.alias("v"), "tau2").agg(F.count(F.lit(1)).alias("n")).withColumn("s", F.floor(step("v")).cast("int"))
    # the step that the partner's has to reach; a rounded logarithm can be one step off, hence the margins
    values = values.withColumn("least", F.when(F.col("tau2") > 0, F.ceil(step("tau2")).cast("int") - F.col("s") + 1).otherwise(F.lit(-2200 * FINE)))
    steps = values.groupBy("s", "least").agg(F.sum("n").alias("n"))  # bounded by the range of doubles, not by the data
    other = steps.select(F.col("s").alias("b"), F.col("n").alias("m"))
    sure = steps.join(F.broadcast(other), F.col("b") >= F.col("least")).agg(F.sum(F.col("n") * F.col("m")).alias("c"))
    near = values.withColumn("b", F.explode(F.array(*[F.col("least") - k for k in range(1, 6)])))
    kets = values.select(F.col("s").alias("b"), F.col("v").alias("w"), F.col("n").alias("m"))
    near = near.join(kets, "b").where(F.col("v") * F.col("w") >= F.col("tau2")).agg(F.sum(F.col("n") * F.col("m")).alias("c"))
    own = values.agg(F.sum(F.when(F.col("v") * F.col("v") >= F.col("tau2"), F.col("n"))).alias("c"))
    return sure.unionByName(near).unionByName(own).agg((F.coalesce(F.sum("c"), F.lit(0)) / 2).cast("long").alias("kept"))
