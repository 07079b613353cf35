"""The fixed-point loop: a density gives a Fock matrix, the Fock matrix a density, until neither changes.

P is C C^T over the occupied columns, half the density of closed shells; F = H + 2 J(P) - K(P), and the
energy is the sum of P (H + F) and the nuclear repulsion.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quartets.operators import contraction, gaussians, linalg, pairs
from quartets.sources.tables import kept


class Invariants:
    """What no iteration changes: H, S, X and the screened pairs, each computed once and stored."""

    def __init__(self, funcs: DataFrame, nuclei: DataFrame, *, tau: float = 1e-10):
        pp = kept(gaussians.primitive_pairs(funcs))
        self.s, self.h = kept(gaussians.overlap(pp)), kept(gaussians.core_hamiltonian(pp, nuclei))
        self.x = kept(linalg.transform_x(self.s))
        self.pairs = kept(pairs.significant(gaussians.contracted_pairs(pp), tau))
        self.quartets = kept(gaussians.values(pairs.screened(self.pairs)))
        self.nuclear = gaussians.repulsion(nuclei).first()["v"]


def fock_of(quartets: DataFrame, h: DataFrame, p: DataFrame, *, exchange_scale: float = 1.0) -> DataFrame:
    both = contraction.gathered(contraction.six_blocks(quartets, p))
    return contraction.fock(h, both.select("i", "j", F.col("coulomb").alias("v")), both.select("i", "j", F.col("exchange").alias("v")), exchange_scale=exchange_scale)


def energy(p: DataFrame, h: DataFrame, f: DataFrame) -> DataFrame:
    """One row: the electronic energy, the sum of P (H + F)."""
    w = h.unionByName(f.select("i", "j", "v")).groupBy("i", "j").agg(F.sum("v").alias("w"))
    return p.join(w, ["i", "j"]).agg(F.coalesce(F.sum(F.col("v") * F.col("w")), F.lit(0.0)).alias("energy"))


def run(funcs: DataFrame, nuclei: DataFrame, electrons: int, *, tol: float = 1e-8, most: int = 60, guess: DataFrame | None = None, step: str = "eigen", damping: float = 0.0, tau: float = 1e-10) -> dict:
    """f, p, c (None by purification) and trace: (iteration, energy, largest change of P) of each iteration.

    guess: a density, or none for zero. Only closed shells: an odd number of electrons is an error, as
    is no convergence within ``most`` iterations. Invariants are stored once; matrices of an iteration
    replace those of the one before.
    """
    if electrons % 2 or electrons <= 0:
        raise ValueError("closed shells need an even number of electrons")
    occupied, inv = electrons // 2, Invariants(funcs, nuclei, tau=tau)
    n = inv.x.agg(F.countDistinct("j")).first()[0]
    if occupied > n:
        raise ValueError(f"{electrons} electrons do not fit {n} functions")
    p = kept(guess if guess is not None else inv.h.select("i", "j", F.lit(0.0).alias("v")))
    trace, c = [], None
    for turn in range(most):
        f = kept(fock_of(inv.quartets, inv.h, p))
        e = energy(p, inv.h, f).first()["energy"] + inv.nuclear
        fp = kept(linalg.congruence(inv.x, f))
        if step == "purify" and occupied < n:
            dp, _ = linalg.purify(fp, n, occupied)
        else:
            dp, cp = linalg.density_eigen(fp, occupied)
            c = linalg.matmul(inv.x, cp) if step == "eigen" else None
        new = linalg.matmul(linalg.matmul(inv.x, dp), linalg.transpose(inv.x))
        if damping:
            new = linalg.axpy((1 - damping, new), (damping, p))
        new = kept(new)
        change = linalg.delta(new, p).first()["largest"]
        trace.append((turn, e, change))
        if change < tol:
            return {"f": f, "p": new, "c": c, "trace": trace, "invariants": inv}
        p = kept(new, new, p)
    raise RuntimeError(f"no convergence in {most} iterations: {trace[-1]}")
