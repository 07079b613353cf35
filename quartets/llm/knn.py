"""Exact top-k by a Voronoi join: pivots group queries and data, summaries bound, replicas are solved locally.

Vectors are integers (the query scales its components); the score is the inner product. Pivots are rows of
the table, about the root of their number, at most ``PIVOTS``. Every row joins the cell of its nearest pivot.
The summary of a cell with pivot c holds, over its rows y, the number, the radius max |y - c|, the greatest
norm, the interval of the part of y along c and the greatest part of y across it. For a query q, the score of
any row of the cell is at most the least of

* q.c + |q| radius,
* the best of q's part along c times the interval, plus |q's part across| times the part across,
* (|q|^2 + norm^2 - d^2) / 2, where d is what q is from the cell at least: by the radius, and by the planes
  halfway between c and the other pivots, beyond which no row of the cell lies;

and at least q.c - |q| radius. The floor of a query is a score that k other rows reach: the k-th best of its
exact scores with the pivots, or the lower bound at which the best cells hold k rows. A cell whose upper
bound is below the floor can't contribute, and the query is replicated to all others only. Cells are cut into
blocks of bounded size by a hash, so a hot cell or one vector that repeats is many tasks; each block keeps the
k best of each query it was sent, and those are merged by partial top-k sorts.

Where vectors have no groups (random ones of many dimensions) no bound can prune, and the join is all blocks
against all queries; ``share_sent`` tells.

Defined results: vectors that are null or hold null or non-finite components take no part, nor do rows
without an id; a shorter vector counts as filled up with zeros; ties go to the smaller id; all rows with the
id of the query are the query's own; a candidate that is there twice counts twice, a query once, with the
least of its vectors; empty tables give no rows; other columns are not read. Components are exact up to 2^20
in size.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quartets.llm.common import stored

#: Pivots at most (the driver holds them); rows of a block.
PIVOTS, BLOCK = 256, 8192
RESULT = "query_id long, rank int, vec_id long, score long"


def integral(vector: str | Column, scale: int = 1024) -> Column:
    """floor(scale * x) of every component, or null for a vector that takes no part."""
    v = F.col(vector) if isinstance(vector, str) else vector
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    return F.when(v.isNotNull() & good, F.transform(v, lambda x: F.floor(x.cast("double") * scale).cast("double")))


def _matrix(column: pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 1))


class Cells:
    """Pivots, summaries of their cells and the bounds they give."""

    def __init__(self, centres: np.ndarray, ids: np.ndarray):
        self.centres, self.ids = np.unique(centres, axis=0), ids
        self.rows = centres
        self.square = (self.centres * self.centres).sum(1)
        self.apart = np.sqrt(np.maximum(self.square[:, None] + self.square[None, :] - 2 * self.centres @ self.centres.T, 0))
        length = np.sqrt(self.square)
        self.unit = self.centres / np.where(length > 0, length, 1)[:, None]

    def place(self, x: np.ndarray):
        """Of each row: cell, distance, norm, part along and part across."""
        far = (x * x).sum(1)[:, None] - 2 * x @ self.centres.T + self.square[None, :]
        cell = far.argmin(1)
        dist = np.sqrt(((x - self.centres[cell]) ** 2).sum(1))
        along = (x * self.unit[cell]).sum(1)
        across = np.sqrt(((x - along[:, None] * self.unit[cell]) ** 2).sum(1))
        return cell, dist, np.sqrt((x * x).sum(1)), along, across

    def summarise(self, rows: list, block: int) -> None:
        s = {r["cell"]: r for r in rows}
        n = len(self.centres)
        got = lambda name: np.array([s[c][name] if c in s else 0 for c in range(n)], np.float64)
        self.count = got("n").astype(np.int64)
        self.radius, self.norm, self.low, self.high, self.across = (got(k) for k in ("radius", "norm", "low", "high", "across"))
        self.blocks = np.where(self.count > 0, np.maximum(1, -(-self.count // block)), 0)

    def wanted(self, own: np.ndarray, x: np.ndarray, copies: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(query, cell) numbers of the cells that may hold one of the k best of each query."""
        square = (x * x).sum(1)
        norm = np.sqrt(square)
        # rounding: of distances of such size, and of what follows from them
        tiny = 1e-11 * (square.max(initial=1.0) + self.square.max(initial=1.0) + self.norm.max(initial=0.0) ** 2) + 1e-6
        dots = x @ self.centres.T
        slack = norm[:, None] * self.radius[None, :] * (1 + 1e-9) + tiny
        far = np.maximum(square[:, None] - 2 * dots + self.square[None, :], 0)
        least = np.maximum(np.sqrt(far) - self.radius[None, :], 0)
        for s in range(0, len(x), 16):  # the planes between cells, some queries at a time
            some = far[s : s + 16]
            plane = (some[:, :, None] - some[:, None, :] - 4 * tiny) / np.maximum(2 * self.apart[None, :, :], 1e-9)
            plane[:, self.apart == 0] = 0
            least[s : s + 16] = np.maximum(least[s : s + 16], plane.max(2))
        least = np.maximum(least * (1 - 1e-9) - np.sqrt(tiny) * 1e-3, 0)
        high = np.minimum(dots + slack, (square[:, None] + self.norm[None, :] ** 2 - least * least) / 2 + tiny)
        part = x @ self.unit.T
        rest = np.sqrt(np.maximum(square[:, None] - part * part, 0) + tiny)
        high = np.minimum(high, np.maximum(part * self.low, part * self.high) + rest * self.across * (1 + 1e-9) + tiny)
        low = np.where(self.count > 0, dots - slack, -np.inf)
        best = np.argsort(-low, axis=1, kind="stable")
        enough = np.cumsum(self.count[best], axis=1) >= (k + copies)[:, None]  # the rows of the query's own id do not count
        rows = np.arange(len(x))
        floor = np.where(enough.any(1), low[rows, best[rows, enough.argmax(1)]], -np.inf)
        if len(self.rows) >= k:  # pivots are rows too
            exact = np.where(self.ids[None, :] == own[:, None], -np.inf, x @ self.rows.T)
            floor = np.maximum(floor, np.partition(exact, len(self.rows) - k, axis=1)[:, len(self.rows) - k])
        return np.nonzero((high >= floor[:, None] - tiny) & (self.count > 0)[None, :])


def joined(rows: DataFrame, *, k: int, id_col: str, vector: str, is_query: Column, pivots: int | None, block: int) -> tuple[DataFrame, DataFrame, Cells] | None:
    """(queries by the cells and blocks they are sent to, data by cell and block, the cells)."""
    part = rows.select(F.col(id_col).cast("long").alias("id"), F.col(vector).alias("v"), F.coalesce(is_query, F.lit(False)).alias("is_query")).where("id is not null and v is not null")
    total = part.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("v")).alias("dim")).first()
    if not total["n"]:
        return None
    dim = max(1, total["dim"])
    part = part.withColumn("v", F.when(F.size("v") < dim, F.concat("v", F.array_repeat(F.lit(0.0), F.lit(dim) - F.size("v")))).otherwise(F.col("v")))
    picked = part.orderBy(F.xxhash64("v"), "id").select("id", "v").limit(pivots or min(PIVOTS, max(8, math.isqrt(total["n"])))).collect()
    cells = Cells(np.array([r["v"] for r in picked], np.float64), np.array([r["id"] for r in picked], np.int64))

    def place(batches):
        for b in batches:
            found = cells.place(_matrix(b.column(1))) if b.num_rows else [np.zeros(0)] * 5
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(found[0].astype(np.int32)), *map(pa.array, found[1:])], names=["id", "v", "is_query", "cell", "dist", "norm", "along", "across"])

    placed = stored(part.mapInArrow(place, "id long, v array<double>, is_query boolean, cell int, dist double, norm double, along double, across double"))
    # one row a pivot
    summary = placed.groupBy("cell").agg(F.count(F.lit(1)).alias("n"), F.max("dist").alias("radius"), F.max("norm").alias("norm"), F.min("along").alias("low"), F.max("along").alias("high"), F.max("across").alias("across"))
    cells.summarise(summary.collect(), block)

    def send(batches):
        for b in batches:
            own = b.column(0).to_numpy()
            q, c = cells.wanted(own, _matrix(b.column(1)), b.column(2).to_numpy(), k)
            n = cells.blocks[c]
            q, cell = np.repeat(q, n), np.repeat(c, n)
            part_ = np.arange(len(q)) - np.repeat(np.cumsum(n) - n, n)
            for s in range(0, len(q), 2000):
                take = q[s : s + 2000]
                yield pa.RecordBatch.from_arrays([pa.array(own[take]), b.column(1).take(pa.array(take)), pa.array(cell[s : s + 2000].astype(np.int32)), pa.array(part_[s : s + 2000].astype(np.int32))], names=["id", "v", "cell", "part"])

    queries = placed.groupBy("id").agg(F.min(F.when(F.col("is_query"), F.col("v"))).alias("v"), F.count(F.lit(1)).alias("copies")).where("v is not null")
    asked = queries.mapInArrow(send, "id long, v array<double>, cell int, part int")
    in_cell = F.element_at(F.array(*[F.lit(max(1, int(n))) for n in cells.blocks]), F.col("cell") + 1)
    return asked, placed.select("id", "v", "cell", F.pmod(F.xxhash64("id"), in_cell).cast("int").alias("part")), cells


def top_k(rows: DataFrame, *, k: int = 10, id_col: str = "vec_id", vector: str = "v", is_query: Column, pivots: int | None = None, block: int = BLOCK) -> DataFrame:
    """query_id, rank, vec_id, score for each query row. vector: doubles with integral values, null to take no part."""
    sides = joined(rows, k=k, id_col=id_col, vector=vector, is_query=is_query, pivots=pivots, block=block)
    if sides is None:
        return rows.sparkSession.createDataFrame([], RESULT)

    def solve(left: pa.Table, right: pa.Table) -> pa.Table:
        out = [(np.zeros(0, np.int64),) * 3]
        if left.num_rows and right.num_rows:
            rid = right.column("id").to_numpy()
            y, x, qid = _matrix(right.column("v")), _matrix(left.column("v")), left.column("id").to_numpy()
            for s in range(0, len(x), 256):
                score = x[s : s + 256] @ y.T
                for q, line in zip(qid[s : s + 256], score, strict=True):
                    line[rid == q] = -np.inf
                    # all that reach the k-th score, so that ties are settled by id
                    keep = np.flatnonzero(line >= np.partition(line, len(line) - k)[len(line) - k]) if len(line) > k else np.arange(len(line))
                    keep = keep[line[keep] > -np.inf]
                    keep = keep[np.lexsort((rid[keep], -line[keep]))][:k]
                    out.append((np.full(len(keep), q), rid[keep], line[keep].astype(np.int64)))
        return pa.table({name: np.concatenate([o[i] for o in out]) for i, name in enumerate(("query_id", "vec_id", "score"))})

    local = sides[0].groupBy("cell", "part").cogroup(sides[1].groupBy("cell", "part")).applyInArrow(solve, "query_id long, vec_id long, score long")
    place = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return local.withColumn("rank", place).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def share_sent(rows: DataFrame, *, k: int = 10, id_col: str = "vec_id", vector: str = "v", is_query: Column, pivots: int | None = None, block: int = BLOCK) -> float:
    """Of all pairs of a query and a block, the share that the bounds leave to be solved."""
    sides = joined(rows, k=k, id_col=id_col, vector=vector, is_query=is_query, pivots=pivots, block=block)
    if sides is None:
        return 0.0
    n = rows.where(F.coalesce(is_query, F.lit(False)) & F.col(vector).isNotNull()).select(id_col).distinct().count()
    return sides[0].count() / max(1, n * int(sides[2].blocks.sum()))
