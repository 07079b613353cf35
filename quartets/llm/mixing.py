"""Mixing sources to target weights by pivotal dependent rounding.

Each source gets a target, a share of all words by its weight, at most ``cap`` times its own words. A
document of the source is to be taken target / source words times: the whole part for sure, the rest as
a fractional copy. Fractions of a source are rounded in pairs: words of expected mass move from one
document to the other, at random and without bias, until one of the two is 0 or 1, so that the mass of
the pair stays what it was. A group of bounded size leaves one fraction; those residuals are grouped
and rounded in the same way, level by level, until one is left for each source. A source is thus off
its target by less than one document.

Random numbers are hashes of the two documents, and groups are dealt by a hash, so reruns agree.

Defined results: a null or empty text has size 0 and is taken 0 words; a null source is a source, last
in the order; repeated rows are units of their own; an empty table gives an empty mix; columns of the
input pass through, whatever their names; a text of any length is one unit.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from quartets.llm.common import mix64, stored

WORD = "[^\\x20\\x09-\\x0D]+"
#: Units that one task rounds at a time.
GROUP = 8000
#: Sources whose targets are broadcast; beyond, they are joined by a shuffle.
BROADCAST_SOURCES = 100_000


def word_count(text: str | Column = "text") -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


def source_targets(sizes: DataFrame, *, source: str = "source", size: str = "size", cap: float = 3.0, cycle: int = 3) -> DataFrame:
    """Per source: source_size, weight (1, 2, ..., cycle by code point order, null last), target.

    Filling to the caps has a closed form: in order of cap / weight, the level that holds if just the
    sources before are full rises to its maximum at the first source that is not full.
    """
    order = Window.orderBy(F.col(source).asc_nulls_last())
    s = sizes.groupBy(source).agg(F.sum(size).alias("source_size"), F.count(F.lit(1)).alias("source_docs"))
    s = s.withColumn("weight", (1 + (F.row_number().over(order) - 1) % cycle).cast("double"))
    s = s.withColumn("_full", cap * F.col("source_size"))
    by_ratio = Window.orderBy((F.col("_full") / F.col("weight")).asc(), F.col(source).asc_nulls_last())
    before = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy()
    left = F.sum("source_size").over(every) - F.coalesce(F.sum("_full").over(before), F.lit(0.0))
    width = F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    s = s.withColumn("_level", left / width)  # width holds the weight of the row itself
    s = s.withColumn("target", F.least(F.max("_level").over(every) * F.col("weight"), F.col("_full")))
    return s.select(source, "source_size", "source_docs", "weight", "target")


def _uniform(a: int, b: int, seed: int) -> float:
    x = mix64(np.array([(a * 0x9E3779B97F4A7C15 + b + seed) & 0xFFFFFFFFFFFFFFFF], np.uint64))
    return float(x[0] >> np.uint64(11)) * 2.0**-53


def pivot(sizes: list[float], parts: list[float], marks: list[int], seed: int) -> tuple[list[float], int]:
    """Rounds parts in one sweep; gives the new parts and the index of the one left fractional, or -1."""
    out = list(parts)
    open_ = -1
    for i, p in enumerate(out):
        if not 0.0 < p < 1.0:
            continue
        if open_ < 0:
            open_ = i
            continue
        a, b, pa = sizes[open_], sizes[i], out[open_]
        up = min(a * (1 - pa), b * p)  # words that can move to the first, or to the second
        down = min(a * pa, b * (1 - p))
        gain = up if _uniform(marks[open_], marks[i], seed) * (up + down) < down else -down
        # what reaches its bound is set to it; the other takes the exact rest
        if gain > 0:
            new_a = 1.0 if up == a * (1 - pa) else pa + gain / a
            new_b = 0.0 if up == b * p else p - gain / b
        else:
            new_a = 0.0 if down == a * pa else pa + gain / a
            new_b = 1.0 if down == b * (1 - p) else p - gain / b
        out[open_], out[i] = new_a, new_b
        if not 0.0 < new_a < 1.0:
            open_ = i if 0.0 < new_b < 1.0 else -1
    return out, open_


def _round_group(seed: int, last: bool):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["mark", "copy"], kind="stable").reset_index(drop=True)
        marks = (pdf["mark"].astype(np.int64) ^ pdf["copy"].astype(np.int64)).tolist()
        out, left = pivot(pdf["size"].astype(float).tolist(), pdf["part"].tolist(), [m & 0xFFFFFFFFFFFFFFFF for m in marks], seed)
        if last and left >= 0:
            out[left] = 1.0 if _uniform(marks[left] & 0xFFFFFFFFFFFFFFFF, 0, seed) < out[left] else 0.0
        pdf["part"] = out
        return pdf

    return run


def copies(units: DataFrame, *, source: str = "source", seed: int = 11, group: int = GROUP) -> DataFrame:
    """units (source, mark, copy, size, whole, part, source_docs) with the part rounded to 0 or 1.

    mark and copy identify a unit. The reduction tree has as many levels as the largest source needs.
    """
    most = units.agg(F.max("source_docs")).first()[0] or 0
    spread = F.xxhash64("mark", "copy", F.lit(seed))
    todo = units.withColumn("groups", F.ceil(F.col("source_docs") / group).cast("long"))
    done = None
    while most > 0:
        last = most <= group
        dealt = todo.withColumn("deal", F.pmod(spread, F.col("groups")) if not last else F.lit(0).cast("long"))
        rounded = dealt.groupBy(source, "deal").applyInPandas(_round_group(seed, last), dealt.schema)
        if not last:
            rounded = stored(rounded)
        settled = rounded.where((F.col("part") <= 0) | (F.col("part") >= 1)) if not last else rounded
        done = settled if done is None else done.unionByName(settled)
        if last:
            break
        todo = rounded.where((F.col("part") > 0) & (F.col("part") < 1)).drop("deal")
        todo = todo.withColumn("groups", F.ceil(F.col("groups") / group).cast("long"))
        most = -(-most // group)
    return (units if done is None else done).select(source, "mark", "copy", (F.col("whole") + F.col("part")).cast("long").alias("copies"), *[c for c in units.columns if c not in (source, "mark", "copy", "whole", "part", "source_docs")], "whole")


def with_targets(sized: DataFrame, *, source: str = "source", cap: float = 3.0, cycle: int = 3) -> DataFrame:
    """sized (source, size, ...) with source_size, source_docs, target, whole and part of its copies."""
    targets = stored(source_targets(sized, source=source, cap=cap, cycle=cycle))
    if targets.count() <= BROADCAST_SOURCES:
        targets = F.broadcast(targets)
    t = targets.withColumnRenamed(source, "_source")
    out = sized.join(t, sized[source].eqNullSafe(t["_source"]), "inner").drop("_source", "weight")
    rate = F.coalesce(F.try_divide(F.col("target"), F.col("source_size").cast("double")), F.lit(0.0))
    whole = F.when(F.col("size") > 0, F.floor(rate)).otherwise(0).cast("double")
    return out.withColumn("whole", whole).withColumn("part", F.when(F.col("size") > 0, rate - whole).otherwise(0.0))


def mix(docs: DataFrame, *, text: str = "text", source: str = "source", cap: float = 3.0, cycle: int = 3, seed: int = 11) -> DataFrame:
    """docs in the copies the mix takes: rows are repeated, or left out, as their number of copies says."""
    def numbered(rows: DataFrame) -> DataFrame:
        return rows.withColumn("copy", F.row_number().over(Window.partitionBy("mark").orderBy("mark")).cast("long"))

    mark = F.xxhash64(*docs.columns).alias("mark")
    sized = numbered(docs.select(mark, F.col(source).alias("source"), word_count(text).alias("size")))
    taken = copies(with_targets(stored(sized), cap=cap, cycle=cycle), seed=seed).where("copies > 0").select("mark", "copy", "copies")
    out = numbered(docs.select(F.struct(*docs.columns).alias("row"), mark)).join(taken, ["mark", "copy"])
    return out.select("row", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("row.*")


def mix_report(docs: DataFrame, *, cap: float = 3.0, cycle: int = 3, seed: int = 11) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken (words, repeats counted)."""
    sized = docs.select("doc_id", "source", word_count().alias("size"), F.xxhash64("doc_id", "text", "source").alias("mark"))
    sized = stored(sized.withColumn("copy", F.lit(0).cast("long")))
    out = copies(with_targets(sized, cap=cap, cycle=cycle), seed=seed)
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))
