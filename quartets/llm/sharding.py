"""Sharding by extendible hashing.

A document's key is a 60-bit hash. The directory is indexed by leading hash bits: a bucket starts as
the whole table, and only a bucket over the byte limit splits on one more bit, until each fits. Sizes
are first summed by ``bits`` leading bits, a few more than an even split would need, so directory work
is in proportion to the number of shards and not of documents. Buckets still too large at that depth
are split alone, on further bits.

Equal keys can't be told apart by hash bits; where they alone exceed the limit, the bucket at the last
bit is cut by the running size of its rows. A single document over the limit is a shard of its own or
shares one with no other row, and ``oversize`` says so.

Defined results: a null or empty text has 0 bytes and is placed like any other; repeated rows have equal
keys and stay together while they fit; an empty table has no shards; a text of any length is one row;
columns of the input pass through, those named like results are replaced.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from quartets.llm.common import stored

BITS = 60
#: Text bytes of a shard.
LIMIT = 16 * 1024 * 1024
#: Rows of a directory that may be broadcast (two longs and an int each, 24 MB).
BROADCAST_ROWS = 1 << 20
STEP = 6


def keyed(docs: DataFrame, names: list[str], text: str, key: list[str]) -> DataFrame:
    """row (the columns of docs in names), _hash (the first 60 bits of an md5 of the key columns) and _bytes (of the text)."""
    parts = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in key]
    digest = F.substring(F.md5(F.concat_ws("\u001f", *parts)), 1, BITS // 4)
    return docs.select(F.struct(*names).alias("row"), F.conv(digest, 16, 10).cast("long").alias("_hash"), F.coalesce(F.octet_length(F.col(text)).cast("long"), F.lit(0).cast("long")).alias("_bytes"))


def _prefix(bits):
    return F.shiftrightunsigned("_hash", BITS - bits) if isinstance(bits, int) else F.expr(f"shiftrightunsigned(_hash, {BITS} - {bits})")


def _fit(sums: DataFrame, low: int, high: int, limit: int) -> DataFrame:
    """sums (prefix at depth high, bytes, rows) with the least depth in low..high whose bucket fits, else null."""
    levels = sums.withColumn("d", F.explode(F.sequence(F.lit(low), F.lit(high)))).withColumn("up", F.expr(f"shiftrightunsigned(prefix, {high} - d)"))
    fits = levels.groupBy("d", "up").agg(F.sum("bytes").alias("shard_bytes"), F.sum("rows").alias("shard_docs")).where(F.col("shard_bytes") <= limit)
    best = levels.join(fits, ["d", "up"]).groupBy("prefix").agg(F.min_by(F.struct("d", "up", "shard_bytes", "shard_docs"), "d").alias("leaf"))
    return sums.join(best, "prefix", "left").select("prefix", "leaf.d", "leaf.up", "leaf.shard_bytes", "leaf.shard_docs")


def directory(keys: DataFrame, limit: int) -> list[tuple[int, DataFrame]]:
    """Parts of the directory: (bits, rows by prefix of so many bits with their leaf, or null where deeper bits are needed)."""
    total = keys.agg(F.sum("_bytes")).first()[0] or 0
    bits = min(BITS, max(1, math.ceil(math.log2(max(1, total / limit))) + STEP))
    low, parts, rest = 0, [], keys
    while True:
        sums = rest.groupBy(_prefix(bits).alias("prefix")).agg(F.sum("_bytes").alias("bytes"), F.count(F.lit(1)).alias("rows"))
        part = stored(_fit(sums, low, bits, limit))
        parts.append((bits, part))
        if bits == BITS or not part.where("d is null").limit(1).count():
            return parts
        open_ = part.where("d is null").select("prefix")
        rest = rest.withColumn("prefix", _prefix(bits)).join(open_, "prefix", "left_semi").drop("prefix")
        low, bits = bits + 1, min(BITS, bits + STEP)


def shard(docs: DataFrame, *, text: str = "text", key: list[str] | None = None, limit: int = LIMIT) -> DataFrame:
    """docs with depth, shard (bits of the bucket as text), part (0 but for buckets of equal keys), shard_bytes, oversize."""
    key = key or ["doc_id", text]
    names = [c for c in docs.columns if c not in ("depth", "shard", "part", "shard_bytes", "oversize")]
    rows = keyed(docs, names, text, key)
    out, rest = None, rows
    for bits, entries in directory(rows.select("_hash", "_bytes"), limit):
        e = entries.withColumnRenamed("prefix", "_p")
        small = entries.count() <= BROADCAST_ROWS
        found = rest.withColumn("_p", _prefix(bits)).join(F.broadcast(e) if small else e, "_p")
        placed = found.where("d is not null").withColumn("part", F.lit(0).cast("long"))
        out = placed if out is None else out.unionByName(placed)
        rest = found.where("d is null").select("row", "_hash", "_bytes")
        last = bits == BITS
    if last:  # equal keys beyond the limit: cut by running size
        w = Window.partitionBy("_hash").orderBy(*[F.col("row")[c] for c in key if c in names])
        cut = rest.withColumn("_n", F.row_number().over(w)).withColumn("_sum", F.sum("_bytes").over(w.rowsBetween(Window.unboundedPreceding, 0)))
        # a new part begins where the running size passes a multiple of half the limit, so that parts fit
        half = max(1, limit // 2)
        cut = cut.withColumn("part", F.when(F.col("_bytes") > half, -F.col("_n").cast("long")).otherwise(F.floor(F.col("_sum") / half)))
        sizes = Window.partitionBy("_hash", "part")
        cut = cut.withColumns({"d": F.lit(BITS), "up": F.col("_hash"), "shard_bytes": F.sum("_bytes").over(sizes), "shard_docs": F.count(F.lit(1)).over(sizes), "_p": F.col("_hash")})
        out = out.unionByName(cut.drop("_n", "_sum"))
    bits_text = F.when(F.col("d") > 0, F.expr("lpad(bin(up), d, '0')")).otherwise("")
    return out.select("row.*", F.col("d").cast("int").alias("depth"), bits_text.alias("shard"), "part", "shard_bytes", (F.col("shard_bytes") > limit).alias("oversize"))


def shard_report(docs: DataFrame, *, limit: int = LIMIT) -> DataFrame:
    rows = docs.select("doc_id", "text")
    return shard(rows.withColumn("n_bytes", F.coalesce(F.octet_length("text").cast("long"), F.lit(0).cast("long"))), limit=limit).select("doc_id", "n_bytes", "depth", "shard", "part", "shard_bytes", "oversize")
