"""Suffix-array deduplication with run-length indexes: every byte inside a repeated string of 200 bytes goes.

1. Equal whole texts are one text with a count.
2. Each window of ``length`` bytes is dealt by the least hash of its ``gram``-byte grams. Successive windows
   with one such anchor are a piece, a string of bounded size; equal windows have equal anchors, whatever
   document holds them, so an anchor seen once needs an index only if its piece may hold a window twice: its
   anchor then rules on after a window that begins with it. Only (text, anchor, place) is shuffled here.
3. Pieces of the other anchors are named by their md5, and equal pieces are one piece with a count: all of it
   repeats. Names and places are stored and shuffled; the bytes of a piece are cut out once, for its block.
4. Distinct pieces are dealt by anchor to blocks of bounded size. A block sorts the suffixes of its pieces,
   takes the Burrows-Wheeler transform and keeps its runs: where the preceding symbol changes between two
   neighbours in suffix order, both ends of the run are sampled and their longest common prefix is the
   matching statistic that is streamed out. A match of other neighbours is the tail of such a one, as they
   share the preceding symbol too, so samples at run ends cover every repeated window.
5. An anchor of more than ``CROWD`` distinct pieces would crowd a block. Its pieces are texts of the same
   problem with longer grams, which divide their windows further: steps 2 to 5 are repeated for them. At the
   last, grams are as long as windows, a piece is one window and an anchor has one distinct piece.
6. Matches go back to all owners of a piece, and each text takes the union.

Defined results: null is an empty text; texts under ``length`` bytes keep all; repeated rows are copies of
each other; matches never cross documents; an empty table gives no rows; columns pass through in ``remove``;
a text of any length is one row in one task, its pieces are rows of bounded size.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quartets.llm.common import bucketed, fresh, mix64, release, split_join, stored, utf8

LENGTH, GRAM = 200, 64
#: Distinct pieces of one anchor that go to a block, and bytes of pieces that a block is meant to hold.
CROWD, BLOCK = 1000, 1 << 18
_P = np.uint64(0x9E3779B97F4A7C15)
_P_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    return np.multiply.accumulate(np.concatenate((np.ones(1, np.uint64), np.full(n, base))))


def grams(x: np.ndarray, k: int) -> np.ndarray:
    """A hash of x[i : i + k] for each i."""
    n = len(x) - k + 1
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum((x.astype(np.uint64) + np.uint64(1)) * _powers(_P, len(x))[: len(x)])))
    return mix64((sums[k:] - sums[:-k]) * _powers(_P_INV, n)[:n])


def anchors(x: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Anchor, start and number of windows of the pieces of one text, and whether one may hold a window twice."""
    if len(x) < length:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, bool)
    h, width, span = grams(x, gram), length - gram + 1, 1
    m = h
    while span * 2 <= width:
        m = np.minimum(m[:-span], m[span:])
        span *= 2
    if span < width:
        m = np.minimum(m[: len(m) - (width - span)], m[width - span :])
    new = np.concatenate(([True], m[1:] != m[:-1]))
    start = np.flatnonzero(new)
    run = np.diff(np.concatenate((start, [len(m)])))
    if run.max() > width:  # periodic texts: pieces stay bounded
        parts = -(-run // width)
        again = np.repeat(start, parts) + (np.arange(parts.sum()) - np.repeat(np.cumsum(parts) - parts, parts)) * width
        start, run = again, np.diff(np.concatenate((again, [len(m)])))
    # of two equal windows of a piece, the first has the anchor before the second does: some window of the
    # piece begins with the anchor, and the next one still has it
    again = h[: len(m)] == m
    again[start + run - 1] = False
    return m[start], start, run, np.logical_or.reduceat(again, start)


def _texts(batch, column: int):
    """Bytes of each text of a batch as an array."""
    raw, at = utf8(batch.column(column))
    x = np.frombuffer(raw, np.uint8)
    return (x[at[i] : at[i + 1]] for i in range(batch.num_rows))


def pieces_of(texts: DataFrame, length: int, gram: int) -> DataFrame:
    """key, anchor, start, windows, twice."""

    def run(batches):
        for batch in batches:
            for i, x in enumerate(_texts(batch, 1)):
                a, start, n, twice = anchors(x, length, gram)
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array([batch.column(0)[i].as_py()] * len(a), pa.binary()), pa.array(a.astype(np.int64)), pa.array(start.astype(np.int32)), pa.array(n.astype(np.int32)), pa.array(twice)], names=["key", "anchor", "start", "windows", "twice"])

    return texts.select("key", "text").mapInArrow(run, "key binary, anchor long, start int, windows int, twice boolean")


def _cuts(batch, size):
    """Parts of at most 2000 of the list in the third column, with their texts: (key, [(entry, its bytes)])."""
    for i, x in enumerate(_texts(batch, 1)):
        raw, key, some = x.tobytes(), batch.column(0)[i].as_py(), batch.column(2)[i].as_py()
        for s in range(0, len(some), 2000):
            yield key, [(p, raw[p["start"] : p["start"] + size(p)]) for p in some[s : s + 2000]]


def named(texts: DataFrame, length: int) -> DataFrame:
    """key, anchor, start, size, id of the pieces at the list ``places`` of texts; a piece's md5 is its id."""

    def run(batches):
        for batch in batches:
            for key, some in _cuts(batch, lambda p: p["windows"] + length - 1):
                yield pa.RecordBatch.from_arrays(
                    [pa.array([key] * len(some), pa.binary()), pa.array([p["anchor"] for p, _ in some], pa.int64()), pa.array([p["start"] for p, _ in some], pa.int32()), pa.array([len(raw) for _, raw in some], pa.int32()), pa.array([hashlib.md5(raw).digest() for _, raw in some], pa.binary())],
                    names=["key", "anchor", "start", "size", "id"],
                )

    return texts.select("key", "text", "places").mapInArrow(run, "key binary, anchor long, start int, size int, id binary")


def cut_out(texts: DataFrame) -> DataFrame:
    """anchor, id, piece from texts with their list ``cuts``."""

    def run(batches):
        for batch in batches:
            for _, some in _cuts(batch, lambda p: p["size"]):
                yield pa.RecordBatch.from_arrays([pa.array([p["anchor"] for p, _ in some], pa.int64()), pa.array([p["id"] for p, _ in some], pa.binary()), pa.array([raw for _, raw in some], pa.binary())], names=["anchor", "id", "piece"])

    return texts.select("key", "text", "cuts").mapInArrow(run, "anchor long, id binary, piece binary")


class RunIndex:
    """Suffixes of some strings in order, the runs of their transform and samples at the ends of runs."""

    def __init__(self, strings: list[bytes]):
        n = len(strings)
        sizes = np.fromiter(map(len, strings), np.int64, n)
        self.first = np.cumsum(sizes + 1) - sizes - 1
        x = np.frombuffer(b"\0".join(strings) + b"\0", np.uint8).astype(np.int64) + n
        x[self.first + sizes] = np.arange(n)  # each end is a symbol of its own, below all bytes
        deepest = int(sizes.max(initial=0)) + 1
        bits = max(1, int(n + 256).bit_length())
        step = 4 if bits * 4 <= 62 else 2
        self.levels, span = [(1, x.astype(np.int32))] * (step - 1), step
        code = np.zeros(len(x), np.int64)
        for k in range(step):  # some symbols at once; beyond the last end there is nothing
            code <<= bits
            code[: len(x) - k] |= x[k:]
        while True:
            self.order = np.argsort(code)
            code = code[self.order]
            new = np.concatenate(([0], np.cumsum(code[1:] != code[:-1])))
            rank = np.empty(len(x), np.int64)
            rank[self.order] = new
            self.levels.append((span, rank.astype(np.int32)))
            if span >= deepest or new[-1] + 1 == len(x):  # all differ: no two suffixes agree so far
                break
            code = rank * (new[-1] + 1)
            code[: len(x) - span] += rank[span:]
            span *= 2
        before = x[self.order - 1]  # of the first string, the last end: a symbol of its own too
        self.heads = np.flatnonzero(before[1:] != before[:-1]) + 1  # where a run begins, in suffix order
        self.size = len(x)

    def common(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Length of the longest common prefix of suffixes a and b."""
        total = np.zeros(len(a), np.int64)
        for span, rank in reversed(self.levels):
            i, j = np.minimum(a + total, self.size - 1), np.minimum(b + total, self.size - 1)
            total += np.where(rank[i] == rank[j], span, 0)
        return total

    def matches(self, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """String, offset and size of the matches of at least ``length`` that the run ends witness."""
        a, b = self.order[self.heads - 1], self.order[self.heads]
        some = np.flatnonzero(self._least(a, b, length))
        a, b = a[some], b[some]
        n = self.common(a, b)
        at, size = np.concatenate((a, b)), np.concatenate((n, n))
        at, size = at[size >= length], size[size >= length]
        own = np.searchsorted(self.first, at, "right") - 1
        return own, at - self.first[own], size

    def _least(self, a, b, length):
        """A quick test by the largest level within length."""
        span, rank = max((x for x in self.levels if x[0] <= length), key=lambda x: x[0])
        return rank[a] == rank[b]


def indexed(distinct: DataFrame, length: int, blocks: int) -> DataFrame:
    """id, spans of distinct pieces (anchor, id, piece) that share a string with another of their block."""
    dealt = distinct.withColumn("block", F.pmod(F.xxhash64("anchor"), F.lit(blocks)))

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        index = RunIndex([p.as_py() for p in table.column("piece")])
        own, offset, size = index.matches(length)
        order = np.argsort(own, kind="stable")
        own, offset, size = own[order], offset[order], size[order]
        who, begin = np.unique(own, return_index=True)
        ends = np.concatenate((begin, [len(own)])).astype(np.int32)
        spans = pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays([pa.array(offset.astype(np.int32)), pa.array(size.astype(np.int32))], names=["at", "size"]))
        return pa.table({"id": table.column("id").take(pa.array(who)), "spans": spans})

    return dealt.select("block", "id", "piece").groupBy("block").applyInArrow(run, "id binary, spans array<struct<at:int,size:int>>")


def spans_in(texts: DataFrame, length: int, gram: int) -> DataFrame:
    """key, spans of the strings of ``length`` bytes that texts (key, text), all distinct, hold more than once in all."""
    places = pieces_of(texts, length, gram)
    often = stored(places.groupBy("anchor").agg(F.count(F.lit(1)).alias("n"), F.max("twice").alias("twice")).where("n > 1 or twice").select("anchor"))
    mine = places.drop("twice").join(often, "anchor").groupBy("key").agg(F.collect_list(F.struct("anchor", "start", "windows")).alias("places"))
    found = stored(named(texts.join(mine, "key"), length), often)
    place = F.min(F.struct("key", "start")).alias("place")
    distinct = stored(found.groupBy("id").agg(F.first("anchor").alias("anchor"), F.first("size").alias("size"), place, F.count(F.lit(1)).alias("n")))
    per = distinct.groupBy("anchor").agg(F.count(F.lit(1)).alias("pieces"), F.sum("size").alias("bytes"), F.max("n").alias("most"))
    per = stored(per.where("pieces > 1 or most = 1"))  # one piece, once: it may hold a window twice
    calm = F.col("pieces") <= CROWD if gram < length else F.lit(True)
    totals = per.agg(F.sum(F.when(calm, F.col("bytes"))).alias("calm"), F.count(F.when(~calm, 1)).alias("crowded")).first()
    some = split_join(distinct, per.select("anchor", "pieces"), "anchor")

    def pieces(which):
        cut = F.struct("anchor", "id", F.col("place.start").alias("start"), "size")
        return cut_out(texts.join(some.where(which).groupBy(F.col("place.key").alias("key")).agg(F.collect_list(cut).alias("cuts")), "key"))

    spans = indexed(pieces(calm), length, max(1, -(-(totals["calm"] or 0) // BLOCK)))
    if totals["crowded"]:
        again = bucketed(pieces(~calm).select(F.col("id").alias("key"), F.col("piece").alias("text")), "key", deal=True)
        spans = spans.unionByName(spans_in(again, length, length - (length - gram) // 4).withColumnRenamed("key", "id"))
    spans = stored(spans)
    once = distinct.where("n = 1").select("id")
    whole = distinct.where("n > 1").select("id", F.array(F.struct(F.lit(0).alias("at"), "size")).alias("spans"))
    owned = found.select("id", "key", "start").join(spans.join(once, "id", "left_semi").unionByName(whole), "id")
    moved = F.transform("spans", lambda s: F.struct((s["at"] + F.col("start")).alias("at"), s["size"].alias("size")))
    out = stored(owned.select("key", moved.alias("spans")).groupBy("key").agg(F.flatten(F.collect_list("spans")).alias("spans")))
    release(distinct, found, per, spans, *([again] if totals["crowded"] else []))
    return out


def repeated(docs: DataFrame, *, text: str = "text", length: int = LENGTH, gram: int = GRAM) -> tuple[DataFrame, DataFrame]:
    """(distinct texts: key, text, copies; key and spans of those that hold repeated strings)."""
    full = F.coalesce(F.col(text), F.lit(""))
    texts = bucketed(docs.select(F.unhex(F.md5(full)).alias("key"), full.cast("binary").alias("text")).groupBy("key").agg(F.first("text").alias("text"), F.count(F.lit(1)).alias("copies")), "key")
    return texts, spans_in(texts.where(F.octet_length("text") >= length).select("key", "text"), length, gram)


def merged(spans: list, n: int, copies: int, length: int) -> list[tuple[int, int]]:
    """Maximal runs of removed bytes."""
    if copies > 1 and n >= length:
        return [(0, n)]
    out: list[tuple[int, int]] = []
    for at, size in sorted((s["at"], s["size"]) for s in spans or ()):
        if out and at <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], at + size))
        else:
            out.append((at, at + size))
    return out


def judged(docs: DataFrame, *, text: str = "text", length: int = LENGTH, **options) -> DataFrame:
    """Per distinct text: key, n_bytes, n_removed, n_spans, kept_sha256, kept (the remaining bytes)."""
    texts, spans = repeated(docs, text=text, length=length, **options)

    def run(batches):
        for batch in batches:
            rows = []
            for i in range(batch.num_rows):
                key, value, copies, found = (batch.column(c)[i].as_py() for c in range(4))
                raw = value
                runs, at, kept = merged(found, len(raw), copies, length), 0, []
                for a, b in runs:
                    kept.append(raw[at:a])
                    at = b
                left = b"".join([*kept, raw[at:]])
                rows.append((key, len(raw), len(raw) - len(left), len(runs), hashlib.sha256(left).hexdigest(), left))
            names = ["key", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"]
            kinds = [pa.binary(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], kinds[k]) for k in range(6)], names=names)

    return texts.join(spans, "key", "left").select("key", "text", "copies", "spans").mapInArrow(run, "key binary, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary")


def repeat_report(docs: DataFrame, **options) -> DataFrame:
    """Per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    out = judged(docs.select("doc_id", "text"), **options).drop("kept")
    keyed = docs.select("doc_id", F.unhex(F.md5(F.coalesce("text", F.lit("")))).alias("key"))
    return keyed.join(out, "key").drop("key")


def remove(docs: DataFrame, *, text: str = "text", **options) -> DataFrame:
    """docs without repeated strings; a character that is cut in part is replaced by U+FFFD."""
    key, kept = fresh(docs.columns, "_key", "_kept")
    out = judged(docs, text=text, **options).select(F.col("key").alias(key), F.decode("kept", "UTF-8").alias(kept))
    rows = docs.withColumn(key, F.unhex(F.md5(F.coalesce(F.col(text), F.lit("")))))
    return rows.join(out, key).withColumn(text, F.when(F.col(text).isNotNull(), F.col(kept))).select(*docs.columns)
