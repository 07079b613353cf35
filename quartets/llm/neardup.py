"""Near-duplicate detection: ProbMinHash sketches of weighted word shingles, banding, exact verification.

A text is the weighted set of its five-word shingles (all its words, if fewer), a shingle's weight being
its count. Each shingle runs a Poisson process whose rate is its weight; an arrival hits one register at
random, and a register keeps the shingle that came first. A shingle stops once its clock is past the
slowest register. Two registers agree with probability J_P, the probability Jaccard similarity. Bands of
``BAND_ROWS`` registers give buckets; texts that share a bucket are candidates, and J_P itself, computed
from the shingle counts, decides.

Equal texts are one node from the start. In a bucket, members are first compared with one leader, drawn
from all members; those in the leader's class by then need no comparison. What is
left are members of one bucket in different classes, and only those pairs are all compared: as rows in
small buckets, in cells of bounded size in large ones. So no pair within a
class is spelled out, and no candidate pair across classes is left untested. Classes are the connected
components of the links, found by alternating star contraction over checkpointed edges.

Defined results: texts without words (null, empty) are classes of their own, each row for itself;
repeated rows are one class; the class id is the least doc_id of the class (null if it has none);
an empty table gives no rows; columns of the input pass through.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quartets.llm.common import ARROW_ROWS, WORD_BYTES, fresh, mix64, release, small_batches, split_join, stored, utf8

WORDS = 5
BANDS, BAND_ROWS = 24, 6
REGISTERS = BANDS * BAND_ROWS
SIMILARITY = 0.8
#: Pairs that go to a Python worker at once, with the bags of both.
PAIR_ROWS = 32
#: Buckets of up to FEW texts spell out their pairs; larger ones are compared in cells of about BLOCK by BLOCK texts.
FEW, BLOCK = 12, 256
_P = np.uint64(0x9E3779B97F4A7C15)  # odd, so it has an inverse modulo 2^64
_P_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_POWERS: dict[str, np.ndarray] = {}


def _powers(name: str, base: np.uint64, n: int) -> np.ndarray:
    have = _POWERS.get(name)
    if have is None or len(have) < n:
        _POWERS[name] = have = np.multiply.accumulate(np.concatenate((np.ones(1, np.uint64), np.full(max(n, 1 << 16), base))))
    return have


def shingles(raw: bytes, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Document number and hash of each shingle, in the order of the text."""
    x = np.frombuffer(raw.translate(WORD_BYTES), np.uint8)
    n_docs = len(at) - 1
    none = np.zeros(0, np.int64), np.zeros(0, np.uint64)
    if not len(x):
        return none
    inside = x != 32
    start = inside.copy()
    start[1:] &= ~inside[:-1]
    begins = at[:-1][at[:-1] < len(x)]
    start[begins] = inside[begins]  # a word ends where its document ends
    first = np.flatnonzero(start)
    if not len(first):
        return none
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum((x.astype(np.uint64) + np.uint64(1)) * inside * _powers("p", _P, len(x))[: len(x)])))
    until = np.concatenate((first[1:], [len(x)]))  # blanks add nothing
    word = mix64((sums[until] - sums[first]) * _powers("i", _P_INV, len(x))[first])
    doc = np.searchsorted(at, first, "right") - 1
    per = np.bincount(doc, minlength=n_docs)
    ahead = np.cumsum(per) - per
    full = np.maximum(per - WORDS + 1, np.minimum(per, 1))
    owner = np.repeat(np.arange(n_docs), full)
    head = np.repeat(ahead, full) + np.arange(len(owner)) - np.repeat(np.cumsum(full) - full, full)
    h = np.zeros(len(owner), np.uint64)
    short = per[owner] < WORDS
    for k in range(WORDS):
        w = word[np.minimum(head + k, len(word) - 1)]
        if short.any():
            w = np.where(short & (k >= per[owner]), np.uint64(k + 1), w)
        h = h * np.uint64(0xD6E8FEB86659FD93) + w
    return owner, mix64(h)


def counted(owner: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingles of each document with their counts, by document and hash (48 bits of it, as in coded())."""
    key = np.sort((owner.astype(np.uint64) << np.uint64(48)) | (h >> np.uint64(16)))
    new = np.ones(len(key), bool)
    new[1:] = key[1:] != key[:-1]
    at = np.flatnonzero(new)
    return (key[at] >> np.uint64(48)).astype(np.int64), key[at] & np.uint64((1 << 48) - 1), np.diff(np.concatenate((at, [len(key)])))


def sketch(doc: np.ndarray, element: np.ndarray, weight: np.ndarray, n_docs: int, registers: int = REGISTERS) -> np.ndarray:
    """Winner of each register: n_docs x registers, as hashes of elements; documents without elements keep 0."""
    clock = np.full(n_docs * registers, np.inf)
    winner = np.zeros(n_docs * registers, np.uint64)
    seed = mix64(element + np.uint64(0x1234567))
    time, step, turn = np.zeros(len(doc)), 1, 0
    rate = weight.astype(np.float64)
    while len(doc):
        k = (np.arange(step, dtype=np.uint64) + np.uint64(turn + 1))[None, :]
        r = mix64((seed[:, None] + k * np.uint64(0xA0761D6478BD642F)).ravel())
        wait = -np.log1p(-(r >> np.uint64(11)).astype(np.float64) * 2.0**-53).reshape(len(doc), step) / rate[:, None]
        arrive = time[:, None] + np.cumsum(wait, axis=1)
        slot = ((r & np.uint64(0xFFFFFFFF)) * np.uint64(registers) >> np.uint64(32)).astype(np.int64).reshape(len(doc), step) + (doc * registers)[:, None]
        t, s, e = arrive.ravel(), slot.ravel(), np.repeat(seed, step)
        better = t < clock[s]
        t, s, e = t[better], s[better], e[better]
        np.minimum.at(clock, s, t)
        best = t == clock[s]
        winner[s[best]] = e[best]
        slowest = clock.reshape(n_docs, registers).max(axis=1)
        go = arrive[:, -1] < slowest[doc]
        doc, seed, rate, time = doc[go], seed[go], rate[go], arrive[go, -1]
        turn += step
        step = min(64, step * 2) if turn > 2 else 1
    return winner.reshape(n_docs, registers)


def bands_of(winner: np.ndarray) -> np.ndarray:
    h = np.zeros((len(winner), BANDS), np.uint64)
    for k in range(BAND_ROWS):
        h = mix64(h * np.uint64(31) + winner[:, k::BAND_ROWS][:, :BANDS])
    return (h + np.arange(BANDS, dtype=np.uint64)[None, :]).astype(np.int64)


def coded(element: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entries element << 16 | count, several where a count is beyond 16 bits, and how many of each element."""
    weight = weight.astype(np.int64)
    times = np.maximum(-(-weight // 0xFFFF), 1)
    last = np.cumsum(times) - 1
    count = np.full(times.sum(), 0xFFFF, np.int64)
    count[last] = weight - (times - 1) * 0xFFFF
    return (np.repeat(element, times) << np.uint64(16)) | count.astype(np.uint64), times


def uncoded(entries: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct elements and their counts."""
    element, count = entries >> np.uint64(16), (entries & np.uint64(0xFFFF)).astype(np.float64)
    if not len(element):
        return element, count
    first = np.flatnonzero(np.concatenate(([True], element[1:] != element[:-1])))
    return element[first], np.add.reduceat(count, first)


def probability_jaccard(a: np.ndarray, b: np.ndarray) -> float:
    """J_P of two weighted sets, given as entries of coded(), sorted by element."""
    (ea, wa), (eb, wb) = uncoded(a), uncoded(b)
    both, ia, ib = np.intersect1d(ea, eb, assume_unique=True, return_indices=True)
    if not len(both):
        return 0.0
    only_a, only_b = wa.sum() - wa[ia].sum(), wb.sum() - wb[ib].sum()
    x, y = wa[ia], wb[ib]
    # sum over common i of 1 / sum_j max(x_j / x_i, y_j / y_i); equal ratios are summed at once
    ratio, back = np.unique(y / x, return_inverse=True)
    sx, sy = np.bincount(back, weights=x), np.bincount(back, weights=y)
    # for a ratio g = y_i / x_i: elements with a ratio above it count y_j / y_i, the others x_j / x_i
    low_x = np.cumsum(sx)
    high_y = sy.sum() - np.cumsum(sy)
    total = (low_x + only_a)[back] / x + (high_y + only_b)[back] / y
    return float((1 / total).sum())


def signatures(docs: DataFrame, text: str = "text", id_col: str = "doc_id") -> DataFrame:
    """key (of equal texts), doc_id, bands of each row with words."""
    base = docs.select(F.unhex(F.md5(F.col(text))).alias("key"), F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"))

    def run(batches):
        for batch in batches:
            for s in range(0, batch.num_rows, 250):
                some = batch.slice(s, 250)
                raw, at = utf8(some.column(2))
                doc, element, weight = counted(*shingles(raw, at))
                full = np.bincount(doc, minlength=some.num_rows) > 0
                if not full.any():
                    continue
                bands = bands_of(sketch(doc, element, weight, some.num_rows)[full])
                where = pa.array(np.flatnonzero(full))
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(bands) + 1, dtype=np.int32) * BANDS), pa.array(bands.ravel()))
                yield pa.RecordBatch.from_arrays([some.column(0).take(where), some.column(1).take(where), lists], names=["key", "doc_id", "bands"])

    return base.mapInArrow(run, "key binary, doc_id long, bands array<long>")


def payloads(texts: DataFrame) -> DataFrame:
    """key, bag: the shingles of a text with their counts, as entries of coded(), sorted by element."""

    def run(batches):
        for batch in batches:
            for s in range(0, batch.num_rows, 250):
                some = batch.slice(s, 250)
                doc, element, weight = counted(*shingles(*utf8(some.column(1))))
                entries, times = coded(element, weight)
                ends = np.searchsorted(np.repeat(doc, times), np.arange(some.num_rows + 1))
                bags = [entries[ends[i] : ends[i + 1]].tobytes() for i in range(some.num_rows)]
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array(bags, pa.binary())], names=["key", "bag"])

    return texts.mapInArrow(run, "key binary, bag binary")


def verified(pairs: DataFrame, bags: DataFrame, similarity: float) -> DataFrame:
    """pairs (a, b) whose J_P is at least similarity."""
    left = bags.select(F.col("key").alias("a"), F.col("bag").alias("bag_a"))
    right = bags.select(F.col("key").alias("b"), F.col("bag").alias("bag_b"))
    full = pairs.join(left, "a").join(right, "b").select("a", "b", "bag_a", "bag_b")

    def run(batches):
        for batch in batches:
            a, b = batch.column(2), batch.column(3)
            good = []
            for i in range(batch.num_rows):
                x, y = np.frombuffer(a[i].as_buffer(), np.uint64), np.frombuffer(b[i].as_buffer(), np.uint64)
                if min(len(x), len(y)) and probability_jaccard(x, y) >= similarity - 1e-12:
                    good.append(i)
            take = pa.array(good, pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take)], names=["a", "b"])

    return full.mapInArrow(run, "a binary, b binary")


def _sized(named: DataFrame) -> DataFrame:
    """bucket, members, main (the label most of them have), others (members with another label)."""
    per = named.groupBy("bucket", "label").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("bucket").agg(F.sum("n").alias("members"), F.max(F.struct("n", "label")).alias("m")).select("bucket", "members", F.col("m.label").alias("main"), (F.col("members") - F.col("m.n")).alias("others"))


def linked(bags: list, labels: list, one: np.ndarray, all_: np.ndarray, similarity: float) -> list[tuple[int, int]]:
    """Links of the rows `one` to the rows `all_` with other labels, one link for each two labels.

    With shares p and q of a text's weight, J_P is at most the sum of min(min(p, q), max(p, q) / (2 - J_N)),
    J_N being the sum of min(p, q); what passes that bound is computed exactly.
    """
    parts = [np.frombuffer(x, np.uint64) for x in bags]
    sets = [uncoded(x) for x in parts]
    size = np.array([len(e) for e, _ in sets])
    ids = np.unique(np.concatenate([e for e, _ in sets]), return_inverse=True)[1]
    weight = np.concatenate([w for _, w in sets])
    ahead = np.cumsum(size) - size
    share = weight / np.repeat(np.add.reduceat(weight, ahead), size)
    take = np.concatenate([np.arange(ahead[i], ahead[i] + size[i]) for i in all_])
    ids_c, q, n = ids[take], share[take], size[all_]
    starts = np.cumsum(n) - n
    named = np.unique(np.array(labels, object), return_inverse=True)[1]
    dense, done, out = np.zeros(ids.max() + 1), set(), []
    for a in one:
        mine = slice(ahead[a], ahead[a] + size[a])
        dense[ids[mine]] = share[mine]
        p = dense[ids_c]
        dense[ids[mine]] = 0
        low = np.minimum(p, q)
        rest = np.repeat(2 - np.add.reduceat(low, starts), n)
        bound = np.add.reduceat(np.minimum(low, np.maximum(p, q) / rest), starts)
        for b in all_[(bound >= similarity - 1e-9) & (named[all_] != named[a])]:
            two = (min(named[a], named[b]), max(named[a], named[b]))
            if two not in done and probability_jaccard(parts[a], parts[b]) >= similarity - 1e-12:
                done.add(two)
                out.append((a, b))
    return out


def across(named: DataFrame, sized: DataFrame, bags: DataFrame, similarity: float) -> DataFrame:
    """Links (a, b) between members of a bucket with different labels, for buckets of any size.

    Members outside the main label meet all members, in cells of about BLOCK by BLOCK texts; each cell is a
    group of its own, so no task holds a bucket and no pair becomes a row.
    """
    both = split_join(named, sized, "bucket").withColumn("rows", F.ceil(F.col("others") / BLOCK)).withColumn("cols", F.ceil(F.col("members") / BLOCK))
    row, col = F.pmod(F.xxhash64("key", F.lit("r")), F.col("rows")), F.pmod(F.xxhash64("key", F.lit("c")), F.col("cols"))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1))
    ones = both.where("label <> main").select("bucket", row.alias("r"), every("cols").alias("c"), F.lit(True).alias("one"), "key", "label")
    alls = both.select("bucket", every("rows").alias("r"), col.alias("c"), F.lit(False).alias("one"), "key", "label")

    def run(cell: pa.Table) -> pa.Table:
        one = cell.column("one").to_numpy(zero_copy_only=False)
        key = cell.column("key").to_pylist()
        good = []
        if one.any() and not one.all():
            good = linked(cell.column("bag").to_pylist(), cell.column("label").to_pylist(), np.flatnonzero(one), np.flatnonzero(~one), similarity)
        ends = [sorted((key[i], key[j])) for i, j in good]
        return pa.table({"a": pa.array([x for x, _ in ends], pa.binary()), "b": pa.array([x for _, x in ends], pa.binary())})

    return ones.unionByName(alls).join(bags, "key").groupBy("bucket", "r", "c").applyInArrow(run, "a binary, b binary")


def _print_of(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())


def components(edges: DataFrame) -> DataFrame:
    """key, label (the least key of its component) of all ends of the edges, by alternating stars.

    Edges run from the greater key a to the lesser one b. Small stars: all that a points to, and a, point
    to the least of them. Large stars: what points to b points to the least that b points to.
    """
    star = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    seen = None
    while True:
        low = star.groupBy("a").agg(F.min("b").alias("m"))
        rest = split_join(star, low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        small = stored(rest.unionByName(low.select("a", F.col("m").alias("b"))).distinct(), star)
        up = small.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("b"), "m")
        star = stored(split_join(small, up, "b", "left").select("a", F.coalesce("m", "b").alias("b")).distinct(), small)
        now = _print_of(star)
        if now == seen:
            break
        seen = now
    labels = star.select(F.col("a").alias("key"), F.col("b").alias("label")).unionByName(star.select(F.col("b").alias("key"), F.col("b").alias("label")).distinct())
    return stored(labels, star)


def classes(docs: DataFrame, *, text: str = "text", id_col: str = "doc_id", similarity: float = SIMILARITY) -> tuple[DataFrame, DataFrame]:
    """(key and doc_id of all rows with words, key and label of every text that has a near copy)."""
    spark = docs.sparkSession
    small_batches(spark)
    sigs = stored(signatures(docs, text, id_col))
    one = sigs.groupBy("key").agg(F.min("bands").alias("bands"))
    rows = one.select("key", F.posexplode("bands").alias("band", "h")).select("key", F.xxhash64("band", "h").alias("bucket"))
    # any member may lead, by one draw for all buckets, so a large class leads most of its buckets
    draw = F.struct(F.xxhash64("key").alias("draw"), "key")
    buckets = rows.groupBy("bucket").agg(F.min(draw).alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1").select("bucket", F.col("least.key").alias("lead"))
    members = stored(split_join(rows, buckets, "bucket").select("bucket", "key", "lead"))
    nodes = stored(sigs.select("key", "doc_id"), sigs)
    some = members.select("key").distinct()
    texts = docs.select(F.unhex(F.md5(F.col(text))).alias("key"), F.col(text).alias("text")).dropDuplicates(["key"])  # within each task first
    bags = stored(payloads(texts.join(some, "key", "left_semi")))

    def tested(pairs: DataFrame, more: DataFrame | None = None) -> DataFrame:
        small_batches(spark, PAIR_ROWS)
        good = verified(pairs, bags, similarity)
        good = stored(good if more is None else good.unionByName(more))
        small_batches(spark)
        return good

    led = stored(members.where("key <> lead").select(F.least("key", "lead").alias("a"), F.greatest("key", "lead").alias("b")).distinct())
    found = tested(led)
    labels = components(found)
    # what is left: members of one bucket in different classes
    named = members.join(labels, "key", "left").select("bucket", "key", F.coalesce("label", "key").alias("label"))
    ends = named.groupBy("bucket").agg(F.min("label").alias("l1"), F.max("label").alias("l2")).where("l1 <> l2").select("bucket")
    mixed = stored(split_join(named, ends, "bucket"), members)
    sized = _sized(mixed)
    few = split_join(mixed, sized.where(F.col("members") <= FEW).select("bucket"), "bucket")
    other = few.select("bucket", F.col("key").alias("b"), F.col("label").alias("label_b"))
    pairs = few.join(other, "bucket").where("key < b and label <> label_b").select(F.col("key").alias("a"), "b").distinct()
    new = stored(pairs.join(led, ["a", "b"], "left_anti"), led)
    across_ = across(mixed, sized.where(F.col("members") > FEW), bags, similarity)
    more = tested(new, across_)
    if not more.isEmpty():  # the stars so far say all that the links before said
        old = labels
        labels = components(old.select(F.col("key").alias("a"), F.col("label").alias("b")).unionByName(more))
        release(old)
    release(found, more, new, mixed, bags)
    return nodes, labels


def _bare(text: str):
    """Whether a text has no words."""
    return ~F.coalesce(F.col(text).rlike("[0-9A-Za-z\\x{80}-\\x{10FFFF}]"), F.lit(False))


def class_table(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """Per row of docs: doc_id, class_id (least doc_id of its class), class_size."""
    rows, labels = classes(docs, text=text, id_col=id_col, **options)
    nodes = rows.join(labels, "key", "left").select("doc_id", F.coalesce("label", "key").alias("label"))
    named = nodes.groupBy("label").agg(F.min("doc_id").alias("class_id"), F.count(F.lit(1)).alias("class_size"))
    with_words = split_join(nodes, named, "label").select("doc_id", "class_id", "class_size")
    own = F.col(id_col).cast("long")
    return with_words.unionByName(docs.where(_bare(text)).select(own.alias("doc_id"), own.alias("class_id"), F.lit(1).cast("long").alias("class_size")))


def keep_one(docs: DataFrame, *, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """docs with one document of each class: the least id, then the least hash of the row; rows without words stay."""
    nodes, labels = classes(docs, text=text, id_col=id_col, **options)
    release(nodes)
    names = docs.columns
    k, h = fresh(names, "_key", "_h")
    key, own = F.unhex(F.md5(F.col(text))), F.xxhash64(*names)
    # one candidate row for each text, then the best text of each class
    row = F.struct(F.col(id_col).isNull().alias("n"), F.col(id_col).alias("i"), own.alias("h"))
    best = docs.where(~_bare(text)).groupBy(key.alias("key")).agg(F.min(row).alias("row"))
    best = best.join(labels, "key", "left").select("key", "row", F.coalesce("label", "key").alias("label"))
    chosen = best.groupBy("label").agg(F.min(F.struct("row", "key")).alias("b")).select(F.col("b.key").alias(k), F.col("b.row.h").alias(h))
    kept = docs.withColumns({k: key, h: own}).where(~_bare(text)).join(chosen, [k, h], "left_semi")
    return kept.dropDuplicates([k, h]).select(*names).unionByName(docs.where(_bare(text)))
