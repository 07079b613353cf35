"""Benchmark decontamination with a generalised suffix automaton over the words of the test items.

The automaton of all items is built once; training texts are streamed through it word by word, and the
state reached tells the longest match that ends there and which items contain it. Every window of
``window`` item words (a whole item, if it is shorter) that occurs marks the words it covers.

Items go into automata of about ``block_words`` words (an item is never cut). An automaton has at most
two states and three transitions a word, some 600 bytes a word in Python, so one is a broadcast of about
150 MB at most. If the items need more, documents pass the automata one after the other: each is built,
broadcast, applied, its result written, and it is released before the next is read. Results add up, as
each window lies in one item.

Defined results: a null or empty text has no words and stays as it is; items without words are no
windows; an item whose id is null marks words but is not listed; repeated rows are judged each for
itself; empty tables of documents or items give no rows or no marks; columns other than the id and the text
pass through, whatever their names; a text of any length is scanned in one sweep.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quartets.llm.common import WORD_BYTES, fresh, stored, utf8

#: Words of the items of one automaton.
BLOCK_WORDS = 250_000


class ItemAutomaton:
    """Suffix automaton of several word sequences; states know which items hold their window."""

    def __init__(self, items: list[tuple[str | None, list[bytes]]], window: int):
        self.window = window
        self.vocab: dict[bytes, int] = {}
        self.next: list[dict[int, int]] = [{}]
        self.link = [-1]
        self.size = [0]
        coded = []
        for name, words in items:
            if words:
                coded.append((name, [self.vocab.setdefault(w, len(self.vocab)) for w in words]))
        for _, codes in coded:
            last = 0
            for c in codes:
                last = self._extend(last, c)
        n = len(self.next)
        by_size = sorted(range(1, n), key=self.size.__getitem__)
        self.up = [0] * n  # the state that holds the window-long suffix
        for v in by_size:
            self.up[v] = v if self.size[self.link[v]] < window <= self.size[v] else self.up[self.link[v]]
        self.holders: dict[int, set] = {}
        self.whole: dict[int, list[tuple[int, str | None]]] = {}
        self.least = window
        ends: dict[int, list[tuple[int, str | None]]] = {}
        for name, codes in coded:
            v = 0
            for i, c in enumerate(codes):
                v = self.next[v][c]
                if i + 1 >= window:
                    self.holders.setdefault(self.up[v], set()).add(name)
            if len(codes) < window:
                m = len(codes)
                self.least = min(self.least, m)
                while self.size[self.link[v]] >= m:
                    v = self.link[v]
                ends.setdefault(v, []).append((m, name))
        if ends:  # short items that end in a state or in one of its suffixes
            for v in by_size:
                chain = ends.get(v, []) + self.whole.get(self.link[v], [])
                if chain:
                    self.whole[v] = chain

    def _extend(self, last: int, c: int) -> int:
        if c in self.next[last]:
            q = self.next[last][c]
            return q if self.size[q] == self.size[last] + 1 else self._split(last, q, c)
        cur = len(self.next)
        self.next.append({})
        self.size.append(self.size[last] + 1)
        self.link.append(0)
        p = last
        while p != -1 and c not in self.next[p]:
            self.next[p][c] = cur
            p = self.link[p]
        if p != -1:
            q = self.next[p][c]
            self.link[cur] = q if self.size[q] == self.size[p] + 1 else self._split(p, q, c)
        return cur

    def _split(self, p: int, q: int, c: int) -> int:
        new = len(self.next)
        self.next.append(dict(self.next[q]))
        self.size.append(self.size[p] + 1)
        self.link.append(self.link[q])
        self.link[q] = new
        while p != -1 and self.next[p].get(c) == q:
            self.next[p][c] = new
            p = self.link[p]
        return new

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set, int]:
        """Spans of words inside windows (merged, end excluded), the items, the longest match."""
        get = self.vocab.get
        codes = np.fromiter((get(w, -1) for w in words), np.int64, len(words))
        edge = np.flatnonzero(np.diff(np.concatenate(([0], (codes >= 0).view(np.int8), [0]))))
        spans: list[tuple[int, int]] = []
        items: set = set()
        longest = 0
        window, nxt, link, size, up, whole = self.window, self.next, self.link, self.size, self.up, self.whole
        for begin, end in zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True):
            if end - begin < self.least:  # no window fits between words that no item has
                continue
            v = length = 0
            for i in range(begin, end):
                c = int(codes[i])
                while v and c not in nxt[v]:
                    v = link[v]
                    length = size[v]
                if c in nxt[v]:
                    v = nxt[v][c]
                    length += 1
                longest = max(longest, length)
                first = i + 1
                if length >= window:
                    first = i + 1 - window
                    items |= self.holders[up[v]]
                if v in whole:
                    for m, name in whole[v]:
                        if m <= length:
                            first = min(first, i + 1 - m)
                            items.add(name)
                if first <= i:
                    while spans and spans[-1][1] >= first:
                        first = min(first, spans.pop()[0])
                    spans.append((first, i + 1))
        return spans, items, longest


def blocks_of(items: DataFrame, id_col: str, text_col: str, block_words: int):
    """(items with their words, whether they are the last) of each block, read in a stream."""
    rest, n, ready = [], 0, None
    for name, text in items.select(F.col(id_col).cast("string"), text_col).toLocalIterator():
        words = (text or "").encode("utf-8", "surrogatepass").translate(WORD_BYTES).split()
        if not words:
            continue
        if ready is not None:
            yield ready, False
            ready = None
        rest.append((name, words))
        n += len(words)
        if n >= block_words:
            ready, rest, n = rest, [], 0
    yield ready if ready is not None else rest, True


MARKS = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("n_hit", T.LongType()),
        T.StructField("longest_match", T.LongType()),
        T.StructField("spans", T.ArrayType(T.StructType([T.StructField("first", T.LongType()), T.StructField("end", T.LongType())]))),
        T.StructField("items", T.ArrayType(T.StringType())),
        T.StructField("clean_text", T.StringType()),
    ]
)


def _merge(a: list, b: list) -> list:
    out: list[list[int]] = []
    for f, e in sorted([*map(tuple, a), *map(tuple, b)]):
        if out and f <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([f, e])
    return out


def cut(text: bytes, spans: list) -> bytes:
    """text without the words of the spans (and what stands between the words of one span)."""
    at = [m.span() for m in re.finditer(rb"[^ ]+", text.translate(WORD_BYTES))]
    keep, done = [], 0
    for f, e in spans:
        keep.append(text[done : at[f][0]])
        done = at[e - 1][1]
    return b"".join([*keep, text[done:]])


def mark_items(docs: DataFrame, items: DataFrame, *, text_col: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = 10, block_words: int = BLOCK_WORDS, clean: bool = True) -> tuple[DataFrame, str]:
    """docs with one more column, and its name: n_words, n_hit, longest_match, spans, items, clean_text (if asked for).

    clean_text lacks every marked span; it is cut again until no window is left, so that what a cut
    joins is judged too. It is null where nothing was marked.
    """
    (mark,) = fresh(docs.columns, "_item_marks")
    schema = T.StructType([*docs.schema.fields, T.StructField(mark, MARKS)])
    arrow_marks = pa.struct([("n_words", pa.int64()), ("n_hit", pa.int64()), ("longest_match", pa.int64()), ("spans", pa.list_(pa.struct([("first", pa.int64()), ("end", pa.int64())]))), ("items", pa.list_(pa.string())), ("clean_text", pa.string())])
    sc = docs.sparkSession.sparkContext
    out = docs
    for k, (block, last) in enumerate(blocks_of(items, item_id, item_text, block_words)):
        shared = sc.broadcast(ItemAutomaton(block, window))
        again = k > 0

        def run(batches, shared=shared, again=again):
            m = shared.value
            for batch in batches:
                raw, at = utf8(batch.column(batch.schema.get_field_index(text_col)))
                low = raw.translate(WORD_BYTES)
                before = batch.column(batch.num_columns - 1).to_pylist() if again else None
                made = []
                for i in range(batch.num_rows):
                    words = low[at[i] : at[i + 1]].split()
                    spans, found, longest = m.scan(words)
                    names = {x for x in found if x is not None}
                    text = None
                    if again:
                        old = before[i]
                        spans = _merge(spans, [(s["first"], s["end"]) for s in old["spans"]])
                        names |= set(old["items"])
                        longest = max(longest, old["longest_match"])
                        text = old["clean_text"]
                    if clean and (spans or text is not None):
                        # an earlier automaton has cut its spans already; what is left is cut by this one
                        rest = raw[at[i] : at[i + 1]] if text is None else text.encode("utf-8", "surrogatepass")
                        while more := m.scan(rest.translate(WORD_BYTES).split())[0]:
                            rest = cut(rest, more)
                        text = rest.decode("utf-8", "replace")
                    made.append({"n_words": len(words), "n_hit": sum(e - f for f, e in spans), "longest_match": longest, "spans": [{"first": f, "end": e} for f, e in spans], "items": sorted(names), "clean_text": text})
                kept = batch.columns[:-1] if again else batch.columns
                yield pa.RecordBatch.from_arrays([*kept, pa.array(made, arrow_marks)], names=schema.names)

        marked = out.mapInArrow(run, schema)
        if last:
            out = marked
        else:
            out = stored(marked, out)
            shared.destroy()
    return out, mark


def sha_of_items(names: list[str]) -> str:
    return hashlib.sha256(",".join(names).encode()).hexdigest()


def item_report(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The digest per document: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, longest_match."""
    m, mark = mark_items(docs.select("doc_id", "text"), items, clean=False, **options)
    return m.select(
        "doc_id",
        F.col(mark + ".n_words").alias("n_words"),
        F.col(mark + ".n_hit").alias("n_hit"),
        F.size(mark + ".items").cast("long").alias("n_items"),
        F.sha2(F.array_join(mark + ".items", ","), 256).alias("items_sha256"),
        (F.col(mark + ".n_hit") > 0).alias("contaminated"),
        F.col(mark + ".longest_match").alias("longest_match"),
    )


def remove_items(docs: DataFrame, items: DataFrame, *, max_coverage: float = 0.8, min_length: int = 10, text_col: str = "text", **options) -> DataFrame:
    """docs without matched spans; documents of which more than max_coverage is matched go as a whole.

    min_length is the window: matches at least so long are removed. n_chars, where it is a column,
    follows the new text.
    """
    m, mark = mark_items(docs, items, text_col=text_col, window=min_length, **options)
    m = m.where((F.col(mark + ".n_hit") == 0) | (F.col(mark + ".n_hit") <= max_coverage * F.col(mark + ".n_words")))
    hit = F.col(mark + ".n_hit") > 0
    new = {text_col: F.when(hit, F.col(mark + ".clean_text")).otherwise(F.col(text_col))}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(hit, F.length(mark + ".clean_text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    return m.withColumns(new).select(*docs.columns)
