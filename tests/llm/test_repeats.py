import hashlib
import random

from quartets.llm import repeats


def brute(texts, length):
    raw = [(t or "").encode() for t in texts]
    seen = {}
    for r in raw:
        for i in range(len(r) - length + 1):
            seen[r[i : i + length]] = seen.get(r[i : i + length], 0) + 1
    out = []
    for r in raw:
        hit = bytearray(len(r))
        for i in range(len(r) - length + 1):
            if seen[r[i : i + length]] > 1:
                hit[i : i + length] = b"\1" * length
        kept = bytes(b for b, h in zip(r, hit) if not h)
        runs = sum(1 for i in range(len(r)) if hit[i] and (i == 0 or not hit[i - 1]))
        out.append((len(r), sum(hit), runs, hashlib.sha256(kept).hexdigest()))
    return out


def corpus(seed):
    rnd = random.Random(seed)
    word = lambda n: "".join(rnd.choice("abcdé ") for _ in range(n))
    shared = [word(n) for n in (150, 199, 200, 201, 260, 900)]
    texts = [None, "", "x" * 150, "y" * 700, "ab" * 400, "é" * 300]
    for _ in range(40):
        parts = [rnd.choice(shared) if rnd.random() < 0.5 else word(rnd.randint(0, 300)) for _ in range(rnd.randint(1, 5))]
        texts.append("".join(parts))
    return texts + texts[10:13]


def test_equals_brute_force(spark, monkeypatch):
    for seed, crowd in ((1, 2000), (2, 3)):
        monkeypatch.setattr(repeats, "CROWD", crowd)
        texts = corpus(seed)
        docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
        rows = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.repeat_report(docs).collect()}
        assert [rows[i] for i in range(len(texts))] == brute(texts, 200)


def test_empty_table_and_columns(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert repeats.repeat_report(none).count() == 0
    docs = spark.createDataFrame([(1, None, "k"), (1, "z" * 10, "s")], "doc_id long, text string, spans string")
    out = repeats.remove(docs)
    assert out.columns == docs.columns and out.count() == 2


def test_strings_that_overlap_themselves(spark):
    rnd = random.Random(7)
    word = lambda n: "".join(rnd.choice("abcdefgh ") for _ in range(n))
    texts = ["x" * 250, "y" * 200, "z" * 201, "ha " * 80, word(60) * 5]
    for period in (1, 2, 7, 60, 100, 135, 136):
        unit = word(period)
        for size in (199 + period, 200 + period, 201 + period, 336, 337, 338):
            passage = (unit * 400)[:size]
            texts += [passage + "#", word(150) + passage + word(90)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for some in (docs.where("doc_id < 5"), docs):
        rows = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in repeats.repeat_report(some).collect()}
        assert [rows[i] for i in range(len(rows))] == brute(texts[: len(rows)], 200)


def test_single_pieces_that_overlap_themselves(spark):
    rnd = random.Random(8)
    texts = ["".join(rnd.choice("abcdefgh ") for _ in range(60)) * 5 + str(i) for i in range(20)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = {r.doc_id: r.n_removed for r in repeats.repeat_report(docs).collect()}
    assert [rows[i] for i in range(20)] == [300] * 20
