"""Cases that every operator shares: names that clash, empty tables, long texts; and what SQL or all pairs say of small tables."""

import random

import duckdb
import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

import corpus_pipeline
from quartets.llm import decontam, knn, langid, licences, mixing, neardup, pseudonyms, queries, repeats, sharding, urlfilter
from quartets.llm.common import utf8

ODD = ["_key", "_h", "_mark", "_copy", "_letters", "_ITEM_MARKS", "_kept", "_line", "_new", "d", "up", "prefix", "shard_docs", "row", "label", "bucket", "mark", "copy", "size", "target", "lang_pred", "score", "spans", "_hash", "_bytes", "_p", "shape", "rule_verdict"]


def odd_docs(spark):
    rows = [(i, "the cat and the dog " * 5 + f"number {i}", "en", "a" if i % 2 else None) for i in range(6)] + [(7, None, None, None), (8, "", "en", "b"), (8, "", "en", "b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    return docs.withColumns({c: F.concat(F.lit(c), F.col("doc_id").cast("string")) for c in ODD})


def test_clashing_names_pass(spark):
    docs = odd_docs(spark)
    items = spark.createDataFrame([(1, "cat and the dog the cat and the dog the cat")], "item_id long, text string")
    same = {
        "keep_one": neardup.keep_one(docs), "remove_items": decontam.remove_items(docs, items), "mix": mixing.mix(docs), "keep_known": langid.keep_known(docs), "remove": repeats.remove(docs),
    }
    for name, out in same.items():
        assert out.columns == docs.columns, name
        for r in out.collect():
            assert all(r[c] == f"{c}{r.doc_id}" for c in ODD), name
    more = {
        "shard": (sharding.shard(docs, limit=100), ["depth", "shard", "part", "shard_bytes", "oversize"]), "scan": (licences.scan(docs), ["licence_sentences", "licences", "licensed"]),
        "pseudonymise": (pseudonyms.pseudonymise(docs, "k"), ["pii_count"]), "urls": (urlfilter.filter_urls(docs.withColumn("url", F.lit("http://a.b/c")), []), ["url", "host", "path", "rule", "template", "purity", "verdict"]),
    }
    for name, (out, new) in more.items():
        rows = out.collect()
        assert out.columns == docs.columns + new and len(rows) == 9, name
        assert all(r[c] == f"{c}{r.doc_id}" for r in rows for c in ODD), name


def test_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string")
    items = spark.createDataFrame([], "item_id long, text string")
    for _, stage in corpus_pipeline.STAGES[:2]:
        assert stage(spark, docs, "").count() == 0
    assert decontam.item_report(docs, items).count() == mixing.mix_report(docs).count() == sharding.shard_report(docs).count() == 0
    assert mixing.mix(docs).count() == neardup.class_table(docs).count() == langid.language_report(docs).count() == 0
    assert licences.scan(docs).count() == pseudonyms.pseudonymise(docs, "k").count() == 0
    assert urlfilter.filter_urls(docs.withColumn("url", F.col("text")), []).count() == 0
    none = spark.createDataFrame([], "vec_id long, v array<double>")
    assert knn.top_k(none, is_query=F.lit(True)).count() == 0


def test_long_texts(spark):
    long = "word " * 60_000
    docs = spark.createDataFrame([(1, long, "en", "a"), (2, "x@a" + ".a" * 20_000 + " 4111111111111111", "en", "a"), (3, long + "more", "en", "a")], "doc_id long, text string, lang string, source string")
    out = {r.doc_id: r for r in pseudonyms.pseudonymise(docs, "k").collect()}
    assert out[2].pii_count == 2 and len(out[2].text) == 40_020 and out[1].text == long
    assert {r.doc_id: r.class_id for r in neardup.class_table(docs).collect()} == {1: 1, 2: 2, 3: 1}
    got = {r.doc_id: (r.n_bytes, r.n_removed) for r in repeats.repeat_report(docs).collect()}
    assert got[1] == (300_000, 300_000) and got[3][1] == 300_000 and got[2][1] >= 39_900
    assert sum(r.taken for r in mixing.mix_report(docs).collect()) > 0 and sharding.shard(docs, limit=1000).where("oversize").count() == 3


def views(sf_dir):
    con = duckdb.connect()
    for t in ("documents", "benchmark", "pages"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def test_shards_that_split_equal_sql(spark, sf_dir):
    limit = 20_000
    sql = queries.OP1_SQL.replace(str(sharding.LIMIT), str(limit))
    out = sharding.shard_report(spark.read.parquet(f"{sf_dir}/documents.parquet"), limit=limit).where("not oversize and part = 0")
    names = ", ".join(sorted(out.columns))
    want = {str(tuple(r)) for r in views(sf_dir).sql(f"SELECT {names} FROM ({sql})").fetchall()}
    got = [str(tuple(r)) for r in out.select(*sorted(out.columns)).collect()]
    assert set(got) <= want and len(got) > 150 and len({r.shard for r in out.collect()}) > 10


def test_several_automata_equal_one(spark, sf_dir):
    docs, items = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    one = sorted(map(tuple, decontam.item_report(docs, items).drop("longest_match").collect()))
    assert one == sorted(map(tuple, decontam.item_report(docs, items, block_words=300).drop("longest_match").collect()))
    clean = {r.doc_id: r.text for r in decontam.remove_items(docs, items).collect()}
    assert clean == {r.doc_id: r.text for r in decontam.remove_items(docs, items, block_words=300).collect()}
    again = decontam.item_report(decontam.remove_items(docs, items), items)
    assert again.where("contaminated").count() == 0


def test_mix_targets_equal_a_plain_fill(spark, sf_dir):
    rows = mixing.mix_report(spark.read.parquet(f"{sf_dir}/documents.parquet").withColumn("text", F.col("text"))).collect()
    docs = {r.doc_id: r for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    import re

    size = {k: len(re.findall(r"[^\x20\x09-\x0D]+", r.text or "")) for k, r in docs.items()}
    assert all(r["size"] == size[r.doc_id] for r in rows)
    names = sorted({r.source for r in docs.values() if r.source is not None}) + ([None] if any(r.source is None for r in docs.values()) else [])
    own = {s: sum(size[k] for k, r in docs.items() if r.source == s) for s in names}
    weight, left, target, open_ = {s: 1 + k % 3 for k, s in enumerate(names)}, float(sum(own.values())), {}, set(names)
    while open_:
        unit = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if unit * weight[s] > 3 * own[s]}
        if not full:
            target |= {s: unit * weight[s] for s in open_}
            break
        target |= {s: 3.0 * own[s] for s in full}
        left -= sum(3.0 * own[s] for s in full)
        open_ -= full
    for r in rows:
        s = docs[r.doc_id].source
        assert r.source_size == own[s] and abs(r.target - target[s]) < 1e-6 * max(1, target[s]) and r.taken <= 3 * r["size"]
    for s in names:
        most = max(size[k] for k, r in docs.items() if r.source == s)
        assert abs(sum(r.taken for r in rows if docs[r.doc_id].source == s) - target[s]) <= most


def test_url_rules_equal_a_plain_reading(spark, sf_dir):
    for r in queries.op7_url_templates(spark, sf_dir).join(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"), "page_id").collect():
        at = (r.url or "").find("://")
        rest = r.url[at + 3 :] if at >= 0 else ""
        cut = min([k for k in map(rest.find, "/?#") if k >= 0], default=len(rest))
        host, path = rest[:cut].lower(), rest[cut:].split("?")[0].split("#")[0]
        fits = []
        for verdict, rule in queries.URL_RULES:
            h, slash, p = rule.partition("/")
            if (host == h or host.endswith("." + h)) and path.startswith(slash + p):
                fits.append((len(rule), rule, verdict))
        best = max(fits, default=(0, None, r.verdict))
        assert (r.host, r.path, r.rule, r.verdict) == (host, path, best[1], best[2])


def test_near_duplicates_against_all_pairs(spark, sf_dir):
    """Recall over all pairs of the table with J_P of 0.8 or more is at least 0.9, and no class lacks a link."""
    texts = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    doc, element, weight = neardup.counted(*neardup.shingles(*utf8(pa.array([t for _, t in texts]))))
    bags, where = [], {}
    for k in range(len(texts)):
        bags.append((element[doc == k] << np.uint64(16)) | weight[doc == k].astype(np.uint64))
        for e in element[doc == k].tolist():
            where.setdefault(e, set()).add(k)
    near = {(a, b) for docs in where.values() if len(docs) > 1 for a in docs for b in docs if a < b}
    links = [(a, b) for a, b in near if neardup.probability_jaccard(bags[a], bags[b]) >= 0.8]
    got = {r.doc_id: r.class_id for r in neardup.class_table(spark.read.parquet(f"{sf_dir}/documents.parquet")).collect()}
    found = sum(got[texts[a][0]] == got[texts[b][0]] for a, b in links)
    assert links and found >= 0.9 * len(links)
    up = list(range(len(texts)))

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        up[top(a)] = top(b)
    root = {texts[k][0]: top(k) for k in range(len(texts))}
    one = {}
    for d, c in got.items():
        assert one.setdefault(c, root[d]) == root[d]


def test_top_k_prunes_groups(spark):
    rnd = random.Random(3)
    mid = [[rnd.gauss(0, 1) for _ in range(16)] for _ in range(40)]
    vectors = [(i, [x + rnd.gauss(0, 0.02) for x in mid[i % 40]]) for i in range(2000)] + [(5000, [0.5]), (5001, [0.1] * 20), (5002, []), (5003, None)]
    rows = spark.createDataFrame(vectors, "vec_id long, embedding array<double>").select("vec_id", knn.integral("embedding").alias("v"))
    ask = F.col("vec_id") % 100 == 0
    assert knn.share_sent(rows, is_query=ask, pivots=80) < 0.5
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in knn.top_k(rows, is_query=ask, pivots=80, block=64).collect()}
    whole = {i: [int(1024 * x // 1) for x in v] + [0] * (20 - len(v)) for i, v in vectors if v is not None}
    for q in (i for i in whole if i % 100 == 0):
        best = sorted((-sum(a * b for a, b in zip(whole[q], v)), i) for i, v in whole.items() if i != q)[:10]
        assert [got[q, k + 1] for k in range(10)] == [(i, -s) for s, i in best]
