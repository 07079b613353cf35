"""URL filter: curated rules first, then a tree of path templates per host. DataFrame functions only.

A path is first reduced to its shape: segments that are numbers, hexadecimal ids or dates by their form
become wildcards of that form. Shapes are counted per host, with their labelled and bad pages, so all
that follows works on shapes. The tree of a host is then generalised level by level, however deep: a
branch whose share of bad pages does not differ from that of its siblings (two-proportion z test) is
merged into ``*``; a branch that differs keeps its name, whatever the number of its siblings, and so does
one without siblings. A template is rejected if its purity, the share of good among
its labelled pages, smoothed towards that of its host and this towards all, is below ``min_purity``.

Labels are any rows (host, path, bad); the query takes the pages that a rule decides.

Defined results: a url that is null or has no ``://`` has an empty host and path and is judged like any
other; repeated urls get equal verdicts; without labels every template has the prior's purity; an empty
table gives no rows; columns of the input pass through, those named like results are replaced.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from quartets.llm.common import stored

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Rules that are compiled into one expression; more are joined.
COMPILED_RULES = 200
#: Shapes that are broadcast for the last join (host, shape and a verdict each).
BROADCAST_SHAPES = 100_000


def host_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.lit(2**31 - 1) - at - 3)).otherwise("")
    host = F.regexp_extract(rest, "^[^/?#]*", 0)
    path = F.regexp_extract(F.substring(rest, F.length(host) + 1, F.lit(2**30)), "^[^?#]*", 0)
    none = F.lit("")
    return F.coalesce(F.translate(host, UPPER, LOWER), none), F.coalesce(path, none)


def _split_rule(text: str) -> tuple[str, str]:
    host, slash, path = text.partition("/")
    return host.lower(), slash + path


def with_rules(urls: DataFrame, rules: list[tuple[str, str]]) -> DataFrame:
    """urls (host, path, ...) with rule and rule_verdict of the longest rule that fits, else nulls."""
    known = sorted(rules, key=lambda r: (-len(r[1]), -len(_split_rule(r[1])[0]), r[1]))
    if len(known) <= COMPILED_RULES:
        rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
        for action, text in reversed(known):
            host, path = _split_rule(text)
            fits = ((F.col("host") == host) | F.endswith("host", F.lit(f".{host}"))) & F.startswith("path", F.lit(path))
            rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, action).otherwise(verdict)
        return urls.withColumns({"rule": rule, "rule_verdict": verdict})
    spark = urls.sparkSession
    table = spark.createDataFrame([(*_split_rule(text), action, text, -k) for k, (action, text) in enumerate(known)], "rule_host string, rule_path string, action string, text string, place int")
    suffixes = F.expr("transform(sequence(1, size(split(host, '[.]'))), i -> array_join(slice(split(host, '[.]'), i, size(split(host, '[.]'))), '.'))")
    pairs = urls.select("host", "path").distinct().withColumn("rule_host", F.explode(suffixes))
    best = pairs.join(table, "rule_host").where("startswith(path, rule_path)").groupBy("host", "path").agg(F.max_by(F.struct("text", "action"), "place").alias("b"))
    return urls.join(best.select("host", "path", F.col("b.text").alias("rule"), F.col("b.action").alias("rule_verdict")), ["host", "path"], "left")


def shape(path: Column) -> Column:
    """The path with segments of a variable form replaced, as text."""
    p = F.regexp_replace(path, "(?<=/|^)[0-9]{4}-[0-9]{2}-[0-9]{2}(?=[/.]|$)", "{date}")
    p = F.regexp_replace(p, "(?<=/|^)[0-9a-fA-F]{8}-?[0-9a-fA-F]{4}-?[0-9a-fA-F]{4}-?[0-9a-fA-F]{4}-?[0-9a-fA-F]{12}(?=[/.]|$)", "{id}")
    p = F.regexp_replace(p, "(?<=/|^)(?=[0-9a-fA-F]*[0-9])[0-9a-fA-F]{16,}(?=[/.]|$)", "{hex}")
    return F.regexp_replace(p, "[0-9]+", "{n}")


def template_tree(shapes: DataFrame, *, z: float = 2.0) -> DataFrame:
    """shapes (host, shape, n, labelled, bad) with the template each belongs to.

    A shape that is alone below a node has no siblings further down: it ends there with the rest of its names.
    """
    segs = F.split(F.regexp_replace("shape", "^/", ""), "/")
    tree = stored(shapes.withColumns({"segs": segs, "template": F.lit("")}))
    d = 0
    while d < (tree.agg(F.max(F.size("segs"))).first()[0] or 0):
        seg = F.get("segs", F.lit(d))
        here = tree.withColumn("seg", seg)
        kids = here.where("seg is not null").groupBy("host", "template", "seg").agg(F.sum("labelled").alias("kl"), F.sum("bad").alias("kb"), F.count(F.lit(1)).alias("kr"))
        node = kids.groupBy("host", "template").agg(F.count(F.lit(1)).alias("kids"), F.sum("kl").alias("nl"), F.sum("kb").alias("nb"), F.sum("kr").alias("rows"))
        kl, rest = F.col("kl").cast("double"), (F.col("nl") - F.col("kl")).cast("double")
        share = F.try_divide(F.col("nb").cast("double"), F.col("nl").cast("double"))
        gap = F.abs(F.try_divide(F.col("kb").cast("double"), kl) - F.try_divide((F.col("nb") - F.col("kb")).cast("double"), rest))
        width = z * F.sqrt(share * (1 - share) * F.try_divide(kl + rest, kl * rest))
        differs = F.coalesce(gap > width, F.lit(False))  # null where the branch or its siblings have no label
        named = (F.col("kids") == 1) | differs
        kids = kids.join(node, ["host", "template"]).select("host", "template", "seg", F.when(named, F.col("seg")).otherwise("*").alias("as"), (F.col("rows") == 1).alias("alone"))
        rest_of = F.array_join(F.slice("segs", d + 1, F.size("segs")), "/")
        grown = here.join(kids, ["host", "template", "seg"], "left").withColumn("template", F.when(F.col("seg").isNull(), F.col("template")).otherwise(F.concat("template", F.lit("/"), F.when(F.col("alone"), rest_of).otherwise(F.col("as")))))
        d += 1
        tree = stored(grown.withColumn("segs", F.slice("segs", 1, F.when(F.col("alone"), d).otherwise(F.size("segs")))).drop("seg", "as", "alone"), tree)
    return tree.drop("segs")


def judge_templates(tree: DataFrame, *, min_purity: float = 0.5, strength: float = 4.0) -> DataFrame:
    """tree with the smoothed purity of each row's template and the verdict."""
    every = tree.agg(F.sum("labelled").alias("al"), F.sum("bad").alias("ab"))
    hosts = tree.groupBy("host").agg(F.sum("labelled").alias("hl"), F.sum("bad").alias("hb"))
    leaves = tree.groupBy("host", "template").agg(F.sum("labelled").alias("tl"), F.sum("bad").alias("tb"))
    joined = leaves.join(hosts, "host").join(F.broadcast(every))  # one row
    prior = (F.col("al") - F.col("ab") + 1) / (F.col("al") + 2)
    host = (F.col("hl") - F.col("hb") + strength * prior) / (F.col("hl") + strength)
    purity = (F.col("tl") - F.col("tb") + strength * host) / (F.col("tl") + strength)
    judged = joined.select("host", "template", purity.alias("purity"), F.when(purity < min_purity, "block").otherwise("allow").alias("template_verdict"))
    return tree.join(judged, ["host", "template"])


def filter_urls(pages: DataFrame, rules: list[tuple[str, str]], *, url: str = "url", labels: DataFrame | None = None, **options) -> DataFrame:
    """pages with host, path, rule, template, purity, verdict. labels (host, path, bad); without, rules label."""
    names = [c for c in pages.columns if c not in ("host", "path", "rule", "template", "purity", "verdict")]
    host, path = host_path(F.col(url))
    seen = with_rules(pages.select(F.struct(*names).alias("row"), host.alias("host"), path.alias("path")), rules).withColumn("shape", shape(F.col("path")))
    if labels is None:
        labelled = seen.select("host", "shape", F.col("rule_verdict").isNotNull().cast("long").alias("labelled"), F.coalesce((F.col("rule_verdict") == "block").cast("long"), F.lit(0)).alias("bad"), F.lit(1).alias("n"))
    else:
        marks = labels.select("host", shape(F.col("path")).alias("shape"), F.lit(1).alias("labelled"), F.col("bad").cast("long").alias("bad"), F.lit(0).alias("n"))
        labelled = seen.select("host", "shape", F.lit(0).alias("labelled"), F.lit(0).cast("long").alias("bad"), F.lit(1).alias("n")).unionByName(marks)
    shapes = labelled.groupBy("host", "shape").agg(F.sum("n").alias("n"), F.sum("labelled").alias("labelled"), F.sum("bad").alias("bad"))
    tree_options = {k: options[k] for k in ("z",) if k in options}
    judge_options = {k: options[k] for k in ("min_purity", "strength") if k in options}
    judged = stored(judge_templates(template_tree(shapes, **tree_options), **judge_options).select("host", "shape", "template", "purity", "template_verdict"))
    if judged.count() <= BROADCAST_SHAPES:
        judged = F.broadcast(judged)
    return seen.join(judged, ["host", "shape"]).withColumn("verdict", F.coalesce("rule_verdict", "template_verdict")).select("row.*", "host", "path", "rule", "template", "purity", "verdict")
