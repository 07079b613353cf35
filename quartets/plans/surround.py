"""Sources, sinks, joins, aggregates, windows, sets and functions around the methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quartets.plans import brand
from quartets.plans.brand import IDX, PAIRS, TAU_SQL, USE
from quartets.plans.relations import plain
from quartets.registry import query
from quartets.sources.tables import scratch_path, table

# ---- sources and sinks

LINES = T.StructType([T.StructField("l_orderkey", T.LongType()), T.StructField("l_partkey", T.LongType()), T.StructField("l_quantity", T.DoubleType())])


@query("scan_lineitem", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem")
def scan_lineitem(spark, sf_dir):
    """A scan by a fixed schema: three columns are read."""
    return spark.read.schema(LINES).parquet(f"{sf_dir}/lineitem.parquet")


plain("scan_sql", "SELECT p_brand, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM {lineitem} JOIN {part} ON l_partkey = p_partkey GROUP BY p_brand", tables=("lineitem", "part"))


@query("gen_grid", "SELECT k::INT AS worker, (k // 4)::INT AS prow, (k % 4)::INT AS pcol FROM (SELECT unnest(range(0, 12)) AS k)")
def gen_grid(spark, sf_dir):
    k = F.col("id")
    return spark.range(12).select(k.cast("int").alias("worker"), F.floor(k / 4).cast("int").alias("prow"), (k % 4).cast("int").alias("pcol"))


@query("io_roundtrip", " UNION ALL ".join(f"SELECT '{f}' AS format, count(*)::BIGINT AS n, sum(n_nationkey)::BIGINT AS keys, max(n_name) AS last FROM nation" for f in ("csv", "json", "orc", "parquet")))
def io_roundtrip(spark, sf_dir):
    """A table written and read again in each format."""
    rows, top, out = table(spark, sf_dir, "nation"), scratch_path(spark), None
    for kind in ("csv", "json", "orc", "parquet"):
        rows.write.format(kind).option("header", True).save(f"{top}/{kind}")
        back = spark.read.format(kind).schema(rows.schema).option("header", True).load(f"{top}/{kind}")
        one = back.agg(F.lit(kind).alias("format"), F.count(F.lit(1)).alias("n"), F.sum("n_nationkey").cast("long").alias("keys"), F.max("n_name").alias("last"))
        out = one if out is None else out.unionByName(one)
    return out


_DEN = f"WITH {IDX}, den AS (SELECT x.m AS i, y.m AS j, (1 + (x.m * y.m) % 3)::BIGINT AS v FROM ix x, ix y WHERE abs(x.m - y.m) <= 4)"


@query("sink_blocks", _DEN + " SELECT i, j, v FROM den WHERE (i * 3 - 1) // 25 = 1")
def sink_blocks(spark, sf_dir):
    """A matrix stored by the block row and column of its owner; a filter on them reads one folder."""
    from quartets.operators.tasks import position

    path = scratch_path(spark)
    owner = {"prow": position(F.col("i") - 1, brand.N, 3), "pcol": position(F.col("j") - 1, brand.N, 2)}
    brand.density(spark).withColumns(owner).repartition("prow", "pcol").write.partitionBy("prow", "pcol").parquet(path)
    return spark.read.parquet(path).where("prow = 1").select("i", "j", "v")


@query("sink_bucketed", _DEN + " SELECT i, count(*)::BIGINT AS n, sum(v)::BIGINT AS v FROM den GROUP BY i")
def sink_bucketed(spark, sf_dir):
    """A matrix bucketed by row: the sum by row needs no shuffle."""
    path = scratch_path(spark)
    name = path.rsplit("/", 1)[1].replace("-", "_")
    brand.density(spark).write.bucketBy(4, "i").option("path", path).saveAsTable(name)
    return spark.table(name).groupBy("i").agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("v"))


@query("source_molecule", "SELECT n::BIGINT AS atom, CASE WHEN n < 10 THEN 'C' ELSE 'H' END AS kind FROM (SELECT unnest(range(0, 32)) AS n)")
def source_molecule(spark, sf_dir):
    """A data source of atoms by molecular formula."""
    from quartets.sources.molecule import MoleculeSource

    spark.dataSource.register(MoleculeSource)
    return spark.read.format("molecule").option("formula", "C10H22").load()


# ---- filters and joins


@query("filter_tau", f"WITH {USE} SELECT i, j, v FROM v, top WHERE i >= j AND v::DOUBLE >= 0.02 * m")
def filter_tau(spark, sf_dir):
    rows = brand.payload(spark, sf_dir).select("i", "j", "v")
    return rows.join(F.broadcast(rows.agg(F.max("v").cast("double").alias("m"))), F.col("v").cast("double") >= 0.02 * F.col("m")).drop("m")  # one row


@query("join_broadcast", "SELECT r_name, count(*)::BIGINT AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def join_broadcast(spark, sf_dir):
    nation = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    both = table(spark, sf_dir, "supplier").join(F.broadcast(nation), F.col("s_nationkey") == F.col("n_nationkey"))  # 25 and 5 rows at any scale
    return both.groupBy("r_name").agg(F.count(F.lit(1)).alias("suppliers"))


@query("join_cross", f"WITH {IDX} SELECT x.m, y.m AS n FROM ix x, ix y")
def join_cross(spark, sf_dir):
    """All ordered shell pairs: the tasks themselves."""
    return brand.indices(spark).crossJoin(brand.indices(spark).withColumnRenamed("m", "n"))


_KEPT_SQL = f"WITH {USE} SELECT x.i, x.j, count(*)::BIGINT AS kets FROM v x, v y, top WHERE x.i >= x.j AND y.i >= y.j AND x.v::DOUBLE * y.v::DOUBLE >= {TAU_SQL} GROUP BY ALL"


@query("join_theta", _KEPT_SQL)
def join_theta(spark, sf_dir):
    """Bra and ket on the product of their values: a nested loop, for few pairs."""
    kept = brand.payload(spark, sf_dir).select("i", "j", "v")
    m = F.broadcast(kept.agg((F.lit(brand.TAU) * F.max("v").cast("double")).alias("t")))  # one row
    bra, ket = kept.join(m), kept.select(F.col("v").alias("w"))
    return bra.join(ket, F.col("v").cast("double") * F.col("w").cast("double") >= F.col("t") * F.col("t")).groupBy("i", "j").agg(F.count(F.lit(1)).alias("kets"))


@query("join_range_bucketed", _KEPT_SQL)
def join_range_bucketed(spark, sf_dir):
    """The same by counts of each exponent: whole buckets are added up, the one at the border is compared."""
    kept = brand.payload(spark, sf_dir).select("i", "j", "v", F.floor(F.log2(F.col("v").cast("double"))).cast("int").alias("e"))
    m = F.broadcast(kept.agg((F.lit(brand.TAU) * F.max("v").cast("double")).alias("t")))  # one row
    bra = kept.join(m).withColumn("least", F.ceil(2 * F.log2("t")).cast("int") - F.col("e"))
    sizes = kept.groupBy("e").agg(F.count(F.lit(1)).alias("n")).withColumnRenamed("e", "b")
    sure = bra.join(F.broadcast(sizes), F.col("b") > F.col("least")).groupBy("i", "j").agg(F.sum("n").alias("n"))  # a row for each exponent, 1100 at most
    border = bra.withColumn("b", F.explode(F.array(F.col("least") - 2, F.col("least") - 1, F.col("least")))).join(kept.select(F.col("e").alias("b"), F.col("v").alias("w")), "b")
    near = border.where(F.col("v").cast("double") * F.col("w").cast("double") >= F.col("t") * F.col("t")).groupBy("i", "j").agg(F.count(F.lit(1)).alias("n"))
    return sure.unionByName(near).groupBy("i", "j").agg(F.sum("n").alias("kets"))


@query("join_self", f"WITH {USE} SELECT x.i, y.i AS j, count(*)::BIGINT AS orders FROM use_ x JOIN use_ y ON x.r = y.r AND x.i >= y.i GROUP BY ALL")
def join_self(spark, sf_dir):
    from quartets.operators import integrals

    use = integrals.usage(*(table(spark, sf_dir, t) for t in ("lineitem", "orders", "part"))).select("r", "i")
    return use.join(use.select("r", F.col("i").alias("j")), "r").where("i >= j").groupBy("i", "j").agg(F.count(F.lit(1)).alias("orders"))


@query("join_interval", "SELECT e.event_id, count(*)::BIGINT AS followers FROM events e JOIN events f ON e.user_id = f.user_id AND f.ts > e.ts AND f.ts <= e.ts + INTERVAL 1 HOUR WHERE e.event_type = 'error' GROUP BY e.event_id")
def join_interval(spark, sf_dir):
    """Events of a user within an hour of an error: hours are keys, so a busy user is many groups."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    hour = 3_600_000_000
    left = events.where("event_type = 'error'").withColumn("h", F.explode(F.array(F.floor(F.col("t") / hour), F.floor(F.col("t") / hour) + 1)))
    right = events.select("user_id", F.floor(F.col("t") / hour).alias("h"), F.col("t").alias("u"))
    return left.join(right, ["user_id", "h"]).where((F.col("u") > F.col("t")) & (F.col("u") <= F.col("t") + hour)).groupBy("event_id").agg(F.count(F.lit(1)).alias("followers"))


plain(
    "join_lateral",
    "SELECT n_nationkey, s.s_suppkey, s.place FROM {nation} JOIN LATERAL (SELECT s_suppkey, row_number() OVER (ORDER BY s_acctbal DESC, s_suppkey) AS place FROM {supplier} WHERE s_nationkey = n_nationkey) s ON s.place <= 3",
    "SELECT n_nationkey, s.s_suppkey, s.place FROM {nation} JOIN LATERAL (SELECT s_suppkey, row_number() OVER (ORDER BY s_acctbal DESC, s_suppkey) AS place FROM {supplier} WHERE s_nationkey = n_nationkey) s WHERE s.place <= 3",
    tables=("nation", "supplier"),
)

# ---- aggregates

plain("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS quantity, round(avg(l_discount), 8) AS discount, min(l_quantity) AS least, max(l_quantity) AS most FROM {lineitem} GROUP BY l_returnflag, l_linestatus", tables=("lineitem",))
plain("agg_sort", "SELECT o_orderstatus, max(o_orderpriority) AS last, min(o_orderpriority) AS first FROM {orders} GROUP BY o_orderstatus", tables=("orders",))
plain("agg_stats", "SELECT p_brand, round(stddev_samp(p_size), 8) AS deviation, round(corr(p_size, p_retailprice), 8) AS correlation, round(percentile_cont(0.5) WITHIN GROUP (ORDER BY p_size), 8) AS middle FROM {part} GROUP BY p_brand", tables=("part",))


_STATES = ("F", "O", "P")


@query("agg_pivot", "SELECT o_orderpriority, " + ", ".join(f"max(o_totalprice) FILTER (WHERE o_orderstatus = '{m}') AS {m}" for m in _STATES) + " FROM orders GROUP BY o_orderpriority")
def agg_pivot(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", list(_STATES)).agg(F.max("o_totalprice"))


@query("agg_collect", PAIRS + "SELECT i AS m, string_agg(j::VARCHAR, ',' ORDER BY j) AS members FROM sig GROUP BY i")
def agg_collect(spark, sf_dir):
    members = F.array_sort(F.collect_list("p"))
    return brand.neighbours(spark, sf_dir).groupBy("m").agg(F.array_join(F.transform(members, lambda p: p.cast("string")), ",").alias("members"))


@query("agg_argmax", f"WITH {USE} SELECT i, arg_max(j, v * 100 + j)::INT AS partner FROM v WHERE i <> j GROUP BY i")
def agg_argmax(spark, sf_dir):
    v = brand.payload(spark, sf_dir).select("i", "j", "v").where("i <> j")
    both = v.unionByName(v.select(F.col("j").alias("i"), F.col("i").alias("j"), "v"))
    return both.groupBy("i").agg(F.max_by("j", F.struct("v", "j")).alias("partner"))


@query("agg_approx")
def agg_approx(spark, sf_dir):
    """Sketches: users by type of event, and quantiles of values."""
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.approx_percentile("value", [0.5, 0.9], 1000).alias("quantiles"))


# ---- windows, order, sets

plain("win_frame", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 8) AS mean3, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' HOUR PRECEDING AND CURRENT ROW) AS last_hour FROM {events}", tables=("events",))
plain("win_cume", "SELECT p_partkey, round(cume_dist() OVER (PARTITION BY p_brand ORDER BY p_size), 8) AS share, nth_value(p_partkey, 2) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM {part}", tables=("part",))
plain("sort_offset", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 30", tables=("orders",))
plain("topk_per_group", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS place FROM {part}) WHERE place <= 3", tables=("part",))
plain("set_union", "SELECT c_nationkey AS k FROM {customer} UNION ALL SELECT s_nationkey FROM {supplier}", tables=("customer", "supplier"))
plain("set_distinct", "SELECT DISTINCT p_brand, p_type FROM {part}", tables=("part",))
plain("set_except_all", "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}", tables=("customer", "supplier"))


@query("set_union_by_name", "SELECT c_nationkey AS k, c_acctbal AS balance FROM customer UNION ALL SELECT s_nationkey, s_acctbal FROM supplier")
def set_union_by_name(spark, sf_dir):
    one = table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k"), F.col("c_acctbal").alias("balance"))
    return one.unionByName(table(spark, sf_dir, "supplier").select(F.col("s_acctbal").alias("balance"), F.col("s_nationkey").alias("k")))


@query("topk_pairs", f"WITH {USE} SELECT i, j, v FROM v WHERE i >= j ORDER BY v DESC, i, j LIMIT 10")
def topk_pairs(spark, sf_dir):
    return brand.payload(spark, sf_dir).select("i", "j", "v").orderBy(F.desc("v"), "i", "j").limit(10)


_STRONG = f"WITH {USE}, s AS (SELECT i AS m, j AS p FROM v, top WHERE i <> j AND v::DOUBLE >= 0.0105 * m)"


def strong(spark, sf_dir):
    """Ordered pairs of different brands with a value above the tolerance."""
    from quartets.operators import pairs

    return pairs.phi(brand.kept_pairs(spark, sf_dir, "printed")).where("m <> p")


@query("set_division", _STRONG + " SELECT m, count(*)::BIGINT AS partners FROM s GROUP BY m HAVING count(*) = (SELECT max(c) FROM (SELECT count(*) AS c FROM s GROUP BY m))")
def set_division(spark, sf_dir):
    """Brands with all the partners that any brand has, by count."""
    sizes = strong(spark, sf_dir).groupBy("m").agg(F.count(F.lit(1)).alias("partners"))
    return sizes.join(F.broadcast(sizes.agg(F.max("partners").alias("most"))), F.col("partners") == F.col("most")).drop("most")  # one row


@query("phi_two_hop", _STRONG + " SELECT x.m, count(DISTINCT y.p)::BIGINT AS reached FROM s x JOIN s y ON x.p = y.m WHERE y.p <> x.m GROUP BY x.m")
def phi_two_hop(spark, sf_dir):
    s = strong(spark, sf_dir)
    two = s.join(s.select(F.col("m").alias("p"), F.col("p").alias("q")), "p").where("q <> m").select("m", "q").distinct()
    return two.groupBy("m").agg(F.count(F.lit(1)).alias("reached"))


# ---- functions

plain("fn_math", "SELECT p_partkey, round(sqrt(p_size), 8) AS root, round(exp(-p_size / 10.0), 8) AS decay, round(pow(p_retailprice, 0.75), 6) AS power, CAST(floor(p_retailprice) AS BIGINT) AS whole, abs(p_size - 25) AS off, greatest(p_size, 10) AS most FROM {part}",
      "SELECT p_partkey, round(sqrt(p_size), 8) AS root, round(exp(-p_size / 10.0D), 8) AS decay, round(pow(p_retailprice, 0.75D), 6) AS power, CAST(floor(p_retailprice) AS BIGINT) AS whole, abs(p_size - 25) AS off, greatest(p_size, 10) AS most FROM {part}", tables=("part",))
plain("fn_string", "SELECT p_partkey, CAST(regexp_extract(p_brand, '([0-9]+)$', 1) AS INT) AS number, upper(substr(p_type, 1, 3)) AS head, lpad(CAST(p_size AS VARCHAR(9)), 3, '0') AS padded, concat_ws('-', p_brand, p_type) AS joined FROM {part}", tables=("part",))
plain("fn_cond", "SELECT o_orderkey, coalesce(nullif(o_orderstatus, 'F'), 'done') AS status, CASE WHEN o_totalprice = 0 THEN NULL ELSE round(1000 / o_totalprice, 10) END AS rate FROM {orders}", tables=("orders",))
plain("fn_cast", "SELECT l_orderkey, l_linenumber, CAST(CAST(l_quantity AS INT) AS DOUBLE) AS quantity, CAST(l_linenumber AS BIGINT) * 3000000000 AS wide FROM {lineitem}", tables=("lineitem",))


@query("fn_date", "SELECT o_orderkey, (year(o_orderdate) * 12 + month(o_orderdate))::INT AS bucket, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS first FROM orders")
def fn_date(spark, sf_dir):
    d = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select("o_orderkey", (F.year(d) * 12 + F.month(d)).alias("bucket"), F.datediff(d, F.lit("1995-01-01").cast("date")).alias("days"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("first"))


@query("fn_array", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm, round(list_sum(list_transform(embedding[1:4], lambda x: x::DOUBLE)), 6) AS head, len(list_filter(embedding, lambda x: x > 0))::INT AS positive FROM embeddings")
def fn_array(spark, sf_dir):
    e = F.col("embedding")
    add = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)
    wide = F.transform(e, lambda x: x.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.round(add(F.transform(wide, lambda x: x * x)), 6).alias("norm"), F.round(add(F.slice(wide, 1, 4)), 6).alias("head"), F.size(F.filter(e, lambda x: x > 0)).alias("positive"))


@query("fn_map", "SELECT label, CASE WHEN label % 2 = 0 THEN 3 ELSE 6 END::INT AS shells, count(*)::BIGINT AS atoms FROM embeddings GROUP BY ALL")
def fn_map(spark, sf_dir):
    """The basis rule as a map from kind to number of shells."""
    rule = F.map_from_entries(F.array(*[F.struct(F.lit(k), F.lit(n)) for k, n in ((0, 3), (1, 6))]))
    return table(spark, sf_dir, "embeddings").select("label", F.element_at(rule, F.pmod("label", F.lit(2)).cast("int")).alias("shells")).groupBy("label", "shells").agg(F.count(F.lit(1)).alias("atoms"))


@query("fn_struct", "SELECT n_nationkey, part, key FROM (SELECT n_nationkey, unnest([{'part': 'own', 'key': n_nationkey}, {'part': 'region', 'key': n_regionkey}], recursive := true) FROM nation)")
def fn_struct(spark, sf_dir):
    both = F.array(F.struct(F.lit("own").alias("part"), F.col("n_nationkey").alias("key")), F.struct(F.lit("region").alias("part"), F.col("n_regionkey").alias("key")))
    return table(spark, sf_dir, "nation").select("n_nationkey", F.inline(both))


@query("fn_hash")
def fn_hash(spark, sf_dir):
    """Dense ids against hashes as a way to deal work: the fullest of twelve workers."""
    k = table(spark, sf_dir, "orders").select("o_orderkey")
    by = k.select(F.pmod("o_orderkey", F.lit(12)).alias("dense"), F.pmod(F.xxhash64("o_orderkey"), F.lit(12)).alias("hashed"))
    return by.groupBy("dense").count().agg(F.max("count").alias("dense")).join(by.groupBy("hashed").count().agg(F.max("count").alias("hashed")))


