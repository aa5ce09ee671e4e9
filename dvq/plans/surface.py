"""The relational surface around the methods, each with its SQL."""

from __future__ import annotations

import shutil
import tempfile

from pyspark.sql import DataFrame, Window, functions as F, types as T

from ..functions.hashing import LevelHash
from ..operators import build, estimate
from ..sources import store, tables
from ..sources.tables import table
from ..streaming import maintenance
from .workloads import W3, levels

QUERIES: dict = {}
SQL: dict[str, str] = {}


def op(name: str, sql: str | None = None):
    def put(f):
        QUERIES[f"op_{name}"] = f
        if sql is not None:
            SQL[f"op_{name}"] = sql
        return f

    return put


def work_dir(spark) -> str:
    """A folder that the executors share, if the session names one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        import uuid

        return f"{base.rstrip('/')}/surface-{uuid.uuid4().hex}"
    return tempfile.mkdtemp(prefix="dvq-")


@op("scan_pruned", "SELECT l_partkey, sum(l_quantity) AS q FROM lineitem WHERE l_shipdate >= CAST('2000-01-01' AS DATE) GROUP BY l_partkey")
def _scan(spark, sf):
    return table(spark, sf, "lineitem").where("l_shipdate >= CAST('2000-01-01' AS DATE)").groupBy("l_partkey").agg(F.sum("l_quantity").alias("q"))


@op("filters", "SELECT count(*) AS n FROM customer WHERE (c_mktsegment IN ('BUILDING', 'MACHINERY') OR c_acctbal BETWEEN 100 AND 200) AND c_name LIKE '%1%' AND NOT c_nationkey = 3 AND c_name IS NOT NULL")
def _filters(spark, sf):
    c = table(spark, sf, "customer")
    return c.where((F.col("c_mktsegment").isin("BUILDING", "MACHINERY") | F.col("c_acctbal").between(100, 200)) & F.col("c_name").like("%1%") & ~(F.col("c_nationkey") == 3) & F.col("c_name").isNotNull()).agg(F.count(F.lit(1)).alias("n"))


_H = LevelHash.md5_60(1)


@op("hash_range", f"SELECT count(*) AS n FROM orders WHERE {_H.duck_bucket(['o_custkey'])} < {1 << 57}")
def _hash_range(spark, sf):
    o = table(spark, sf, "orders")
    return o.where(_H.admits(_H.bucket(o, ["o_custkey"]), 3)).agg(F.count(F.lit(1)).alias("n"))


@op("project", "SELECT o_orderkey, o_totalprice * 2 AS gross, CAST(o_custkey AS VARCHAR) AS cust, 'x' AS tag FROM orders")
def _project(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", (F.col("o_totalprice") * 2).alias("gross"), F.col("o_custkey").cast("string").alias("cust"), F.lit("x").alias("tag"))


@op("join_multi", "SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def _join(spark, sf):
    c, n, r = (table(spark, sf, t) for t in ("customer", "nation", "region"))
    return c.join(n, c.c_nationkey == n.n_nationkey).join(r, n.n_regionkey == r.r_regionkey).groupBy("r_name").agg(F.count(F.lit(1)).alias("n"))


@op("join_semi", "SELECT count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 1000)")
def _semi(spark, sf):
    c, o = table(spark, sf, "customer"), table(spark, sf, "orders").where("o_totalprice > 1000")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").agg(F.count(F.lit(1)).alias("n"))


@op("join_anti", "SELECT count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
def _anti(spark, sf):
    c, o = table(spark, sf, "customer"), table(spark, sf, "orders").where("o_totalprice > 400000")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").agg(F.count(F.lit(1)).alias("n"))


@op("join_outer", "SELECT count(*) AS n, count(a.k) AS l, count(b.k) AS r FROM (SELECT DISTINCT l_suppkey % 37 AS k FROM lineitem) a FULL JOIN (SELECT DISTINCT s_suppkey % 41 AS k FROM supplier) b ON a.k = b.k")
def _outer(spark, sf):
    a = table(spark, sf, "lineitem").select((F.col("l_suppkey") % 37).alias("a")).distinct()
    b = table(spark, sf, "supplier").select((F.col("s_suppkey") % 41).alias("b")).distinct()
    return a.join(b, a.a == b.b, "full").agg(F.count(F.lit(1)).alias("n"), F.count("a").alias("l"), F.count("b").alias("r"))


@op("join_left_right", "SELECT (SELECT count(s_suppkey) FROM nation LEFT JOIN supplier ON n_nationkey = s_nationkey) AS l, (SELECT count(n_name) FROM supplier RIGHT JOIN nation ON n_nationkey = s_nationkey) AS r")
def _lr(spark, sf):
    n, s = table(spark, sf, "nation"), table(spark, sf, "supplier")
    left = n.join(s, n.n_nationkey == s.s_nationkey, "left").agg(F.count("s_suppkey").alias("l"))
    return left.crossJoin(F.broadcast(s.join(n, n.n_nationkey == s.s_nationkey, "right").agg(F.count("n_name").alias("r"))))


@op("join_range", "SELECT b.lo, count(*) AS n FROM lineitem JOIN (SELECT unnest([1, 11, 21, 31, 41]) AS lo) b ON l_quantity >= b.lo AND l_quantity < b.lo + 10 GROUP BY b.lo")
def _range(spark, sf):
    edges = spark.createDataFrame([(x,) for x in (1, 11, 21, 31, 41)], "lo int")
    line = table(spark, sf, "lineitem")
    return line.join(F.broadcast(edges), (line.l_quantity >= edges.lo) & (line.l_quantity < edges.lo + 10)).groupBy("lo").agg(F.count(F.lit(1)).alias("n"))


@op("join_asof", "SELECT count(*) AS n, round(sum(epoch_us(p.ts) - epoch_us(v.ts)) / 1e6, 3) AS seconds FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF JOIN (SELECT user_id, ts FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def _asof(spark, sf):
    """The latest view at or before each purchase: one window over both kinds, no pairs."""
    e = table(spark, sf, "events").where("event_type IN ('purchase', 'view')")
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1)).rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("v", F.last(F.when(F.col("event_type") == "view", us), ignorenulls=True).over(w)).where("event_type = 'purchase' AND v IS NOT NULL")
    return seen.agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(us - F.col("v")) / 1e6, 3).alias("seconds"))


@op("grid_cross", "SELECT m, s FROM (SELECT DISTINCT l_returnflag AS m FROM lineitem) a, (SELECT DISTINCT o_orderpriority AS s FROM orders) b")
def _cross(spark, sf):
    """The grid of all flags and priorities that there are."""
    m = table(spark, sf, "lineitem").select(F.col("l_returnflag").alias("m")).distinct()
    return m.crossJoin(F.broadcast(table(spark, sf, "orders").select(F.col("o_orderpriority").alias("s")).distinct()))


@op("aggregates", "SELECT l_returnflag, count(*) AS n, round(sum(l_extendedprice), 2) AS s, round(avg(l_discount), 6) AS a, min(l_quantity) AS lo, max(l_quantity) AS hi FROM lineitem GROUP BY l_returnflag")
def _aggs(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("s"), F.round(F.avg("l_discount"), 6).alias("a"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"))


@op("distinct_several", "SELECT count(DISTINCT l_partkey) AS p, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_orderkey) AS o FROM lineitem")
def _several(spark, sf):
    return table(spark, sf, "lineitem").agg(*[F.countDistinct(c).alias(a) for c, a in (("l_partkey", "p"), ("l_suppkey", "s"), ("l_orderkey", "o"))])


@op("aggregate_if", "SELECT event_type, count(*) FILTER (WHERE value > 50) AS n, round(coalesce(sum(CASE WHEN value > 50 THEN value END), 0), 4) AS s FROM events GROUP BY event_type")
def _agg_if(spark, sf):
    return table(spark, sf, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("n"), F.round(F.coalesce(F.sum(F.when(F.col("value") > 50, F.col("value"))), F.lit(0.0)), 4).alias("s"))


@op("percentiles", "SELECT l_linenumber, round(quantile_cont(l_quantity, 0.5), 4) AS med, round(stddev_samp(l_quantity), 6) AS sd, round(var_samp(l_quantity), 6) AS v FROM lineitem GROUP BY l_linenumber")
def _pct(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_linenumber").agg(F.round(F.expr("percentile(l_quantity, 0.5)"), 4).alias("med"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"), F.round(F.var_samp("l_quantity"), 6).alias("v"))


@op("min_by", "SELECT user_id, arg_min(event_type, event_id) AS first_type, arg_max(event_type, event_id) AS last_type, len(list(DISTINCT event_type)) AS kinds FROM events GROUP BY user_id")
def _min_by(spark, sf):
    return table(spark, sf, "events").groupBy("user_id").agg(F.min_by("event_type", "event_id").alias("first_type"), F.max_by("event_type", "event_id").alias("last_type"), F.size(F.collect_set("event_type")).cast("long").alias("kinds"))


@op("rollup", "SELECT event_type, hour(ts)::INT AS h, count(*) AS n FROM events GROUP BY ROLLUP (event_type, hour(ts)) HAVING count(*) > 5")
def _rollup(spark, sf):
    return table(spark, sf, "events").withColumn("h", F.hour("ts")).rollup("event_type", "h").agg(F.count(F.lit(1)).alias("n")).where("n > 5")


@op("cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def _cube(spark, sf):
    return table(spark, sf, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@op("grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def _sets(spark, sf):
    table(spark, sf, "lineitem").createOrReplaceTempView("lineitem_of_surface")
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem_of_surface GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


@op("freq_of_freq", "SELECT j, count(*) AS f FROM (SELECT l_orderkey, count(*) AS j FROM lineitem GROUP BY l_orderkey) GROUP BY j")
def _fof(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("j")).groupBy("j").agg(F.count(F.lit(1)).alias("f"))


@op("pivot", "SELECT l_linenumber, count(*) FILTER (WHERE l_returnflag = 'A') AS a, count(*) FILTER (WHERE l_returnflag = 'N') AS n, count(*) FILTER (WHERE l_returnflag = 'R') AS r FROM lineitem GROUP BY l_linenumber")
def _pivot(spark, sf):
    got = table(spark, sf, "lineitem").groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).fillna(0)
    return got.toDF("l_linenumber", "a", "n", "r")


@op("unpivot", "SELECT n_nationkey, f, v FROM nation, LATERAL (VALUES ('key', n_nationkey), ('region', n_regionkey)) t(f, v)")
def _unpivot(spark, sf):
    return table(spark, sf, "nation").selectExpr("n_nationkey", "stack(2, 'key', n_nationkey, 'region', n_regionkey) AS (f, v)")


@op("ranks", "SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal)")
def _ranks(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal")
    return table(spark, sf, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"), F.ntile(4).over(w.orderBy("c_acctbal", "c_custkey")).cast("long").alias("q"))


@op("lag_lead", "SELECT event_id, round(value - lag(value) OVER w, 6) AS back, round(lead(value) OVER w - value, 6) AS ahead FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _lag(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select("event_id", F.round(F.col("value") - F.lag("value").over(w), 6).alias("back"), F.round(F.lead("value").over(w) - F.col("value"), 6).alias("ahead"))


@op("running", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS n, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving, first_value(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS f FROM events")
def _running(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf, "events").select("event_id", F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("n"), F.round(F.avg("value").over(w.rowsBetween(-2, 0)), 6).alias("moving"), F.first("event_type").over(w).alias("f"))


@op("top_k", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def _top(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(20)


@op("set_operations", "(SELECT n_regionkey AS k FROM nation INTERSECT ALL SELECT n_nationkey FROM nation) UNION ALL (SELECT n_nationkey FROM nation EXCEPT ALL SELECT s_nationkey FROM supplier) UNION ALL (SELECT r_regionkey FROM region UNION SELECT n_regionkey FROM nation)")
def _sets_ops(spark, sf):
    n, s, r = table(spark, sf, "nation"), table(spark, sf, "supplier"), table(spark, sf, "region")
    key = lambda d, c: d.select(F.col(c).alias("k"))
    return key(n, "n_regionkey").intersectAll(key(n, "n_nationkey")).unionAll(key(n, "n_nationkey").exceptAll(key(s, "s_nationkey"))).unionAll(key(r, "r_regionkey").union(key(n, "n_regionkey")).distinct())


@op("distinct", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
def _distinct(spark, sf):
    return table(spark, sf, "lineitem").select("l_returnflag", "l_linestatus").dropDuplicates()


@op("strings", "SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/]+)', 1)) AS host, length(url)::INT AS n, md5(url) AS m, substr(url, 1, 5) AS s, string_split(url, '/')[3] AS part FROM pages")
def _strings(spark, sf):
    u = F.col("url")
    return table(spark, sf, "pages").select("page_id", F.lower(F.parse_url(u, F.lit("HOST"))).alias("host"), F.length(u).alias("n"), F.md5(u).alias("m"), F.substring(u, 1, 5).alias("s"), F.split(u, "/")[2].alias("part"))


@op("hosts", "SELECT count(DISTINCT regexp_extract(url, '^[a-z]+://([^/]+)', 1)) AS hosts, count(DISTINCT url) AS urls FROM pages")
def _hosts(spark, sf):
    return table(spark, sf, "pages").agg(F.countDistinct(F.parse_url("url", F.lit("HOST"))).alias("hosts"), F.countDistinct("url").alias("urls"))


@op("dates", "SELECT o_orderkey, year(o_orderdate)::INT AS y, hour(o_orderdate)::INT AS h, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS m, date_diff('day', DATE '2000-01-01', o_orderdate::DATE)::INT AS d FROM orders")
def _dates(spark, sf):
    d = F.col("o_orderdate")
    return table(spark, sf, "orders").select("o_orderkey", F.year(d).alias("y"), F.hour(d).alias("h"), F.date_format(F.date_trunc("month", d), "yyyy-MM-dd").alias("m"), F.datediff(d, F.lit("2000-01-01").cast("date")).alias("d"))


@op("math", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, round(sqrt(l_quantity), 6) AS s, round(exp(-l_discount), 6) AS e, round(log2(l_quantity), 6) AS l, floor(l_extendedprice)::BIGINT AS f, greatest(l_linenumber, 3) AS g, (l_orderkey & 7)::BIGINT AS b, bin(l_linenumber) AS bits, (l_orderkey % 7)::BIGINT AS m FROM lineitem")
def _math(spark, sf):
    c = F.col
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.round(F.sqrt("l_quantity"), 6).alias("s"), F.round(F.exp(-c("l_discount")), 6).alias("e"), F.round(F.log2("l_quantity"), 6).alias("l"), F.floor("l_extendedprice").alias("f"), F.greatest("l_linenumber", F.lit(3)).alias("g"), c("l_orderkey").bitwiseAND(F.lit(7)).alias("b"), F.bin("l_linenumber").alias("bits"), F.pmod("l_orderkey", F.lit(7)).alias("m"))


@op("arrays", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)), 3) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS pos FROM embeddings")
def _arrays(spark, sf):
    e = F.col("embedding")
    return table(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(F.transform(e, lambda x: x.cast("double") * x), F.lit(0.0), lambda a, x: a + x), 3).alias("sq"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("pos"))


@op("explode", "SELECT lang, count(*) AS tokens, count(DISTINCT w) AS words FROM (SELECT lang, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents) GROUP BY lang")
def _explode(spark, sf):
    return table(spark, sf, "documents").select("lang", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), 0)).alias("w")).groupBy("lang").agg(F.count(F.lit(1)).alias("tokens"), F.countDistinct("w").alias("words"))


@op("maps", "SELECT r.r_name, len(list(n.n_nationkey)) AS size, max(n.n_nationkey) AS top FROM region r JOIN nation n ON n.n_regionkey = r.r_regionkey GROUP BY r.r_name")
def _maps(spark, sf):
    n, r = table(spark, sf, "nation"), table(spark, sf, "region")
    m = n.join(r, n.n_regionkey == r.r_regionkey).groupBy("r_name").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m"))
    return m.select("r_name", F.size("m").cast("long").alias("size"), F.array_max(F.map_values(F.map_filter("m", lambda k, v: v >= 0))).alias("top"))


@op("json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INT) AS k FROM events")
def _json(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@op("json_distinct", "SELECT count(DISTINCT json_extract_string(props, '$.k')) AS k FROM events")
def _json2(spark, sf):
    return table(spark, sf, "events").agg(F.countDistinct(F.get_json_object("props", "$.k")).alias("k"))


@op("nulls", "SELECT s_suppkey, coalesce(nullif(s_nationkey, 3), -1) AS n, CASE WHEN s_acctbal < 0 THEN 'debt' WHEN s_acctbal < 5000 THEN 'low' ELSE 'high' END AS c, TRY_CAST(s_name AS INT) AS t FROM supplier")
def _nulls(spark, sf):
    s = table(spark, sf, "supplier")
    return s.select("s_suppkey", F.coalesce(F.nullif("s_nationkey", F.lit(3)), F.lit(-1)).alias("n"), F.when(F.col("s_acctbal") < 0, "debt").when(F.col("s_acctbal") < 5000, "low").otherwise("high").alias("c"), F.col("s_name").try_cast("int").alias("t"))


@op("windows_tumbling", "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events GROUP BY 1")
def _tumbling(spark, sf):
    got = table(spark, sf, "events").groupBy(F.window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return got.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@op("windows_session", "SELECT user_id, count(*) AS sessions, max(n) AS most FROM (SELECT user_id, s, count(*) AS n FROM (SELECT user_id, sum(p) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) >= 21600000000 THEN 1 ELSE 0 END AS p FROM events)) GROUP BY user_id, s) GROUP BY user_id")
def _session(spark, sf):
    got = table(spark, sf, "events").groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return got.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("most"))


@op("subqueries", "WITH m AS (SELECT avg(c_acctbal) AS a FROM customer) SELECT count(*) AS n FROM customer WHERE c_acctbal > (SELECT a FROM m) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _sub(spark, sf):
    for t in ("customer", "nation", "orders"):
        table(spark, sf, t).createOrReplaceTempView(f"{t}_of_surface")
    return spark.sql("WITH m AS (SELECT avg(c_acctbal) AS a FROM customer_of_surface) SELECT count(*) AS n FROM customer_of_surface WHERE c_acctbal > (SELECT a FROM m) AND c_nationkey IN (SELECT n_nationkey FROM nation_of_surface WHERE n_regionkey = 2) AND EXISTS (SELECT 1 FROM orders_of_surface WHERE o_custkey = c_custkey)")


@op("sql_functions", f"SELECT o_orderkey, {_H.duck_bucket(['o_custkey'])} AS bucket, {_H.duck_level(_H.duck_bucket(['o_custkey']))}::INT AS lvl FROM orders")
def _sql_fn(spark, sf):
    """SQL functions for bucket and level, for use in any statement of the session."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION level_bucket(seed INT, x STRING) RETURNS BIGINT RETURN CAST(conv(substr(md5(concat(CAST(seed AS STRING), '|', x)), 1, 15), 16, 10) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bucket_level(b BIGINT, bits INT) RETURNS INT RETURN bits - CASE WHEN b = 0 THEN 0 ELSE length(bin(b)) END")
    table(spark, sf, "orders").createOrReplaceTempView("orders_of_surface")
    return spark.sql("SELECT o_orderkey, level_bucket(1, CAST(o_custkey AS STRING)) AS bucket, bucket_level(level_bucket(1, CAST(o_custkey AS STRING)), 60) AS lvl FROM orders_of_surface")


@op("level_table", None)
def _levels(spark, sf):
    df = table(spark, sf, "lineitem")
    return levels(df, W3, (1, 2, 3), df.count())


for _kind in ("csv", "json", "orc", "parquet"):

    @op(f"source_{_kind}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def _source(spark, sf, kind=_kind):
        return tables.round_trip(table(spark, sf, "nation").select("n_nationkey", "n_name", "n_regionkey"), f"{work_dir(spark)}/{kind}", kind)


@op("source_text", "SELECT n_name AS value FROM nation")
def _text(spark, sf):
    return tables.round_trip(table(spark, sf, "nation").select(F.col("n_name").alias("value")), f"{work_dir(spark)}/text", "text")


@op("store_round_trip", None)
def _store(spark, sf):
    syn = build.two_phase(table(spark, sf, "orders"), "o_custkey", 750, 15, _H, ["o_orderkey"])
    path = f"{work_dir(spark)}/synopsis"
    stored = store.save(syn, path)
    raised = store.raise_lazy(spark, path, stored.meta.cur_level + 1)
    return estimate.count_distinct(stored).select("estimate", "cur_level").unionByName(estimate.count_distinct(raised).select("estimate", "cur_level"))


@op("sampling", None)
def _sampling(spark, sf):
    e = table(spark, sf, "events")
    return e.sample(0.1, 7).groupBy("event_type").count().unionByName(e.sampleBy("event_type", {"view": 0.1, "purchase": 1.0}, 7).groupBy("event_type").count())


@op("udtf", None)
def _udtf(spark, sf):
    """A table function that turns counts by level into estimates by level."""

    @F.udtf(returnType="lvl: int, estimate: bigint")
    class Scaled:
        def eval(self, lvl: int, n: int):
            yield lvl, n * (1 << min(lvl, 40))

    spark.udtf.register("scaled_level", Scaled)
    build.value_counts(table(spark, sf, "orders"), ["o_custkey"], _H).groupBy("_lvl").count().createOrReplaceTempView("levels_of_surface")
    return spark.sql("SELECT s.lvl, s.estimate FROM levels_of_surface l, LATERAL scaled_level(l._lvl, CAST(l.count AS INT)) s")


def _feed(spark, sf, files: int) -> tuple[str, T.StructType]:
    """events as files of a feed, in the order of their times."""
    path = f"{work_dir(spark)}/feed"
    e = table(spark, sf, "events")
    e.repartitionByRange(files, "ts").write.mode("overwrite").parquet(path)
    tables.in_order(spark, path)
    return path, e.schema


#: State on the executors' disks, not in their memory.
STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.boundedMemoryUsage": "true",
}


def _run(stream: DataFrame, name: str, mode: str) -> DataFrame:
    """The rows of a stream once it has read all that is there.

    What is appended goes to files, as it grows with the input; a complete
    result is one row for each group and stays in the driver's memory.
    """
    spark = stream.sparkSession
    base = work_dir(spark)
    path, rows = f"{base}/check", f"{base}/rows"
    q = stream.writeStream.outputMode(mode).option("checkpointLocation", path).trigger(availableNow=True)
    q = q.format("parquet").option("path", rows) if mode == "append" else q.format("memory").queryName(name)
    before = {k: spark.conf.get(k, None) for k in STATE}
    try:
        for k, v in STATE.items():
            spark.conf.set(k, v)
        q.start().awaitTermination()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    if not spark.conf.get("spark.checkpoint.dir", None):
        shutil.rmtree(path, ignore_errors=True)
    return spark.read.schema(stream.schema).parquet(rows) if mode == "append" else spark.table(name)


@op("stream_windows", "SELECT strftime(time_bucket(INTERVAL 1 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _stream_windows(spark, sf):
    path, schema = _feed(spark, sf, 3)
    got = _run(maintenance.windowed_counts(tables.file_stream(spark, path, schema)), "windows_of_surface", "complete")
    return got.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", F.col("count").alias("n"))


@op("stream_dedup", "SELECT count(*) AS n FROM events")
def _stream_dedup(spark, sf):
    path, schema = _feed(spark, sf, 2)
    twice = tables.file_stream(spark, path, schema).withColumn("k", F.explode(F.array(F.lit(1), F.lit(2)))).drop("k")
    return _run(maintenance.deduplicated(twice).select("event_id"), "dedup_of_surface", "append").agg(F.count(F.lit(1)).alias("n"))


@op("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events LEFT JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
def _stream_join(spark, sf):
    path, schema = _feed(spark, sf, 2)
    got = _run(maintenance.enriched(tables.file_stream(spark, path, schema), table(spark, sf, "customer").select("c_custkey", "c_mktsegment"), "user_id", "c_custkey").select("c_mktsegment"), "joined_of_surface", "append")
    return got.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


_USERS = LevelHash.md5_60(4)


def user_synopsis(df: DataFrame):
    return build.two_phase(df, "user_id", 400, 10, _USERS, ["event_id"])


@op("stream_insert", None)
def _stream_insert(spark, sf):
    """A stored synopsis that a stream has kept up, beside one build over all events."""
    path, schema = _feed(spark, sf, 3)
    where = f"{work_dir(spark)}/stream"
    store.save(user_synopsis(spark.createDataFrame([], schema)), f"{where}/synopsis")
    maintenance.maintain_stream(tables.file_stream(spark, path, schema), f"{where}/synopsis", f"{where}/check").awaitTermination()
    by_stream = store.load(spark, f"{where}/synopsis").space().withColumn("way", F.lit("stream"))
    return by_stream.unionByName(user_synopsis(table(spark, sf, "events")).space().withColumn("way", F.lit("batch")))


@op("stream_panes", None)
def _panes(spark, sf):
    """Daily synopses, and all of them merged, beside one build."""
    e = table(spark, sf, "events")
    by_day = maintenance.panes(e, "ts", "10 days", user_synopsis)
    merged = maintenance.sliding(by_day, list(by_day))
    return merged.space().withColumn("way", F.lit("panes")).unionByName(user_synopsis(e).space().withColumn("way", F.lit("batch")))


@op("session_close", None)
def _close(spark, sf):
    """Sessions closed by a stream: a session ends when the watermark passes its gap."""
    path, schema = _feed(spark, sf, 2)
    stream = tables.file_stream(spark, path, schema).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 hour")
    got = stream.groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count(F.lit(1)).alias("n"))
    return _run(got, "closed_of_surface", "append").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"))


