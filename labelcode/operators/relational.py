"""The relational, scalar and window operators that users of the methods need, each on the given tables with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.hashing import unit
from ..sources.workloads import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
C = F.col
UNIT = "(('0x' || substr(md5({0}), 1, 8))::BIGINT / 4294967296.0)"


class Tables:
    """spark.read.parquet of a table as an attribute."""

    def __init__(self, spark: SparkSession, d: str):
        self.spark, self.d = spark, d

    def __getattr__(self, name: str) -> DataFrame:
        return table(self.spark, self.d, name)


def query(name: str, sql: str | None = None):
    def wrap(f):
        QUERIES[name] = lambda spark, d: f(Tables(spark, d))
        if sql:
            SQL[name] = sql
        return f

    return wrap


# ---- scans and filters ----
query("scan_pruned", "SELECT doc_id, n_chars FROM documents WHERE lang = 'de' AND n_chars > 500")(lambda t: t.documents.where("lang = 'de' AND n_chars > 500").select("doc_id", "n_chars"))
query("filter_predicates", """SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS band FROM part
 WHERE p_brand IN ('Brand#11', 'Brand#12', 'Brand#13') AND p_size BETWEEN 5 AND 40 AND p_name LIKE '%a%' AND regexp_matches(p_type, '^[A-Z]') AND nullif(p_size, 7) IS NOT DISTINCT FROM nullif(p_size, 8)""")(
    lambda t: t.part.where(C("p_brand").isin("Brand#11", "Brand#12", "Brand#13") & C("p_size").between(5, 40) & C("p_name").like("%a%") & C("p_type").rlike("^[A-Z]") & F.nullif("p_size", F.lit(7)).eqNullSafe(F.nullif("p_size", F.lit(8))))
    .select("p_partkey", F.when(C("p_size") < 10, "small").when(C("p_size") < 30, "middle").otherwise("large").alias("band")))
_SETS = "SELECT doc_id, [source, lang] AS tags FROM documents"
query("array_predicates", f"SELECT doc_id, list_has_any(tags, ['src1', 'src2', 'de']) AS any_of, list_contains(tags, 'fr') AS has_fr, len(list_intersect(tags, ['src1', 'de'])) = 2 AS all_of FROM ({_SETS})")(
    lambda t: t.documents.select("doc_id", F.array("source", "lang").alias("tags")).select("doc_id", F.arrays_overlap("tags", F.array(F.lit("src1"), F.lit("src2"), F.lit("de"))).alias("any_of"), F.exists("tags", lambda x: x == "fr").alias("has_fr"), F.forall(F.array(F.lit("src1"), F.lit("de")), lambda x: F.array_contains("tags", x)).alias("all_of")))

# ---- joins ----
query("join_broadcast", "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand")(lambda t: t.lineitem.select("l_partkey").join(t.part.select("p_partkey", "p_brand"), C("l_partkey") == C("p_partkey")).groupBy("p_brand").agg(F.count("*").alias("n")))
query("join_sortmerge", "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")(lambda t: t.orders.select("o_orderkey", "o_orderpriority").hint("merge").join(t.lineitem.select("l_orderkey"), C("o_orderkey") == C("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")))
query("join_shuffle_hash", "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY c_mktsegment")(lambda t: t.orders.select("o_custkey").join(t.customer.select("c_custkey", "c_mktsegment").hint("shuffle_hash"), C("c_custkey") == C("o_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")))
query("join_left_coverage", "SELECT lang, count(*) AS docs, count(quality) AS covered FROM documents LEFT JOIN labels USING (doc_id) GROUP BY lang")(lambda t: t.documents.select("doc_id", "lang").join(t.labels, "doc_id", "left").groupBy("lang").agg(F.count("*").alias("docs"), F.count("quality").alias("covered")))
query("join_full_diff", """SELECT coalesce(a.user_id, b.user_id) AS user_id, a.user_id IS NOT NULL AS clicked, b.user_id IS NOT NULL AS bought FROM (SELECT DISTINCT user_id FROM events WHERE event_type = 'click' AND value > 90) a
 FULL JOIN (SELECT DISTINCT user_id FROM events WHERE event_type = 'purchase' AND value > 90) b ON a.user_id = b.user_id""")(
    lambda t: t.events.where("event_type = 'click' AND value > 90").select("user_id").distinct().withColumn("x", F.lit(1)).join(t.events.where("event_type = 'purchase' AND value > 90").select("user_id").distinct().withColumn("z", F.lit(1)), "user_id", "full").select("user_id", C("x").isNotNull().alias("clicked"), C("z").isNotNull().alias("bought")))
query("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")(lambda t: t.customer.select("c_custkey").join(t.orders.where("o_orderpriority = '1-URGENT'").select(C("o_custkey").alias("c_custkey")), "c_custkey", "left_semi"))
query("join_anti_empty_orders", "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")(lambda t: t.orders.select("o_orderkey").join(t.lineitem.select(C("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti"))
query("join_theta_pairs", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey = b.n_regionkey")(lambda t: t.nation.select(C("n_nationkey").alias("a"), C("n_regionkey").alias("ra")).join(t.nation.select(C("n_nationkey").alias("b"), C("n_regionkey").alias("rb")), (C("a") < C("b")) & (C("ra") == C("rb"))).select("a", "b"))
query("join_range_bands", "SELECT doc_id, band FROM documents JOIN (VALUES ('s', 0, 200), ('m', 200, 1000), ('l', 1000, 5000), ('x', 5000, 100000000)) v(band, lo, hi) ON n_chars >= lo AND n_chars < hi")(
    lambda t: t.documents.select("doc_id", "n_chars").join(F.broadcast(t.spark.createDataFrame([("s", 0, 200), ("m", 200, 1000), ("l", 1000, 5000), ("x", 5000, 10**8)], "band string, lo long, hi long")), (C("n_chars") >= C("lo")) & (C("n_chars") < C("hi"))).select("doc_id", "band"))


def _interval(t: Tables) -> DataFrame:
    """Range join through hour buckets: an equality key first, the exact condition after it."""
    e = t.events.select("event_id", "user_id", "event_type", F.unix_micros(C("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    a = e.where("event_type = 'click'").select(C("event_id").alias("a"), "user_id", C("us").alias("ua"), F.explode(F.array(F.floor(C("us") / hour), F.floor(C("us") / hour) + 1)).alias("h"))
    b = e.where("event_type = 'purchase'").select(C("event_id").alias("b"), "user_id", C("us").alias("ub"), F.floor(C("us") / hour).alias("h"))
    return a.join(b, ["user_id", "h"]).where((C("ub") > C("ua")) & (C("ub") <= C("ua") + hour)).select("a", "b")


query("join_interval_events", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")(_interval)


def _asof(t: Tables) -> DataFrame:
    """Latest click at or before each purchase: one window over both kinds, no join."""
    e = t.events.where("event_type IN ('click', 'purchase')").select("event_id", "user_id", "event_type", "ts")
    kind = (C("event_type") == "purchase").cast("int")
    w = Window.partitionBy("user_id").orderBy("ts", kind, "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(C("event_type") == "click", C("ts")), ignorenulls=True).over(w)
    return e.withColumn("click_ts", last).where("event_type = 'purchase'").select("event_id", F.date_format("click_ts", "yyyy-MM-dd HH:mm:ss").alias("click_ts"))


query("join_asof_events", "SELECT p.event_id, strftime(max(c.ts), '%Y-%m-%d %H:%M:%S') AS click_ts FROM events p LEFT JOIN events c ON c.user_id = p.user_id AND c.event_type = 'click' AND c.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")(_asof)
query("join_lateral_topk", "SELECT o_orderkey, p AS l_partkey, round(x, 2) AS price FROM (SELECT l_orderkey AS o_orderkey, l_partkey AS p, l_extendedprice AS x, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_extendedprice DESC, l_partkey, l_suppkey, l_linenumber) AS r FROM lineitem) WHERE r <= 2")(
    lambda t: t.lineitem.withColumn("r", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(F.desc("l_extendedprice"), "l_partkey", "l_suppkey", "l_linenumber"))).where("r <= 2").select(C("l_orderkey").alias("o_orderkey"), "l_partkey", F.round("l_extendedprice", 2).alias("price")))
query("cross_flip_grid", "SELECT p_partkey, rate FROM part, (SELECT unnest([0.0, 0.001, 0.01, 0.05])::DOUBLE AS rate)")(lambda t: t.part.select("p_partkey").crossJoin(F.broadcast(t.spark.createDataFrame([(0.0,), (0.001,), (0.01,), (0.05,)], "rate double"))))

# ---- aggregates ----
query("agg_hash_partial_final", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 4) AS mean FROM lineitem GROUP BY ALL")(lambda t: t.lineitem.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_extendedprice"), 4).alias("mean")))
query("agg_distinct", "SELECT s_nationkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_nationkey")(lambda t: t.lineitem.select("l_partkey", "l_suppkey").join(t.supplier.select(C("s_suppkey").alias("l_suppkey"), "s_nationkey"), "l_suppkey").groupBy("s_nationkey").agg(F.count_distinct("l_partkey").alias("parts"), F.count_distinct("l_suppkey").alias("suppliers")))
query("agg_sets", "SELECT l_orderkey, string_agg(DISTINCT p_brand, ',' ORDER BY p_brand) AS brands FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey")(lambda t: t.lineitem.select("l_orderkey", C("l_partkey").alias("p_partkey")).join(t.part.select("p_partkey", "p_brand"), "p_partkey").groupBy("l_orderkey").agg(F.array_join(F.sort_array(F.collect_set("p_brand")), ",").alias("brands")))
_MASK = "CASE event_type WHEN 'click' THEN 1 WHEN 'view' THEN 2 WHEN 'purchase' THEN 4 ELSE 8 END"
query("agg_bitor", f"SELECT user_id, bit_or(m)::BIGINT AS any_of, bit_and(m)::BIGINT AS all_of, bit_xor(m)::BIGINT AS parity FROM (SELECT user_id, {_MASK} AS m FROM events) GROUP BY user_id")(lambda t: t.events.select("user_id", F.expr(_MASK).cast("bigint").alias("m")).groupBy("user_id").agg(F.bit_or("m").alias("any_of"), F.bit_and("m").alias("all_of"), F.bit_xor("m").alias("parity")))
query("agg_moments", "SELECT l_returnflag, round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS vp, round(corr(l_quantity, l_extendedprice), 4) AS cor, round(covar_samp(l_quantity, l_discount), 6) AS cov FROM lineitem GROUP BY l_returnflag")(lambda t: t.lineitem.groupBy("l_returnflag").agg(F.round(F.stddev("l_quantity"), 4).alias("sd"), F.round(F.var_pop("l_quantity"), 4).alias("vp"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("cor"), F.round(F.covar_samp("l_quantity", "l_discount"), 6).alias("cov")))
query("agg_percentile", "SELECT event_type, round(quantile_cont(value, 0.25), 6) AS q1, round(median(value), 6) AS med FROM events GROUP BY event_type")(lambda t: t.events.groupBy("event_type").agg(F.round(F.percentile("value", 0.25), 6).alias("q1"), F.round(F.median("value"), 6).alias("med")))
query("agg_mode", """SELECT c_mktsegment, m, n FROM (SELECT c_mktsegment, c_nationkey % 3 AS m, (sum(count(*)) OVER (PARTITION BY c_mktsegment))::BIGINT AS n,
 row_number() OVER (PARTITION BY c_mktsegment ORDER BY count(*) DESC, c_nationkey % 3) AS r FROM customer GROUP BY c_mktsegment, c_nationkey % 3) WHERE r = 1""")(
    lambda t: t.customer.groupBy("c_mktsegment").agg(F.mode(C("c_nationkey") % 3, True).alias("m"), F.count("*").alias("n")))
query("agg_filter_clause", "SELECT l_returnflag, count(*) FILTER (l_discount > 0.05) AS deep, bool_or(l_quantity > 49) AS any_big, bool_and(l_quantity > 0) AS all_some, sum(CASE WHEN l_tax > 0.04 THEN 1 ELSE 0 END)::BIGINT AS taxed FROM lineitem GROUP BY l_returnflag")(lambda t: t.lineitem.groupBy("l_returnflag").agg(F.count_if(C("l_discount") > 0.05).alias("deep"), F.bool_or(C("l_quantity") > 49).alias("any_big"), F.every(C("l_quantity") > 0).alias("all_some"), F.sum(F.when(C("l_tax") > 0.04, 1).otherwise(0)).alias("taxed")))
query("agg_maxby", "SELECT p_brand, p_partkey AS dearest, n FROM (SELECT p_brand, p_partkey, count(*) OVER (PARTITION BY p_brand) AS n, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS r FROM part) WHERE r = 1")(
    lambda t: t.part.groupBy("p_brand").agg(F.max_by("p_partkey", F.struct("p_retailprice", -C("p_partkey"))).alias("dearest"), F.count("*").alias("n")))
query("agg_grouping_sets", "SELECT r, n, count(*) AS orders, grouping(r) AS gr FROM (SELECT n_regionkey AS r, n_nationkey AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey) GROUP BY GROUPING SETS ((r, n), (r), ())")(lambda t: _nations(t).groupingSets([["r", "n"], ["r"], []], "r", "n").agg(F.count("*").alias("orders"), F.grouping("r").cast("bigint").alias("gr")))
query("agg_rollup", "SELECT r, n, count(*) AS orders FROM (SELECT n_regionkey AS r, n_nationkey AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey) GROUP BY ROLLUP (r, n)")(lambda t: _nations(t).rollup("r", "n").agg(F.count("*").alias("orders")))
query("agg_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(lambda t: t.orders.cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))


def _nations(t: Tables) -> DataFrame:
    c = t.orders.select(C("o_custkey").alias("c_custkey")).join(t.customer.select("c_custkey", "c_nationkey"), "c_custkey")
    return c.join(t.nation.select(C("n_nationkey").alias("c_nationkey"), "n_regionkey"), "c_nationkey").select(C("n_regionkey").alias("r"), C("c_nationkey").alias("n"))


query("pivot_types", "SELECT ts::DATE::VARCHAR AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")(lambda t: t.events.groupBy(F.to_date("ts").cast("string").alias("day")).pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).na.fill(0))
query("unpivot_flags", "SELECT doc_id, 'quality' AS flag, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")(lambda t: t.labels.unpivot("doc_id", ["quality", "toxic"], "flag", "value"))
query("approx_distinct")(lambda t: t.events.groupBy(F.to_date("ts").alias("day")).agg(F.approx_count_distinct("user_id", 0.02).alias("users")))
query("sketch_union")(lambda t: t.events.groupBy(F.to_date("ts").alias("day")).agg(F.hll_sketch_agg("user_id").alias("s")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("users")))

# ---- windows, order, limits ----
_BP = "PARTITION BY p_brand ORDER BY p_retailprice DESC"
query("win_rank_family", f"SELECT p_partkey, row_number() OVER ({_BP}, p_partkey) AS rn, rank() OVER ({_BP}) AS rk, dense_rank() OVER ({_BP}) AS dr, round(percent_rank() OVER ({_BP}), 6) AS pr, ntile(4) OVER ({_BP}, p_partkey) AS nt, round(cume_dist() OVER ({_BP}), 6) AS cd FROM part")(
    lambda t: (lambda w, u: t.part.select("p_partkey", F.row_number().over(u).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.ntile(4).over(u).alias("nt"), F.round(F.cume_dist().over(w), 6).alias("cd")))(Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice")), Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")))
_UE = "PARTITION BY user_id ORDER BY ts, event_id"
query("win_lag_lead", f"SELECT event_id, lag(event_type) OVER ({_UE}) AS before, lead(event_type, 2) OVER ({_UE}) AS after2, first_value(event_id) OVER ({_UE}) AS first_id, nth_value(event_id, 2) OVER ({_UE}) AS second_id FROM events")(
    lambda t: (lambda w: t.events.select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type", 2).over(w).alias("after2"), F.first("event_id").over(w).alias("first_id"), F.nth_value("event_id", 2).over(w).alias("second_id")))(Window.partitionBy("user_id").orderBy("ts", "event_id")))
# seconds are the nearest ones, half to even, as the SQL's cast makes them
query("win_rows_range", f"""SELECT event_id, round(avg(value) OVER ({_UE} ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS near, round(sum(value) OVER (PARTITION BY user_id ORDER BY us RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW), 6) AS day_sum,
 round(sum(value) OVER ({_UE} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 6) AS running FROM (SELECT *, epoch(ts)::BIGINT AS us FROM events)""")(
    lambda t: (lambda w, r: t.events.withColumn("us", F.rint(F.unix_micros(C("ts").cast("timestamp")) / 1000000).cast("bigint")).select("event_id", F.round(F.avg("value").over(w.rowsBetween(-1, 1)), 6).alias("near"), F.round(F.sum("value").over(r.rangeBetween(-86400, 0)), 6).alias("day_sum"), F.round(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)), 6).alias("running")))(Window.partitionBy("user_id").orderBy("ts", "event_id"), Window.partitionBy("user_id").orderBy("us")))
query("win_prefix_counters", "SELECT p_brand, p_size, sum(n) OVER (PARTITION BY p_brand ORDER BY p_size)::BIGINT AS upto FROM (SELECT p_brand, p_size, count(*) AS n FROM part GROUP BY ALL)")(lambda t: t.part.groupBy("p_brand", "p_size").agg(F.count("*").alias("n")).select("p_brand", "p_size", F.sum("n").over(Window.partitionBy("p_brand").orderBy("p_size")).alias("upto")))
@query("sort_multi_nulls", "SELECT doc_id, row_number() OVER (ORDER BY quality DESC NULLS LAST, doc_id) AS place FROM documents LEFT JOIN labels USING (doc_id)")
def _sorted(t: Tables) -> DataFrame:
    """Every document's place; the sort and the numbering are spread over all tasks."""
    df = t.documents.select("doc_id").join(t.labels, "doc_id", "left").orderBy(C("quality").desc_nulls_last(), "doc_id").select("doc_id")
    return t.spark.createDataFrame(df.rdd.zipWithIndex().map(lambda x: (x[0][0], x[1] + 1)), T.StructType([df.schema["doc_id"], T.StructField("place", T.LongType())]))


query("topk_global", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20")(lambda t: t.customer.orderBy(F.desc("c_acctbal"), "c_custkey").limit(20).select("c_custkey", "c_acctbal"))
query("topk_group", "SELECT n, p_brand, orders FROM (SELECT *, row_number() OVER (PARTITION BY n ORDER BY orders DESC, p_brand) AS r FROM (SELECT c_nationkey AS n, p_brand, count(*) AS orders FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey GROUP BY ALL)) WHERE r <= 3")(
    lambda t: t.lineitem.select(C("l_orderkey").alias("o_orderkey"), C("l_partkey").alias("p_partkey")).join(t.orders.select("o_orderkey", C("o_custkey").alias("c_custkey")), "o_orderkey").join(t.customer.select("c_custkey", C("c_nationkey").alias("n")), "c_custkey").join(t.part.select("p_partkey", "p_brand"), "p_partkey")
    .groupBy("n", "p_brand").agg(F.count("*").alias("orders")).withColumn("r", F.row_number().over(Window.partitionBy("n").orderBy(F.desc("orders"), "p_brand"))).where("r <= 3").drop("r"))
query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 20")(lambda t: t.orders.orderBy(F.desc("o_totalprice"), "o_orderkey").offset(20).limit(10).select("o_orderkey"))

# ---- set operations, deduplication, sampling, subqueries ----
_A, _B = "SELECT event_type, user_id FROM events WHERE value < 30", "SELECT event_type, user_id FROM events WHERE value > 60"
for _name, _op, _f in (
    ("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)), ("set_union", "UNION", lambda a, b: a.unionByName(b).distinct()), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("set_except", "EXCEPT", lambda a, b: a.subtract(b)), ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    query(_name, f"{_A} {_op} {_B}")(lambda t, f=_f: f(t.events.where("value < 30").select("event_type", "user_id"), t.events.where("value > 60").select("event_type", "user_id")))
query("dedup_exact", "SELECT DISTINCT source, lang FROM documents")(lambda t: t.documents.select("source", "lang").distinct())
query("dedup_keep_first", "SELECT min(doc_id) AS doc_id, md5(text) AS digest FROM documents GROUP BY md5(text)")(lambda t: t.documents.groupBy(F.md5("text").alias("digest")).agg(F.min("doc_id").alias("doc_id")))
query("sample_hash", f"SELECT doc_id FROM documents WHERE {UNIT.format("'sample:' || doc_id")} < 0.25")(lambda t: t.documents.select("doc_id").where(unit("sample", C("doc_id")) < 0.25))
query("sample_stratified", f"SELECT doc_id, source FROM documents QUALIFY row_number() OVER (PARTITION BY source ORDER BY {UNIT.format("'strat:' || doc_id")}, doc_id) <= 20")(lambda t: t.documents.select("doc_id", "source", F.row_number().over(Window.partitionBy("source").orderBy(unit("strat", C("doc_id")), "doc_id")).alias("r")).where("r <= 20").drop("r"))
query("subquery_scalar", "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)")(lambda t: t.part.join(F.broadcast(t.part.agg(F.avg("p_retailprice").alias("m"))), C("p_retailprice") > C("m")).select("p_partkey"))
query("subquery_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 300000)")(lambda t: t.customer.select("c_custkey").join(t.orders.where("o_totalprice > 300000").select(C("o_custkey").alias("c_custkey")), "c_custkey", "left_semi"))
query("subquery_in", "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)")(lambda t: t.supplier.join(t.nation.where("n_regionkey = 2").select(C("n_nationkey").alias("s_nationkey")), "s_nationkey", "left_semi").select("s_suppkey"))
# the binomial table: subsets of k out of n, up to the largest quantity that was ordered; a row is the sums of neighbours in the row before (beyond n = 66 they overflow, an error)
query("cte_recursive", """WITH RECURSIVE m AS (SELECT max(l_quantity)::INT AS m FROM lineitem), b(n, r, m) AS (SELECT 1, [1::BIGINT, 1::BIGINT], m FROM m UNION ALL
 SELECT n + 1, list_transform(range(1, n + 3), lambda i: coalesce(r[i - 1], 0) + coalesce(r[i], 0)), m FROM b WHERE n < m) SELECT n, unnest(range(n + 1))::INT AS k, unnest(r) AS c FROM b""")(
    lambda t: t.spark.sql("""WITH RECURSIVE b(n, r, m) AS (SELECT 1, array(1L, 1L), m FROM {m} UNION ALL
 SELECT n + 1, transform(sequence(0, n + 1), i -> coalesce(get(r, i - 1), 0L) + coalesce(get(r, i), 0L)), m FROM b WHERE n < m) SELECT n, posexplode(r) AS (k, c) FROM b""", m=t.lineitem.agg(F.max("l_quantity").cast("int").alias("m"))))

# ---- scalar functions ----
query("fn_string", "SELECT p_partkey, lower(p_name) AS lo, upper(substr(p_brand, 1, 3)) AS up, replace(p_type, ' ', '_') AS rp, length(p_name) AS n, lpad(p_size::VARCHAR, 4, '0') AS pad, split_part(p_name, ' ', 1) AS w, levenshtein(p_brand, 'Brand#11') AS lev, trim('  ' || p_brand || ' ') AS tr, concat_ws('-', p_brand, p_type) AS cw FROM part")(
    lambda t: t.part.select("p_partkey", F.lower("p_name").alias("lo"), F.upper(F.substring("p_brand", 1, 3)).alias("up"), F.translate("p_type", " ", "_").alias("rp"), F.length("p_name").alias("n"), F.lpad(C("p_size").cast("string"), 4, "0").alias("pad"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("w"), F.levenshtein("p_brand", F.lit("Brand#11")).alias("lev"), F.trim(F.concat(F.lit("  "), "p_brand", F.lit(" "))).alias("tr"), F.concat_ws("-", "p_brand", "p_type").alias("cw")))
query("fn_regex", "SELECT p_partkey, regexp_extract(p_brand, '(\\d+)', 1) AS num, regexp_replace(p_name, '[aeiou]', '*', 'g') AS masked, len(regexp_extract_all(p_name, '[a-z]+')) AS words FROM part")(lambda t: t.part.select("p_partkey", F.regexp_extract("p_brand", r"(\d+)", 1).alias("num"), F.regexp_replace("p_name", "[aeiou]", "*").alias("masked"), F.size(F.regexp_extract_all("p_name", F.lit("([a-z]+)"))).cast("bigint").alias("words")))
query("fn_date", "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, year(o_orderdate) AS y, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, strftime(o_orderdate::DATE + INTERVAL 2 MONTH, '%Y-%m-%d') AS later, dayofyear(o_orderdate) AS doy FROM orders")(
    lambda t: t.orders.select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"), F.year("o_orderdate").alias("y"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days"), F.date_format(F.add_months(F.to_date("o_orderdate"), 2), "yyyy-MM-dd").alias("later"), F.dayofyear("o_orderdate").alias("doy")))
query("fn_math", "SELECT event_id, round(ln(value + 1), 6) AS l, round(exp(-value / 100), 6) AS e, round(sqrt(value), 6) AS s, floor(value)::BIGINT AS f, ceil(value)::BIGINT AS c, greatest(value, 50) AS g, round(1 / (1 + exp(-value / 50)), 6) AS sig, event_id % 7 AS m FROM events")(
    lambda t: t.events.select("event_id", F.round(F.log(C("value") + 1), 6).alias("l"), F.round(F.exp(-C("value") / 100), 6).alias("e"), F.round(F.sqrt("value"), 6).alias("s"), F.floor("value").alias("f"), F.ceil("value").alias("c"), F.greatest("value", F.lit(50.0)).alias("g"), F.round(1 / (1 + F.exp(-C("value") / 50)), 6).alias("sig"), F.pmod("event_id", F.lit(7)).alias("m")))
query("fn_bitwise", "SELECT event_id, event_id & 12 AS a, event_id | 3 AS o, xor(event_id, 5) AS x, event_id << 2 AS l, event_id >> 1 AS r, bit_count(event_id)::INT AS c FROM events")(lambda t: t.events.select("event_id", C("event_id").bitwiseAND(12).alias("a"), C("event_id").bitwiseOR(3).alias("o"), C("event_id").bitwiseXOR(5).alias("x"), F.shiftleft("event_id", 2).alias("l"), F.shiftright("event_id", 1).alias("r"), F.bit_count("event_id").alias("c")))
query("fn_array", "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4) AS ss, len(list_filter(embedding, lambda x: x > 0)) AS pos, round(list_max(embedding)::DOUBLE, 5) AS mx, list_contains([1, 2, 3], label) AS low FROM embeddings")(
    lambda t: t.embeddings.select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("ss"), F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("pos"), F.round(F.array_max("embedding").cast("double"), 5).alias("mx"), F.array_contains(F.array(F.lit(1), F.lit(2), F.lit(3)), C("label")).alias("low")))
query("fn_map", "SELECT doc_id, map_extract(MAP {'en': 1, 'de': 2, 'fr': 3}, lang)[1] AS code FROM documents")(lambda t: t.documents.select("doc_id", F.element_at(F.create_map(F.lit("en"), F.lit(1), F.lit("de"), F.lit(2), F.lit("fr"), F.lit(3)), C("lang")).alias("code")))
query("fn_struct", "SELECT doc_id, s.lang AS lang, s.n + 1 AS n1 FROM (SELECT doc_id, {'lang': lang, 'n': n_chars} AS s FROM documents)")(lambda t: t.documents.select("doc_id", F.named_struct(F.lit("lang"), "lang", F.lit("n"), "n_chars").alias("s")).select("doc_id", "s.lang", (C("s.n") + 1).alias("n1")))
query("fn_json", "SELECT event_id, (props ->> '$.k')::INT AS k FROM events")(lambda t: t.events.select("event_id", F.from_json("props", "k int")["k"].alias("k")))
query("fn_conditional", "SELECT doc_id, coalesce(quality, -1) AS q, nullif(toxic, 0) AS t, CASE WHEN quality IS NULL THEN 'none' WHEN quality = 1 THEN 'good' ELSE 'bad' END AS verdict FROM documents LEFT JOIN labels USING (doc_id)")(lambda t: t.documents.select("doc_id").join(t.labels, "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("q"), F.nullif("toxic", F.lit(0)).alias("t"), F.when(C("quality").isNull(), "none").when(C("quality") == 1, "good").otherwise("bad").alias("verdict")))
query("fn_hash", "SELECT doc_id, md5(source) AS m, sha256(lang) AS s FROM documents")(lambda t: t.documents.select("doc_id", F.md5("source").alias("m"), F.sha2("lang", 256).alias("s")))
query("html_text", "SELECT page_id, len(regexp_extract_all(html, '<a ')) AS links, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS visible FROM pages")(lambda t: t.pages.select("page_id", F.regexp_count("html", F.lit("<a ")).cast("bigint").alias("links"), F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("bigint").alias("visible")))
query("chat_roles", "SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles, count(*) AS turns FROM conversations GROUP BY conv_id")(lambda t: t.conversations.groupBy("conv_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]), ">").alias("roles"), F.count("*").alias("turns")))
@query("vec_cosine_topk", """SELECT q, vec_id, round(s, 4) AS s FROM (SELECT a.vec_id AS q, b.vec_id, list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS s, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) DESC, b.vec_id) AS r
 FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0) WHERE r <= 5""")
def _nearest(t: Tables) -> DataFrame:
    """The five nearest of every hundredth vector."""
    asked = t.embeddings.where("vec_id % 100 = 0").select(C("vec_id").alias("q"), C("embedding").alias("e"))
    dot = F.aggregate(F.zip_with("embedding", "e", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda a, x: a + x)
    order = Window.partitionBy("q").orderBy(F.round("s", 6).desc(), "vec_id")
    near = t.embeddings.select("vec_id", "embedding").join(asked, C("q") != C("vec_id")).select("q", "vec_id", dot.alias("s"))
    return near.withColumn("r", F.row_number().over(order)).where("r <= 5").select("q", "vec_id", F.round("s", 4).alias("s"))


# ---- streaming operators, run as batches here; the streams are in ``streaming`` ----
query("stream_tumbling", "SELECT strftime(ts::DATE, '%Y-%m-%d') AS day, user_id, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS labels FROM events GROUP BY ALL")(lambda t: _tumbling(t))
query("stream_sliding", "SELECT strftime(d::DATE, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM (SELECT event_type, unnest([ts::DATE - 1, ts::DATE]) AS d FROM events) GROUP BY ALL")(
    lambda t: t.events.select("event_type", C("ts").cast("timestamp").alias("ts")).groupBy(F.window("ts", "2 days", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n"))
query("stream_session", """SELECT user_id, count(*) AS n FROM (SELECT user_id, sum(gap) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS gap FROM events)) GROUP BY user_id, s""")(
    lambda t: t.events.select("user_id", C("ts").cast("timestamp").alias("ts")).groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("n")).select("user_id", "n"))
query("stream_dedup", "SELECT count(*) AS n FROM (SELECT DISTINCT event_id FROM events)")(lambda t: t.events.dropDuplicates(["event_id"]).agg(F.count("*").alias("n")))


def _tumbling(t: Tables) -> DataFrame:
    from ..streaming.label_streams import label_sets

    sets = label_sets(t.events.select("user_id", "event_type", C("ts").cast("timestamp").alias("ts")), watermark=None)
    return sets.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "user_id", F.array_join(F.sort_array("labels"), ",").alias("labels"))


# ---- sources and sinks: what is written comes back ----
def _roundtrip(fmt: str):
    def f(t: Tables) -> DataFrame:
        from ..sources.store import scratch_dir

        df, path = t.labels.select("doc_id", "quality", "toxic"), scratch_dir(t.spark)
        w = df.write.format(fmt)
        (w.option("header", "true") if fmt == "csv" else w).save(path)
        return t.spark.read.schema(df.schema).format(fmt).option("header", "true").load(path)

    return f


for _fmt in ("csv", "json", "orc", "parquet"):
    query(f"roundtrip_{_fmt}", "SELECT doc_id, quality, toxic FROM labels")(_roundtrip(_fmt))


@query("roundtrip_multilabel", "SELECT doc_id AS ex_id, quality || ',' || (toxic + 2) AS labels FROM labels")
def _multilabel(t: Tables) -> DataFrame:
    from ..sources.multilabel_text import format_lines, parse_lines
    from ..sources.store import scratch_dir

    path = scratch_dir(t.spark)
    rows = t.labels.select(C("doc_id").alias("ex_id"), F.array("quality", C("toxic") + 2).alias("y"), F.array(F.struct(F.lit(0).alias("i"), C("doc_id").cast("double").alias("v"))).alias("features"))
    format_lines(rows).write.text(path)
    return parse_lines(t.spark.read.text(path)).select(F.element_at("features", 1)["v"].cast("bigint").alias("ex_id"), F.array_join(F.transform("y", lambda x: x.cast("string")), ",").alias("labels"))


@query("sink_partitioned", "SELECT lang, source, count(*) AS n FROM documents WHERE lang <> 'de' GROUP BY ALL UNION ALL SELECT lang, 'all', count(*) FROM documents WHERE lang = 'de' GROUP BY ALL")
def _partitioned(t: Tables) -> DataFrame:
    """Folders by language; a second write replaces the one language that it holds."""
    from ..sources.sinks import write_partitioned
    from ..sources.store import scratch_dir

    path = scratch_dir(t.spark)
    docs = t.documents.select("doc_id", "source", "lang")
    write_partitioned(docs, path, ["lang"])
    return write_partitioned(docs.where("lang = 'de'").withColumn("source", F.lit("all")), path, ["lang"]).groupBy("lang", "source").agg(F.count("*").alias("n"))


@query("sink_bucketed_join", "SELECT o_custkey, count(*) AS orders, round(max(c_acctbal), 2) AS balance FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey")
def _bucketed(t: Tables) -> DataFrame:
    """Two tables bucketed by the join key join and group without an exchange."""
    import uuid

    from ..sources.sinks import write_bucketed
    from ..sources.store import scratch_dir

    tag = uuid.uuid4().hex
    a = write_bucketed(t.orders.select("o_custkey", "o_orderkey"), f"bucketed_orders_{tag}", scratch_dir(t.spark), "o_custkey", 8)
    b = write_bucketed(t.customer.select(C("c_custkey").alias("o_custkey"), "c_acctbal"), f"bucketed_customer_{tag}", scratch_dir(t.spark), "o_custkey", 8)
    return a.join(b.hint("merge"), "o_custkey").groupBy("o_custkey").agg(F.count("*").alias("orders"), F.round(F.max("c_acctbal"), 2).alias("balance"))


# ---- user-defined functions; the built-in forms stay the default ----
@query("udf_sql", "SELECT doc_id, abs(bit_count(xor(doc_id, n_chars)))::INT AS ham FROM documents")
def _udf_sql(t: Tables) -> DataFrame:
    from ..functions.sql_functions import register

    register(t.spark)
    t.documents.select("doc_id", "n_chars").createOrReplaceTempView("udf_sql_documents")
    return t.spark.sql("SELECT doc_id, hamming(doc_id, n_chars) AS ham FROM udf_sql_documents")


@query("udf_arrow", "SELECT vec_id, round(sqrt(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[])), 4) AS norm FROM embeddings")
def _udf_arrow(t: Tables) -> DataFrame:
    from ..functions.sql_functions import vector_norm

    return t.embeddings.select("vec_id", F.round(vector_norm("embedding"), 4).alias("norm"))


@query("udaf_or", f"SELECT user_id, bit_or(m)::BIGINT AS any_of FROM (SELECT user_id, {_MASK} AS m FROM events) GROUP BY user_id")
def _udaf(t: Tables) -> DataFrame:
    from ..functions.sql_functions import or_agg

    return t.events.select("user_id", F.expr(_MASK).cast("bigint").alias("m")).groupBy("user_id").agg(or_agg("m").alias("any_of"))


@query("udtf_pairs", """SELECT o AS l_orderkey, a AS x, b AS y, count(*) AS n FROM (SELECT o, a, unnest(l) AS b FROM (SELECT o, unnest(l) AS a, l FROM (SELECT l_orderkey AS o, list(DISTINCT l_linenumber) AS l FROM lineitem GROUP BY l_orderkey)))
 WHERE a < b GROUP BY ALL""")
def _udtf(t: Tables) -> DataFrame:
    from ..functions.sql_functions import register

    register(t.spark)
    t.lineitem.groupBy("l_orderkey").agg(F.sort_array(F.collect_set("l_linenumber")).alias("y")).createOrReplaceTempView("udtf_sets")
    return t.spark.sql("SELECT s.l_orderkey, p.src AS x, p.dst AS y, count(*) AS n FROM udtf_sets s, LATERAL label_pairs(s.y) p GROUP BY ALL")
