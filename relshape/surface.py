"""Queries over the operator surface around the methods: sources and sinks, joins, aggregates, windows, sets, functions.

Each entry is a name, a Spark plan and, where SQL can say the same, DuckDB SQL with equal column names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.sketch import bottom_k_merge, bottom_k_of, flatten_json
from .session import shared_folder
from .sources.flatten import expand_json, flatten, split_conflicts
from .workloads import nested_reposts, order_docs, sql_for, threads

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def scratch(spark: SparkSession, name: str) -> str:
    import uuid

    return f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"


def big(c):
    return c.cast("long")


W1 = sql_for("shipments", "duckdb")
W2 = sql_for("reposts", "duckdb")

# Sources and sinks


@query("SELECT o_orderkey, o_custkey, o_totalprice FROM orders WHERE o_totalprice > 1000")
def src_parquet(s, d):
    return t(s, d, "orders").where("o_totalprice > 1000").select("o_orderkey", "o_custkey", "o_totalprice")


@query("SELECT event_id, CAST(regexp_extract(props, '(-?[0-9]+)', 1) AS BIGINT) AS props_k FROM events")
def src_json_text(s, d):
    return expand_json(t(s, d, "events").select("event_id", "props"), "props", "k long")


@query()
def src_json_roundtrip(s, d):
    docs = order_docs(s, d)
    text = docs.select(F.to_json(F.struct(*docs.columns)).alias("j"))
    return text.select(F.from_json("j", docs.schema).alias("r")).select("r.o_orderkey", "r.customer.id", F.size("r.lines").cast("long").alias("n_lines"))


@query("SELECT c_custkey, c_name, round(c_acctbal, 6) AS c_acctbal FROM customer")
def src_csv_roundtrip(s, d):
    path = scratch(s, "csv")
    rows = t(s, d, "customer").select("c_custkey", "c_name", "c_acctbal")
    rows.write.option("header", True).csv(path)
    back = s.read.option("header", True).schema(rows.schema).csv(path)
    return back.withColumn("c_acctbal", F.round("c_acctbal", 6))


@query()
def src_variant(s, d):
    rows = t(s, d, "events").select("event_id", F.when(F.col("event_id") % 3 == 0, F.concat(F.lit('{"k":"t'), "event_id", F.lit('"}'))).when(F.col("event_id") % 3 == 1, F.lit('{"k":true}')).otherwise(F.col("props")).alias("j"))
    return split_conflicts(rows, "j", ["k"]).drop("j")


@query("SELECT c_mktsegment, CAST(count(*) AS BIGINT) AS n FROM customer GROUP BY c_mktsegment")
def sink_relations(s, d):
    path = scratch(s, "sink")
    t(s, d, "customer").write.partitionBy("c_mktsegment").parquet(path)
    return s.read.parquet(path).groupBy("c_mktsegment").agg(big(F.count("*")).alias("n"))


# Projection, filter, predicate


@query(f"SELECT event_id AS id, u_name AS user_name, pl_region AS region, o_u_id AS original_user FROM ({W2})")
def proj_paths(s, d):
    return nested_reposts(s, d).select(F.col("event_id").alias("id"), F.col("user.name").alias("user_name"), F.col("user.place.region").alias("region"), F.col("original.user.id").alias("original_user"))


@query("SELECT o_orderkey, CAST(o_orderkey AS VARCHAR) AS as_text, TRY_CAST(o_orderpriority AS INTEGER) AS as_int, CAST(o_orderdate AS DATE) AS as_day FROM orders")
def proj_cast(s, d):
    return t(s, d, "orders").select("o_orderkey", F.col("o_orderkey").cast("string").alias("as_text"), F.col("o_orderpriority").try_cast("int").alias("as_int"), F.col("o_orderdate").cast("date").alias("as_day"))


@query(f"SELECT CAST(count(*) AS BIGINT) AS records, CAST(count(o_event_id) AS BIGINT) AS embedded, CAST(count(*) - count(o_re_id) AS BIGINT) AS without_reply FROM ({W2})")
def filt_null_density(s, d):
    n = nested_reposts(s, d)
    return n.agg(big(F.count("*")).alias("records"), big(F.count_if(F.col("original").isNotNull())).alias("embedded"), big(F.count_if(F.col("original.reply_to").isNull())).alias("without_reply"))


@query("SELECT p_partkey, p_brand, p_size FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#1', 'Brand#2', 'Brand#11', 'Brand#12', 'Brand#13') AND p_name LIKE '%a%'")
def filt_in_like_between(s, d):
    return t(s, d, "part").where(F.col("p_size").between(5, 20) & F.col("p_brand").isin("Brand#1", "Brand#2", "Brand#11", "Brand#12", "Brand#13") & F.col("p_name").like("%a%")).select("p_partkey", "p_brand", "p_size")


@query(f"SELECT event_id, (pl_id IS NOT DISTINCT FROM o_pl_id) AS same_place FROM ({W2})")
def filt_null_safe(s, d):
    n = nested_reposts(s, d)
    return n.select("event_id", F.col("user.place.id").eqNullSafe(F.col("original.user.place.id")).alias("same_place"))


# Joins

_LO = "SELECT o_orderpriority, CAST(count(*) AS BIGINT) AS n, round(sum(l_extendedprice), 2) AS price FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


@query(_LO)
def join_hash_inner(s, d):
    j = t(s, d, "lineitem").join(t(s, d, "orders").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("o_orderpriority").agg(big(F.count("*")).alias("n"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


@query("SELECT c_mktsegment, CAST(count(*) AS BIGINT) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_sort_merge(s, d):
    return t(s, d, "orders").join(t(s, d, "customer").hint("merge"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(big(F.count("*")).alias("n"))


@query("SELECT r_name, n_name, CAST(count(*) AS BIGINT) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def join_broadcast(s, d):
    # 25 and 5 rows by definition of the tables.
    return (
        t(s, d, "customer").join(F.broadcast(t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
        .groupBy("r_name", "n_name").agg(big(F.count("*")).alias("n"))
    )


@query("SELECT a.event_id, b.event_id AS original FROM events a LEFT JOIN events b ON b.event_id = CASE WHEN a.event_id % 10 = 0 AND a.event_id >= 100 THEN (a.event_id // 50) * 3 END")
def join_left_sparse(s, d):
    e = t(s, d, "events").select("event_id", F.when((F.col("event_id") % 10 == 0) & (F.col("event_id") >= 100), F.expr("(event_id div 50) * 3")).alias("ref"))
    return e.join(t(s, d, "events").select(F.col("event_id").alias("original")), F.col("ref") == F.col("original"), "left").select("event_id", "original")


@query("SELECT coalesce(a.k, b.k) AS k, a.n AS n_customer, b.n AS n_supplier FROM (SELECT c_custkey % 700 AS k, CAST(count(*) AS BIGINT) AS n FROM customer GROUP BY 1) a FULL JOIN (SELECT s_suppkey * 9 AS k, CAST(count(*) AS BIGINT) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_full_outer(s, d):
    a = t(s, d, "customer").groupBy((F.col("c_custkey") % 700).alias("k")).agg(big(F.count("*")).alias("n_customer"))
    b = t(s, d, "supplier").groupBy((F.col("s_suppkey") * 9).alias("k")).agg(big(F.count("*")).alias("n_supplier"))
    return a.join(b, "k", "full_outer")


@query("SELECT n_nationkey, n_name FROM nation WHERE n_nationkey IN (SELECT c_nationkey FROM customer) AND n_nationkey IN (SELECT s_nationkey FROM supplier)")
def join_semi_entities(s, d):
    n = t(s, d, "nation")
    both = n.join(t(s, d, "customer"), F.col("n_nationkey") == F.col("c_nationkey"), "left_semi").join(t(s, d, "supplier"), F.col("n_nationkey") == F.col("s_nationkey"), "left_semi")
    return both.select("n_nationkey", "n_name")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = c_custkey)")
def join_anti_orphans(s, d):
    return t(s, d, "customer").join(t(s, d, "events"), F.col("c_custkey") == F.col("user_id"), "left_anti").select("c_custkey")


@query("SELECT CAST(sum(a.n * b.n) AS BIGINT) AS join_rows FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) a JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) b ON a.k = b.k")
def join_self_parent(s, d):
    return t(s, d, "customer").join(t(s, d, "supplier"), F.col("c_nationkey") == F.col("s_nationkey")).agg(big(F.count("*")).alias("join_rows"))


@query("SELECT a.r_name AS lhs, b.r_name AS rhs FROM region a, region b WHERE a.r_name <> b.r_name")
def join_cross_pairs(s, d):
    r = t(s, d, "region").select("r_name")
    return r.select(F.col("r_name").alias("lhs")).crossJoin(r.select(F.col("r_name").alias("rhs"))).where("lhs <> rhs")


@query("SELECT a.n_nationkey AS one, b.n_nationkey AS two FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND a.n_regionkey + 1 > b.n_regionkey")
def join_theta(s, d):
    n = t(s, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("one"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("two"), F.col("n_regionkey").alias("rb"))
    return a.join(b, (F.col("one") < F.col("two")) & (F.col("ra") + 1 > F.col("rb"))).select("one", "two")


@query("SELECT a.user_id, CAST(count(*) AS BIGINT) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR GROUP BY a.user_id")
def join_range(s, d):
    """Range join: time is cut into cells of the range's width; a cell meets itself and the next one."""
    e = t(s, d, "events").select("user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    width = 6 * 3600 * 10**6
    a = e.select("user_id", "us", F.explode(F.array(F.expr(f"us div {width}"), F.expr(f"us div {width} + 1"))).alias("cell"))
    b = e.select(F.col("user_id").alias("u2"), F.col("us").alias("us2"), F.expr(f"us div {width}").alias("cell2"))
    j = a.join(b, (F.col("user_id") == F.col("u2")) & (F.col("cell") == F.col("cell2")) & (F.col("us2") > F.col("us")) & (F.col("us2") <= F.col("us") + width))
    return j.groupBy("user_id").agg(big(F.count("*")).alias("n"))


@query("SELECT o_orderkey, max_by(prev_key, prev_rank) AS earlier FROM (SELECT a.o_orderkey, b.o_orderkey AS prev_key, row_number() OVER (PARTITION BY a.o_orderkey ORDER BY b.o_orderdate, b.o_orderkey) AS prev_rank FROM orders a LEFT JOIN orders b ON a.o_custkey = b.o_custkey AND (b.o_orderdate < a.o_orderdate OR b.o_orderdate = a.o_orderdate AND b.o_orderkey < a.o_orderkey)) GROUP BY o_orderkey")
def join_asof(s, d):
    """As-of join without a join: the latest earlier order of the same customer, by window."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return t(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("earlier"))


@query("SELECT CAST(count(*) AS BIGINT) AS n, CAST(count(DISTINCT o_orderkey) AS BIGINT) AS orders FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAY")
def join_interval(s, d):
    j = t(s, d, "lineitem").join(t(s, d, "orders"), (F.col("l_orderkey") == F.col("o_orderkey")) & F.col("l_shipdate").between(F.col("o_orderdate"), F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS")))
    return j.agg(big(F.count("*")).alias("n"), big(F.count_distinct("o_orderkey")).alias("orders"))


# Aggregation


@query("SELECT CAST(count(DISTINCT c_nationkey) AS BIGINT) AS nations, CAST(count(DISTINCT c_mktsegment) AS BIGINT) AS segments FROM customer")
def agg_distinct(s, d):
    return t(s, d, "customer").agg(big(F.count_distinct("c_nationkey")).alias("nations"), big(F.count_distinct("c_mktsegment")).alias("segments"))


@query("SELECT CAST(count(*) AS BIGINT) AS pairs FROM (SELECT DISTINCT c_nationkey, c_mktsegment FROM customer)")
def agg_pair_distinct(s, d):
    return t(s, d, "customer").groupBy("c_nationkey", "c_mktsegment").count().agg(big(F.count("*")).alias("pairs"))


@query("SELECT o_orderpriority AS mode, round(n / total, 6) AS share FROM (SELECT o_orderpriority, count(*) AS n, sum(count(*)) OVER () AS total FROM orders GROUP BY 1) ORDER BY n DESC, mode LIMIT 1")
def agg_mode(s, d):
    c = t(s, d, "orders").groupBy("o_orderpriority").agg(F.count("*").alias("n"))
    best = F.min(F.struct((-F.col("n")).alias("m"), "o_orderpriority"))
    return c.agg(best.alias("b"), F.sum("n").alias("total")).select(F.col("b.o_orderpriority").alias("mode"), F.round(-F.col("b.m") / F.col("total"), 6).alias("share"))


@query()
def agg_approx_distinct(s, d):
    sketches = t(s, d, "lineitem").groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("k"), F.approx_count_distinct("l_partkey").alias("approx"), F.count_distinct("l_partkey").alias("exact"))
    return sketches.select("l_returnflag", F.hll_sketch_estimate("k").alias("sketch"), "approx", "exact")


@query("SELECT c_nationkey, CAST(sum(n) AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS segments FROM (SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY 1, 2) GROUP BY 1")
def agg_partial_final(s, d):
    inner = t(s, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n"))
    return inner.groupBy("c_nationkey").agg(big(F.sum("n")).alias("n"), big(F.count("*")).alias("segments"))


@query(f"SELECT CAST(count(*) AS BIGINT) AS pairs, CAST(count(*) FILTER (hold <> 'N') AS BIGINT) AS off_mode FROM (SELECT DISTINCT p_partkey, hold FROM ({W1}))")
def agg_conditional(s, d):
    from .workloads import flat

    return flat(s, d, "shipments").select("p_partkey", "hold").distinct().agg(big(F.count("*")).alias("pairs"), big(F.count_if(F.col("hold") != "N")).alias("off_mode"))


_LEVELS = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _levels(s, d):
    return t(s, d, "customer").join(F.broadcast(t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))


@query(f"SELECT r_name, n_name, c_mktsegment, CAST(count(*) AS BIGINT) AS n {_LEVELS} GROUP BY GROUPING SETS ((r_name), (r_name, n_name), (c_mktsegment))")
def agg_grouping_sets(s, d):
    cols = [F.col("r_name"), F.col("n_name"), F.col("c_mktsegment")]
    return _levels(s, d).groupingSets([[cols[0]], [cols[0], cols[1]], [cols[2]]], *cols).agg(big(F.count("*")).alias("n"))


@query(f"SELECT r_name, n_name, CAST(count(*) AS BIGINT) AS n {_LEVELS} GROUP BY ROLLUP (r_name, n_name)")
def agg_rollup(s, d):
    return _levels(s, d).rollup("r_name", "n_name").agg(big(F.count("*")).alias("n"))


@query(f"SELECT r_name, c_mktsegment, CAST(count(*) AS BIGINT) AS n {_LEVELS} GROUP BY CUBE (r_name, c_mktsegment)")
def agg_cube(s, d):
    return _levels(s, d).cube("r_name", "c_mktsegment").agg(big(F.count("*")).alias("n"))


@query("SELECT k, string_agg(role, ',' ORDER BY role) AS roles FROM (SELECT DISTINCT c_nationkey AS k, 'customer' AS role FROM customer UNION SELECT DISTINCT s_nationkey, 'supplier' FROM supplier) GROUP BY k")
def agg_collect(s, d):
    roles = t(s, d, "customer").select(F.col("c_nationkey").alias("k"), F.lit("customer").alias("role")).unionByName(t(s, d, "supplier").select(F.col("s_nationkey").alias("k"), F.lit("supplier").alias("role")))
    return roles.groupBy("k").agg(F.array_join(F.array_sort(F.collect_set("role")), ",").alias("roles"))


@query("SELECT round(quantile_cont(n, 0.5), 6) AS median, round(quantile_cont(n, 0.9), 6) AS p90 FROM (SELECT CAST(count(*) AS DOUBLE) AS n FROM orders GROUP BY o_custkey)")
def agg_percentile(s, d):
    n = t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").cast("double").alias("n"))
    return n.agg(F.round(F.percentile("n", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("n", F.lit(0.9)), 6).alias("p90"))


@query("SELECT c_custkey, c_mktsegment, c_name FROM customer")
def agg_pivot(s, d):
    from .baselines.ternary import decode, encode

    rows = encode(t(s, d, "customer").select("c_custkey", "c_mktsegment", "c_name"), "c_custkey")
    back = decode(rows, {"c_mktsegment": "text", "c_name": "text"})
    return back.select(big(F.col("doc")).alias("c_custkey"), "c_mktsegment", "c_name")


# Windows


@query("SELECT c_nationkey, c_mktsegment, n, CAST(rank() OVER (PARTITION BY c_nationkey ORDER BY n DESC) AS BIGINT) AS r FROM (SELECT c_nationkey, c_mktsegment, CAST(count(*) AS BIGINT) AS n FROM customer GROUP BY 1, 2)")
def win_rank_match(s, d):
    n = t(s, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(big(F.count("*")).alias("n"))
    return n.withColumn("r", big(F.rank().over(Window.partitionBy("c_nationkey").orderBy(F.desc("n")))))


@query("SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r = 1")
def win_row_number(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(s, d, "orders").withColumn("r", F.row_number().over(w)).where("r = 1").select("o_custkey", "o_orderkey")


@query("SELECT n_name, n_regionkey, CAST(dense_rank() OVER (ORDER BY n_name, n_regionkey) AS BIGINT) AS id FROM nation")
def win_dense_id(s, d):
    # 25 rows: a global order is what a small relation's ids need.
    return t(s, d, "nation").select("n_name", "n_regionkey", big(F.dense_rank().over(Window.orderBy("n_name", "n_regionkey"))).alias("id"))


@query("SELECT user_id, CAST(count(*) FILTER (event_type IS DISTINCT FROM before AND before IS NOT NULL) AS BIGINT) AS changes FROM (SELECT user_id, event_type, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) GROUP BY user_id")
def win_lag_version(s, d):
    e = t(s, d, "events").withColumn("before", F.lag("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id")))
    return e.groupBy("user_id").agg(big(F.count_if(F.col("before").isNotNull() & (F.col("before") != F.col("event_type")))).alias("changes"))


@query("SELECT o_orderkey, CAST(count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS so_far FROM orders")
def win_running(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return t(s, d, "orders").select("o_orderkey", big(F.count("*").over(w)).alias("so_far"))


@query("SELECT event_id, CAST(count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS last_day FROM events")
def win_range_frame(s, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return t(s, d, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("event_id", big(F.count("*").over(w)).alias("last_day"))


@query("SELECT c_custkey, CAST(ntile(4) OVER w AS BIGINT) AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, first_value(c_custkey) OVER w AS top, nth_value(c_custkey, 2) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)")
def win_ntile_cume(s, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t(s, d, "customer").select(
        "c_custkey", big(F.ntile(4).over(w)).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"), F.first("c_custkey").over(w).alias("top"), F.nth_value("c_custkey", 2).over(whole).alias("second")
    )


# Sort, limit, top-k, sets


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_orders(s, d):
    return t(s, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("SELECT o_custkey, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def topk_per_group(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return t(s, d, "orders").withColumn("r", F.row_number().over(w)).where("r <= 3").select("o_custkey", "o_orderkey", "o_totalprice")


_ROLES = "SELECT c_nationkey AS k FROM customer {} SELECT s_nationkey FROM supplier"


def _two(s, d):
    return t(s, d, "customer").select(F.col("c_nationkey").alias("k")), t(s, d, "supplier").select(F.col("s_nationkey").alias("k"))


@query(f"SELECT k, CAST(count(*) AS BIGINT) AS n FROM ({_ROLES.format('UNION ALL')}) GROUP BY k")
def set_union_roles(s, d):
    a, b = _two(s, d)
    return a.unionByName(b).groupBy("k").agg(big(F.count("*")).alias("n"))


@query(_ROLES.format("UNION"))
def set_dedup(s, d):
    a, b = _two(s, d)
    return a.unionByName(b).dropDuplicates()


@query(_ROLES.format("INTERSECT"))
def set_intersect(s, d):
    a, b = _two(s, d)
    return a.intersect(b)


@query("SELECT c_custkey AS k FROM customer EXCEPT SELECT user_id FROM events")
def set_except(s, d):
    return t(s, d, "customer").select(F.col("c_custkey").alias("k")).subtract(t(s, d, "events").select(F.col("user_id").alias("k")))


@query(_ROLES.format("EXCEPT ALL"))
def set_except_all(s, d):
    a, b = _two(s, d)
    return a.exceptAll(b)


# Scalar functions


@query("SELECT p_partkey, concat_ws('_', p_brand, p_type) AS path, lower(p_name) AS low, CAST(length(p_name) AS BIGINT) AS n, substring(p_type, 1, 3) AS pre, regexp_extract(p_brand, '([0-9]+)', 1) AS num FROM part")
def fn_string(s, d):
    return t(s, d, "part").select("p_partkey", F.concat_ws("_", "p_brand", "p_type").alias("path"), F.lower("p_name").alias("low"), big(F.length("p_name")).alias("n"), F.substring("p_type", 1, 3).alias("pre"), F.regexp_extract("p_brand", "([0-9]+)", 1).alias("num"))


@query("SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS days FROM orders")
def fn_date(s, d):
    return t(s, d, "orders").select("o_orderkey", big(F.year("o_orderdate")).alias("y"), F.trunc("o_orderdate", "month").alias("m"), big(F.date_diff(F.col("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date"))).alias("days"))


@query("SELECT l_orderkey, l_linenumber, round(abs(l_discount - 0.05), 4) AS gap, l_orderkey % 7 AS m, l_orderkey // 7 AS q, greatest(l_quantity, 10) AS g FROM lineitem")
def fn_math(s, d):
    return t(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.round(F.abs(F.col("l_discount") - 0.05), 4).alias("gap"), (F.col("l_orderkey") % 7).alias("m"), F.expr("l_orderkey div 7").alias("q"), F.greatest("l_quantity", F.lit(10.0)).alias("g"))


@query("SELECT l_orderkey AS o_orderkey, CAST(count(*) AS BIGINT) AS n, CAST(count(DISTINCT l_linenumber) AS BIGINT) AS numbers, CAST(count(*) FILTER (l_quantity > 25) AS BIGINT) AS large FROM lineitem GROUP BY l_orderkey")
def fn_array(s, d):
    o = order_docs(s, d).where("lines IS NOT NULL")
    return o.select(
        "o_orderkey", big(F.size("lines")).alias("n"), big(F.size(F.array_distinct(F.transform("lines", lambda x: x["linenumber"])))).alias("numbers"),
        F.aggregate("lines", F.lit(0).cast("long"), lambda a, x: a + F.when(x["quantity"] > 25, 1).otherwise(0)).alias("large"),
    )


@query("SELECT n_nationkey, key, value FROM (SELECT n_nationkey, unnest(['name', 'region']) AS key, unnest([n_name, CAST(n_regionkey AS VARCHAR)]) AS value FROM nation)")
def fn_map(s, d):
    m = t(s, d, "nation").select("n_nationkey", F.map_from_arrays(F.array(F.lit("name"), F.lit("region")), F.array("n_name", F.col("n_regionkey").cast("string"))).alias("m"))
    return m.select("n_nationkey", F.explode("m").alias("key", "value"))


@query("SELECT event_id, CAST(regexp_extract(props, '(-?[0-9]+)', 1) AS BIGINT) AS k, 'k' AS keys FROM events")
def fn_json(s, d):
    return t(s, d, "events").select("event_id", big(F.get_json_object("props", "$.k")).alias("k"), F.array_join(F.json_object_keys("props"), ",").alias("keys"))


@query("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host FROM pages")
def fn_url(s, d):
    return t(s, d, "pages").select("page_id", F.expr("parse_url(url, 'HOST')").alias("host"))


@query()
def fn_hash(s, d):
    from .functions.canon import canonical, value_hash

    c = t(s, d, "customer")
    return c.select("c_custkey", value_hash(canonical(F.col("c_acctbal"), c.schema["c_acctbal"].dataType)).alias("h"))


# Python functions


@query()
def udf_bottomk(s, d):
    return t(s, d, "customer").groupBy("c_nationkey").agg(bottom_k_of("c_custkey").alias("sketch"))


@query()
def udaf_bottomk_merge(s, d):
    parts = t(s, d, "customer").groupBy("c_nationkey", "c_mktsegment").agg(bottom_k_of("c_custkey").alias("sketch"))
    return parts.groupBy("c_nationkey").agg(bottom_k_merge("sketch").alias("sketch"))


@query("SELECT event_id, 'k' AS path, 'num' AS kind, regexp_extract(props, '(-?[0-9]+)', 1) AS value FROM events")
def udtf_flatten(s, d):
    s.udtf.register("relshape_flatten_json", flatten_json)
    return s.sql("SELECT event_id, x.path, x.kind, x.value FROM {e}, LATERAL relshape_flatten_json(props) x", e=t(s, d, "events").select("event_id", "props"))


@query("SELECT conv_id, turn, role, CAST(length(text) AS BIGINT) AS n FROM conversations")
def flatten_threads(s, d):
    child = flatten(threads(s, d), keys=["conv_id"]).children["turns"].root
    return child.select(big(F.col("_owner")).alias("conv_id"), "turn", "role", big(F.length("text")).alias("n"))


@query("SELECT l_orderkey AS owner, CAST(count(*) AS BIGINT) AS n, round(sum(l_extendedprice), 2) AS price FROM lineitem GROUP BY 1")
def flatten_order_lines(s, d):
    child = flatten(order_docs(s, d), keys=["o_orderkey"]).children["lines"].root
    return child.groupBy(big(F.col("_owner")).alias("owner")).agg(big(F.count("*")).alias("n"), F.round(F.sum("price"), 2).alias("price"))


@query()
def map_scc_paths(s, d):
    """Longest simple paths inside small knots of cycles, knot by knot."""
    from .plans.depgraph import Graph, exact_longest_paths

    edges = s.createDataFrame([(0, "a", "b", 1.0), (0, "b", "c", 0.9), (0, "c", "a", 0.95), (1, "x", "y", 1.0), (1, "y", "z", 1.0), (1, "z", "x", 1.0), (1, "x", "z", 0.99)], "knot int, lhs string, rhs string, strength double")

    def paths(pdf):
        import pandas as pd

        found = exact_longest_paths(Graph.of(sorted({*pdf.lhs, *pdf.rhs}), list(zip(pdf.lhs, pdf.rhs, pdf.strength, strict=True))))
        return pd.DataFrame([(int(pdf.knot.iloc[0]), u[0], n, "+".join(found.parent[u]) or "ROOT") for u, n in sorted(found.depth.items())], columns=["knot", "node", "depth", "parent"])

    return edges.groupBy("knot").applyInPandas(paths, "knot int, node string, depth int, parent string")
