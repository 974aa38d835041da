"""Workloads on the given tables: flat and nested record sets with repeated entities, and what an analyst expects in them.

The flat forms are SQL that Spark and DuckDB both run (``{idiv}`` is integer division), so that oracles start from the same rows.
Roles are chosen by a hash of the key: a plain modulus would make real dependencies between roles.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
IDIV = {"spark": "div", "duckdb": "//"}


def role(key: str, multiplier: int, n: str) -> str:
    """SQL of a pseudo-random choice of 0 to n - 1 by an integer key."""
    return f"((((({key}) % 1000003) * {multiplier} + 12345) % 2147483647) {{idiv}} 1024) % ({n})"


SHIPMENTS = f"""
SELECT l_orderkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate,
       o_orderdate, o_totalprice, o_orderstatus, o_orderpriority,
       c_custkey, c_name, c_acctbal, c_mktsegment,
       cn.n_nationkey AS cn_key, cn.n_name AS cn_name, cr.r_regionkey AS cr_key, cr.r_name AS cr_name,
       s_suppkey, s_name, s_acctbal,
       sn.n_nationkey AS sn_key, sn.n_name AS sn_name, sr.r_regionkey AS sr_key, sr.r_name AS sr_name,
       p_partkey, p_name, p_brand, p_type, p_size, p_retailprice,
       CASE WHEN {role("l_orderkey", 1103515245, "20")} = 0 THEN CAST(1.0 AS DOUBLE) END AS cancelled,
       CASE WHEN {role("l_orderkey", 1103515245, "20")} = 0 THEN
            CASE (7 * l_orderkey + l_linenumber) % 3 WHEN 0 THEN 'A' WHEN 1 THEN 'B' ELSE 'C' END END AS cancel_code,
       CASE WHEN (69069 * l_orderkey + 31 * l_linenumber) % 500 = 0 THEN 'Y' ELSE 'N' END AS hold
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey
JOIN supplier ON l_suppkey = s_suppkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey
JOIN part ON l_partkey = p_partkey
"""

REPOSTS = f"""
WITH e AS (
  SELECT event_id, ts, event_type, value, CAST(regexp_extract(props, '(-?[0-9]+)', 1) AS BIGINT) AS k,
         c_custkey AS u_id, c_name AS u_name, c_acctbal AS u_bal, c_mktsegment AS u_seg,
         n_nationkey AS pl_id, n_name AS pl_name, r_name AS pl_region
  FROM events JOIN customer ON user_id = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
users AS (SELECT count(DISTINCT user_id) AS n FROM events),
x AS (
  SELECT a.*, b.event_id AS o_event_id, b.ts AS o_ts, b.event_type AS o_event_type, b.value AS o_value, b.k AS o_k,
         b.u_id AS o_u_id, b.u_name AS o_u_name, b.u_bal AS o_u_bal, b.u_seg AS o_u_seg,
         b.pl_id AS o_pl_id, b.pl_name AS o_pl_name, b.pl_region AS o_pl_region,
         CASE WHEN b.event_id % 5 <> 0 THEN {role("b.event_id", 48271, "users.n")} END AS re_key
  FROM e a CROSS JOIN users
  LEFT JOIN e b ON b.event_id = CASE WHEN a.event_id % 10 = 0 AND a.event_id >= 100 THEN (a.event_id {{idiv}} 50) * 3 END)
SELECT event_id, ts, event_type, value, k, u_id, u_name, u_bal, u_seg, pl_id, pl_name, pl_region,
       o_event_id, o_ts, o_event_type, o_value, o_k, o_u_id, o_u_name, o_u_bal, o_u_seg, o_pl_id, o_pl_name, o_pl_region,
       r.c_custkey AS o_re_id, r.c_name AS o_re_name, r.c_mktsegment AS o_re_seg
FROM x LEFT JOIN customer r ON x.re_key = r.c_custkey
"""


def _person(prefix: str, alias: str) -> str:
    return (
        f"{alias}.c_custkey AS {prefix}_id, {alias}.c_name AS {prefix}_name, {alias}.c_acctbal AS {prefix}_bal, {alias}.c_mktsegment AS {prefix}_seg, "
        f"{alias}.n_nationkey AS {prefix}_nkey, {alias}.n_name AS {prefix}_nname, {alias}.n_regionkey AS {prefix}_rkey"
    )


REVIEWS = f"""
WITH cust AS (SELECT * FROM customer JOIN nation ON c_nationkey = n_nationkey),
n AS (SELECT (SELECT count(*) FROM customer) AS c, (SELECT count(*) FROM supplier) AS s, (SELECT count(*) FROM part) AS p),
k AS (
  SELECT o_orderkey, o_orderdate, o_totalprice, o_orderstatus, o_orderpriority, o_custkey,
         {role("o_orderkey", 1103515245, "n.c")} AS rvw, CASE WHEN o_orderkey % 5 = 0 THEN {role("o_orderkey", 69069, "n.c")} END AS asg,
         {role("o_orderkey", 16807, "n.s")} AS hs, {role("o_orderkey", 630360016, "n.s")} AS bs,
         CASE WHEN o_orderkey % 3 = 0 THEN {role("o_orderkey", 39373, "n.p {idiv} 10")} END AS pr,
         row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS buyer_orders_so_far
  FROM orders CROSS JOIN n)
SELECT o_orderkey, o_orderdate, o_totalprice, o_orderstatus, o_orderpriority,
       {_person("buyer", "b")}, {_person("payer", "b")}, {_person("rvw", "r")}, {_person("asg", "a")},
       h.s_suppkey AS hs_id, h.s_name AS hs_name, h.s_acctbal AS hs_bal, h.s_nationkey AS hs_nkey,
       t.s_suppkey AS bs_id, t.s_name AS bs_name, t.s_acctbal AS bs_bal, t.s_nationkey AS bs_nkey,
       p_partkey AS pr_id, p_name AS pr_name, p_brand AS pr_brand, p_type AS pr_type, p_size AS pr_size,
       CAST(buyer_orders_so_far AS BIGINT) AS buyer_orders_so_far
FROM k JOIN cust b ON o_custkey = b.c_custkey JOIN cust r ON rvw = r.c_custkey LEFT JOIN cust a ON asg = a.c_custkey
JOIN supplier h ON hs = h.s_suppkey JOIN supplier t ON bs = t.s_suppkey LEFT JOIN part ON pr = p_partkey
"""

PROFILES = f"""
SELECT event_id, ts, event_type, c_custkey AS u_id, c_name AS u_name, c_mktsegment AS u_seg,
       pv AS profile_version, pv % 97 AS v_colour, (pv * 7) % 89 AS v_image, concat('font', CAST(pv % 53 AS VARCHAR(12))) AS v_font
FROM (SELECT *, {role("user_id * 64 + event_id % 4", 16807, "40000")} AS pv FROM events) v JOIN customer ON user_id = c_custkey
"""

DOCS_LABELS = """
SELECT d.doc_id, d.lang, d.source, d.n_chars, l.quality, l.toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id
"""

#: Flags that a few records in ten thousand hold: nearly every attribute with many values seems to determine them until their common value is discounted.
FLAGS = {"recalled": (69069, 10007), "disputed": (16807, 9973), "escorted": (48271, 9949), "weighed": (39373, 10037), "sealed": (30903, 9967), "rerouted": (26417, 10009)}
FLAGGED = (
    """
SELECT l_orderkey, l_linenumber, l_extendedprice, l_shipmode_day, o_totalprice, o_orderstatus, c_custkey, c_name, c_mktsegment, p_partkey, p_name, p_brand,
       """
    + ", ".join(f"CASE WHEN ({m} * l_orderkey + 31 * l_linenumber + {i}) % {n} = 0 THEN 'Y' ELSE 'N' END AS {f}" for i, (f, (m, n)) in enumerate(FLAGS.items()))
    + """
FROM (SELECT *, l_orderkey % 28 AS l_shipmode_day FROM lineitem) li JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey
"""
)

FLAT_SQL = {"flagged": FLAGGED, "shipments": SHIPMENTS, "reposts": REPOSTS, "reviews": REVIEWS, "profiles": PROFILES, "docs_labels": DOCS_LABELS}


def sql_for(name: str, dialect: str) -> str:
    return FLAT_SQL[name].replace("{idiv}", IDIV[dialect]).strip()


def tables(spark: SparkSession, sf_dir: str, names=TABLES) -> dict[str, DataFrame]:
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in names}


def on_tables(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """A query over the given tables; they are bound to this query only, no view is left behind."""
    import re

    used = [t for t in TABLES if re.search(rf"\b{t}\b(?!\s*\.)", sql)]
    bound = re.sub(r"\b(FROM|JOIN)\s+(" + "|".join(used) + r")\b", lambda m: f"{m[1]} {{{m[2]}}} {m[2]}" if not re.match(r"\s+(?!ON|JOIN|LEFT|CROSS|WHERE|GROUP|ORDER|UNION|WINDOW|HAVING|LIMIT|INNER|FULL|AS)[a-z]\w*\b", sql[m.end() :]) else f"{m[1]} {{{m[2]}}}", sql)
    return spark.sql(bound, **tables(spark, sf_dir, used))


def flat(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The flat form of a workload."""
    return on_tables(spark, sf_dir, sql_for(name, "spark"))


def _struct(df_prefix: str, fields: dict[str, str | Column]) -> Column:
    return F.struct(*[(F.col(df_prefix + c) if isinstance(c, str) else c).alias(n) for n, c in fields.items()])


def nested_reposts(spark: SparkSession, sf_dir: str, f: DataFrame | None = None) -> DataFrame:
    """The nested form of ``reposts`` (of ``f``, if its flat form is written): event, its user and place, and the original with its own."""
    f = flat(spark, sf_dir, "reposts") if f is None else f

    def user(p: str) -> Column:
        return F.struct(
            F.col(p + "u_id").alias("id"), F.col(p + "u_name").alias("name"), F.col(p + "u_bal").alias("bal"), F.col(p + "u_seg").alias("seg"),
            F.struct(F.col(p + "pl_id").alias("id"), F.col(p + "pl_name").alias("name"), F.col(p + "pl_region").alias("region")).alias("place"),
        )

    def event(p: str) -> list[Column]:
        return [F.col(p + c).alias(c) for c in ("event_id", "ts", "event_type", "value", "k")] + [user(p).alias("user")]

    reply = F.struct(F.col("o_re_id").alias("id"), F.col("o_re_name").alias("name"), F.col("o_re_seg").alias("seg"))
    original = F.when(F.col("o_event_id").isNotNull(), F.struct(*event("o_"), F.when(F.col("o_re_id").isNotNull(), reply).alias("reply_to")))
    return f.select(*event(""), original.alias("original"))


def nested_reviews(spark: SparkSession, sf_dir: str, f: DataFrame | None = None) -> DataFrame:
    """The nested form of ``reviews`` (of ``f``, if its flat form is written): an order with people, suppliers and a milestone."""
    f = flat(spark, sf_dir, "reviews") if f is None else f

    def person(p: str) -> Column:
        nation = F.struct(F.col(p + "_nkey").alias("nkey"), F.col(p + "_nname").alias("nname"), F.col(p + "_rkey").alias("rkey"))
        return F.when(F.col(p + "_id").isNotNull(), F.struct(F.col(p + "_id").alias("id"), F.col(p + "_name").alias("name"), F.col(p + "_bal").alias("bal"), F.col(p + "_seg").alias("seg"), nation.alias("nation")))

    def supplier(p: str) -> Column:
        return F.struct(*[F.col(f"{p}_{c}").alias(c) for c in ("id", "name", "bal", "nkey")])

    own = [c for c in f.columns if c.startswith("o_")]
    milestone = F.when(F.col("pr_id").isNotNull(), F.struct(*[F.col(f"pr_{c}").alias(c) for c in ("id", "name", "brand", "type", "size")]))
    # Keys as an interface would give them: both suppliers' objects are called alike inside their side.
    return f.select(*own, *[person(p).alias(p) for p in ("buyer", "payer", "rvw", "asg")], F.struct(supplier("hs").alias("supplier")).alias("head"), F.struct(supplier("bs").alias("supplier")).alias("base"), milestone.alias("milestone"), "buyer_orders_so_far")


def order_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with an array of their lines, each with part and supplier."""
    t = tables(spark, sf_dir, ["orders", "lineitem", "customer", "part", "supplier"])
    line = F.struct(
        F.col("l_linenumber").alias("linenumber"), F.col("l_quantity").alias("quantity"), F.col("l_extendedprice").alias("price"),
        F.struct(F.col("p_partkey").alias("id"), F.col("p_name").alias("name")).alias("part"), F.struct(F.col("s_suppkey").alias("id"), F.col("s_name").alias("name")).alias("supplier"),
    )
    lines = (
        t["lineitem"].join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey"))
        .groupBy("l_orderkey").agg(F.array_sort(F.collect_list(line)).alias("lines"))
    )
    customer = F.struct(F.col("c_custkey").alias("id"), F.col("c_name").alias("name"))
    return (
        t["orders"].join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
        .select("o_orderkey", "o_orderdate", customer.alias("customer"), "lines")
    )


def threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as threads with an array of turns."""
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    return rows.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))


JOURNAL_COLUMNS = "subId long, title string, authEmail string, authName string, authIName string, authINum long, revEmail string, revName string, revIName string, revINum long"
#: The worked example's rows, with invented addresses.
JOURNAL = [
    (1576, "Perils of DB", "snow@epfl.example", "J. Snow", "EPFL", 1, "duck@cam.example", "D. Duck", "Cambridge", 14),
    (1680, "Broken DB", "snow@epfl.example", "J. Snow", "EPFL", 1, "dame@harvard.example", "N. Dame", "Harvard", 55),
    (1559, "Wins of DB", "duck@cam.example", "D. Duck", "Cambridge", 14, "snow@epfl.example", "J. Snow", "EPFL", 1),
]


def journal(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(JOURNAL, JOURNAL_COLUMNS)


def journal_rows(n: int = 500, people: int = 60, places: int = 12, seed: int = 3) -> list[tuple]:
    """A larger journal: anyone may write or review."""
    import random

    rng = random.Random(seed)
    who = [(f"p{i}@x.example", f"Name {i % (people - 7)}", i % places) for i in range(people)]
    rows = []
    for i in range(n):
        a, r = rng.choice(who), rng.choice(who)
        rows.append((1000 + i, f"Title {i}", a[0], a[1], f"Institute {a[2]}", 10 * a[2], r[0], r[1], f"Institute {r[2]}", 10 * r[2]))
    return rows


#: What an analyst expects: pairs of entities, each named by the attributes that identify it, and the pairs that would also make sense.
GOLD = {
    "shipments": {"expected": [("cn_key", "sn_key")], "meaningful": [("cr_key", "sr_key")]},
    "reposts": {
        "expected": [("event_id", "o_event_id"), ("u_id", "o_u_id"), ("pl_id", "o_pl_id")],
        "meaningful": [("u_id", "o_re_id"), ("o_u_id", "o_re_id"), ("pl_region", "o_pl_region")],
    },
    "reviews": {
        "expected": [("buyer_id", "rvw_id"), ("buyer_id", "asg_id"), ("rvw_id", "asg_id"), ("hs_id", "bs_id")],
        "meaningful": [("buyer_nkey", "rvw_nkey"), ("buyer_nkey", "asg_nkey"), ("rvw_nkey", "asg_nkey"), ("buyer_rkey", "rvw_rkey"), ("buyer_rkey", "asg_rkey"), ("rvw_rkey", "asg_rkey")],
    },
}


#: Prefixes of the roles that attributes belong to, longest first, and what else belongs to a role; twins are one role played twice.
ROLES = {
    "shipments": (("cn_", "cr_", "sn_", "sr_", "l_", "o_", "c_", "s_", "p_"), {"l_orderkey": "o_", "cancelled": "l_", "cancel_code": "l_", "hold": "l_"}),
    "reposts": (("o_re_", "o_u_", "o_pl_", "o_", "u_", "pl_"), {}),
    "reviews": (("buyer_", "payer_", "rvw_", "asg_", "hs_", "bs_", "pr_", "o_"), {"buyer_orders_so_far": "o_"}),
}
TWINS = {"payer_": "buyer_"}


def role_of(workload: str, attribute: str) -> str:
    """The role that an analyst sees an attribute in."""
    prefixes, own = ROLES[workload]
    found = own.get(attribute) or next((p for p in prefixes if attribute.startswith(p)), "")
    return TWINS.get(found, found)


def equivalent(workload: str, a: str, b: str) -> bool:
    """Whether two attributes mean the same property (of two roles), by the analyst's naming."""

    def core(x: str) -> str:
        if workload == "shipments":
            return x[1:] if x[:3] in ("cn_", "sn_", "cr_", "sr_") else x
        if workload == "reposts":
            x = x[2:] if x.startswith("o_") else x
            return "u_" + x[3:] if x.startswith("re_") else x
        for p in ("buyer_", "payer_", "rvw_", "asg_", "hs_", "bs_"):
            if x.startswith(p) and x != "buyer_orders_so_far":
                side = "person" if p in ("buyer_", "payer_", "rvw_", "asg_") else "supplier"
                return f"{side}.{x[len(p):]}"
        return x

    return core(a) == core(b)
