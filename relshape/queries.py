"""Queries of the methods: mining, matching, schemas, baselines, measures, and the five scans over four encodings."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import engine, measures, oracle, workloads
from .baselines import inlining, structural, ternary
from .engine import Synthesis, synthesize, synthesize_all
from .operators import sampling, softfd
from .operators.clusters import domain_clusters
from .operators.matching import Match, attr_matrix, attribute_matches_table, join_sizes, match_attributes, matches_table
from .operators.profile import encoded, group_cardinality, profile_attributes
from .plans.attrtree import build_tree, materialize_tree
from .plans.views import entity_view, record_view
from .session import settle, small_methods, spread
from .sources.flatten import flatten

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
NAMES = ("shipments", "reposts", "reviews")
ALPHA = 0.99


def add(name: str, f: Query, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql


# What several queries of one session share: the written flat tables, their synthesis and their loaded relations.
_shared: dict[tuple, object] = {}


def _once(spark: SparkSession, *key, make):
    key = (spark.sparkContext.applicationId, *key)
    if key not in _shared:
        _shared[key] = make()
    return _shared[key]


def flat(spark: SparkSession, d: str, name: str) -> DataFrame:
    small_methods(spark)
    return _once(spark, d, name, "flat", make=lambda: spread(settle(workloads.flat(spark, d, name), f"flat-{name}"), f"flat-{name}"))


def dependencies(spark: SparkSession, d: str, name: str) -> engine.Dependencies:
    """The first phase: what asks for the tree alone waits for nothing else."""
    return _once(spark, d, name, "dependencies", make=lambda: engine.find_dependencies(flat(spark, d, name), ALPHA))


def matches(spark: SparkSession, d: str, name: str) -> list[Match]:
    return _once(spark, d, name, "matches", make=lambda: engine.find_matches(dependencies(spark, d, name), ALPHA))


def synthesis(spark: SparkSession, d: str, name: str, **options) -> Synthesis:
    """All phases; ``options`` are those of the third, so the first two are shared."""

    def make():
        y, found = dependencies(spark, d, name), matches(spark, d, name)
        return Synthesis(y.flat, y.profile, y.edges, y.tree, found, engine.design(y, found, **options))

    return _once(spark, d, name, "synthesis", tuple(sorted(options.items())), make=make)


def relations(spark: SparkSession, d: str, name: str) -> dict[str, DataFrame]:
    return _once(spark, d, name, "relations", make=lambda: {n: settle(df, f"relation-{name}") for n, df in synthesis(spark, d, name).load().items()})


def nested(spark: SparkSession, d: str, name: str) -> DataFrame:
    if name == "shipments":
        return flat(spark, d, name)
    return {"reposts": workloads.nested_reposts, "reviews": workloads.nested_reviews}[name](spark, d, flat(spark, d, name))


# Input and phase 1


def _flatten_shipments(s, d):
    return workloads.flat(s, d, "shipments").select("l_orderkey", "l_linenumber", "cn_name", "sn_name", "p_name", "cancelled", "cancel_code", "hold")


add("flatten_shipments", _flatten_shipments, f"SELECT l_orderkey, l_linenumber, cn_name, sn_name, p_name, cancelled, cancel_code, hold FROM ({workloads.sql_for('shipments', 'duckdb')})")
add("flatten_reposts", lambda s, d: flatten(workloads.nested_reposts(s, d)).root.select("event_id", "user_place_region", "original_event_id", "original_reply_to_name").withColumnsRenamed({"user_place_region": "pl_region", "original_event_id": "o_event_id", "original_reply_to_name": "o_re_name"}), f"SELECT event_id, pl_region, o_event_id, o_re_name FROM ({workloads.sql_for('reposts', 'duckdb')})")


def _profile(name):
    def run(s, d):
        return profile_attributes(flat(s, d, name)).select("attr", "records", "non_null", "distinct_values", "mode_count")

    return run


for _n in NAMES:
    add(f"profile_{_n}", _profile(_n), oracle.profile_sql(_n))


def _soft_fds(name, **options):
    def run(s, d):
        _, edges = softfd.mine(flat(s, d, name), ALPHA, **options)
        rows = [(e.lhs, e.rhs, e.uniq, e.pairs, e.m, round(e.discounted, 6)) for e in softfd.accepted(edges, ALPHA)]
        return s.createDataFrame(rows, "lhs string, rhs string, uniq long, pairs long, m long, strength double")

    return run


for _n in NAMES:
    add(f"soft_fds_{_n}", _soft_fds(_n), oracle.soft_fds_sql(_n))
add("soft_fds_prefiltered", _soft_fds("shipments", prefilter="hll"), oracle.soft_fds_sql("shipments"))

def _strength(formula):
    def run(s, d):
        _, edges = softfd.mine(flat(s, d, "shipments"), ALPHA, prune=False)
        rows = [(e.lhs, e.rhs, e.uniq, e.pairs, e.m, None if e.strength(formula) is None else round(e.strength(formula), 6)) for e in edges]
        return s.createDataFrame(rows, "lhs string, rhs string, uniq long, pairs long, m long, strength double")

    return run


for _f in ("plain", "discounted"):
    add(f"strength_{_f}_shipments", _strength(_f), oracle.strength_sql("shipments", None, _f))


def _fd_counts(s, d):
    rows = []
    for n in NAMES:
        _, edges = softfd.mine(flat(s, d, n), ALPHA)
        rows.append((n, len(softfd.accepted(edges, ALPHA, "plain")), len(softfd.accepted(edges, ALPHA))))
    return s.createDataFrame(rows, "workload string, plain long, discounted long")


add("fd_count_report", _fd_counts, oracle.fd_count_sql(list(NAMES)))


def _report(fields, row):
    def run(s, d):
        return s.createDataFrame([(n, *row(s, d, n)) for n in NAMES], "workload string, " + fields)

    return run


def _skew(s, d, n):
    y = dependencies(s, d, n)
    c = measures.fd_counts(y.edges, y.profile)
    return float(c["excluded_share"]), float(c["excluded_skew"])


add("excluded_skew_report", _report("excluded_share double, excluded_skew double", _skew), oracle.excluded_sql(list(NAMES)))


def _flagged(s, d):
    profile, edges = softfd.mine(flat(s, d, "flagged"), ALPHA)
    c = measures.fd_counts(edges, profile)
    return s.createDataFrame([("flagged", float(c["excluded_share"]), float(c["excluded_skew"]))], "workload string, excluded_share double, excluded_skew double")


add("excluded_skew_flagged", _flagged, oracle.excluded_sql(["flagged"]))
# Tables of texts with their labels: sparse labels that are no measure of the input.
add("soft_fds_texts", _soft_fds("docs_labels"), oracle.soft_fds_sql("docs_labels"))
add("profile_texts", _profile("docs_labels"), oracle.profile_sql("docs_labels"))


def _text_schema(s, d):
    """All phases over texts and labels: nothing but the record itself is an entity, and it is rebuilt whole."""
    f = flat(s, d, "docs_labels")
    y = synthesize(f, ALPHA)
    back = y.rebuild(y.load()).select(*f.columns)
    lost = f.distinct().exceptAll(back).agg(F.count("*").cast("long").alias("lost"))
    return lost.select(F.lit(f.columns[0]).alias("first_column"), "lost")


add("synthesize_texts", _text_schema, "SELECT 'doc_id' AS first_column, CAST(0 AS BIGINT) AS lost")
add("hard_fd_counts", _report("hard long", lambda s, d, n: (len([e for e in dependencies(s, d, n).edges if e.pairs and e.uniq == e.pairs and e.density_l >= e.density_r]),)), oracle.hard_sql(list(NAMES)))


def _alpha_sweep(s, d):
    rows = []
    for a in ALPHAS:
        profile, edges = softfd.mine(flat(s, d, "reposts"), a)
        tree = build_tree([p.name for p in profile], edges, a)
        rows.append((a, len(softfd.accepted(edges, a)), len(tree.groups), tree.height()))
    return s.createDataFrame(rows, "alpha double, dependencies int, groups int, height int")


add("alpha_sweep", _alpha_sweep)
ALPHAS = [0.9, 0.95, 0.99, 0.999]


def _alpha_counts(s, d):
    rows = [(a, len(softfd.accepted(softfd.mine(flat(s, d, "reposts"), a)[1], a))) for a in ALPHAS]
    return s.createDataFrame(rows, "alpha double, dependencies long")


add("alpha_dependencies", _alpha_counts, oracle.alpha_sql("reposts", ALPHAS))


def _tree(name, **options):
    def run(s, d):
        y = dependencies(s, d, name)
        return build_tree([p.name for p in y.profile], y.edges, ALPHA, **options).table(s)

    return run


for _n in NAMES:
    add(f"attribute_tree_{_n}", _tree(_n))
add("attribute_tree_strongest", _tree("reposts", heuristic="strongest"))
add("attribute_tree_exact_cycles", _tree("reposts", cycles="exact"))
add("attribute_tree_plain_formula", _tree("shipments", formula="plain"))


def _versions(s, d):
    profile, edges = softfd.mine(workloads.flat(s, d, "profiles"), ALPHA)
    return build_tree([p.name for p in profile], edges, ALPHA).table(s)


add("attribute_tree_versions", _versions)


def _materialized(s, d):
    parts = materialize_tree(flat(s, d, "reposts"), dependencies(s, d, "reposts").tree)
    rows = None
    for n, df in parts.items():
        one = df.agg(F.count("*").cast("long").alias("n")).select(F.lit(n).alias("parent"), "n")
        rows = one if rows is None else rows.unionAll(one)
    return rows


add("materialized_groups", _materialized)


def _transitive(s, d):
    _, every = softfd.mine(flat(s, d, "reposts"), ALPHA)
    profile, fewer = softfd.mine(flat(s, d, "reposts"), ALPHA, enumeration="transitive")
    names = [p.name for p in profile]
    same = build_tree(names, every, ALPHA).parent == build_tree(names, fewer, ALPHA).parent
    return s.createDataFrame([(len(softfd.accepted(every, ALPHA)), len(softfd.accepted(fewer, ALPHA)), sum(e.inferred for e in fewer), same)], "all_edges int, found int, inferred int, same_tree boolean")


add("transitive_enumeration", _transitive)


def _sample_curve(s, d):
    f = flat(s, d, "reviews")
    _, every = softfd.mine(f, ALPHA)
    truth = {(e.lhs, e.rhs) for e in softfd.accepted(every, ALPHA)}
    rows = []
    for share in (0.1, 0.5):
        for kind, sample in (("values", sampling.ValueSample(share, key="buyer_id")), ("rows", sampling.RowSample(share))):
            _, edges = softfd.mine(f, ALPHA, sample=sample)
            a = sampling.agreement({(e.lhs, e.rhs) for e in softfd.accepted(edges, ALPHA)}, truth)
            rows.append((kind, share, a["edges"], a["precision"], a["recall"]))
    return s.createDataFrame(rows, "sample string, share double, edges int, precision double, recall double")


add("sample_curve", _sample_curve)
add("multi_attribute_fds", lambda s, d: softfd.mine_pairs(flat(s, d, "profiles").select("u_id", "event_type", "profile_version", "v_colour"), ALPHA))


def _top(s, d):
    rows = softfd.strength_table(flat(s, d, "reposts"), prune=False).where("strength < 1").orderBy(F.desc("strength"), "lhs", "rhs").limit(10)
    return rows.select("lhs", "rhs", "uniq", "pairs", "m", F.round("strength", 6).alias("strength"))


add("topk_fds", _top, oracle.top_sql("reposts", 10))

# Phase 2

_CN, _SN = ["cn_key", "cn_name", "cr_key", "cr_name"], ["sn_key", "sn_name", "sr_key", "sr_name"]
_U, _OU = ["u_id", "u_name", "u_bal", "u_seg", "pl_id", "pl_name", "pl_region"], ["o_u_id", "o_u_name", "o_u_bal", "o_u_seg", "o_pl_id", "o_pl_name", "o_pl_region"]


def _matrix(name, p1, p2, one, two, method="counts"):
    def run(s, d):
        coded = encoded(flat(s, d, name))
        hits = attr_matrix(coded, [(p1, p2, frozenset(one), frozenset(two))], method)[0]
        n = join_sizes(coded, [(p1, p2)])[p1, p2]
        return s.createDataFrame([(a, b, h, n) for (a, b), h in sorted(hits.items())], "attribute_one string, attribute_two string, hits long, join_rows long")

    return run


def _match(name, p1, p2, one, two):
    def run(s, d):
        coded = encoded(flat(s, d, name))
        hits = attr_matrix(coded, [(p1, p2, frozenset(one), frozenset(two))])[0]
        m = match_attributes(hits, join_sizes(coded, [(p1, p2)])[p1, p2], ALPHA)
        return s.createDataFrame([(a, b, hits[a, b], 1) for a, bs in sorted(m.items()) for b in bs], "attribute_one string, attribute_two string, hits long, rank long")

    return run


_m_nation = oracle.matrix_sql("shipments", "cn_key", "sn_key", _CN, _SN)
_m_user = oracle.matrix_sql("reposts", "o_u_id", "u_id", _OU, _U)
add("attr_matrix_nation", _matrix("shipments", "cn_key", "sn_key", _CN, _SN), _m_nation)
add("attr_matrix_user", _matrix("reposts", "o_u_id", "u_id", _OU, _U), _m_user)
add("attr_matrix_by_join", _matrix("reposts", "o_event_id", "event_id", ["o_event_id", "o_k", "o_event_type"], ["event_id", "k", "event_type"], "join"), oracle.matrix_sql("reposts", "o_event_id", "event_id", ["o_event_id", "o_k", "o_event_type"], ["event_id", "k", "event_type"]))
add("match_nation", _match("shipments", "cn_key", "sn_key", _CN, _SN), oracle.best_sql(_m_nation))
add("match_user", _match("reposts", "o_u_id", "u_id", _OU, _U), oracle.best_sql(_m_user))


def _join_size(s, d):
    n = join_sizes(encoded(flat(s, d, "shipments")), [("cn_key", "sn_key"), ("cr_key", "sr_key")])
    return s.createDataFrame([(a, b, x) for (a, b), x in sorted(n.items())], "parent_one string, parent_two string, join_rows long")


def _join_size_sql():
    one = lambda a, b: f"SELECT '{a}' AS parent_one, '{b}' AS parent_two, CAST(sum(x.n * y.n) AS BIGINT) AS join_rows FROM (SELECT {a} AS v, count(*) AS n FROM f GROUP BY 1) x JOIN (SELECT {b} AS v, count(*) AS n FROM f GROUP BY 1) y ON x.v = y.v"
    return f"WITH f AS MATERIALIZED ({workloads.sql_for('shipments', 'duckdb')}) " + one("cn_key", "sn_key") + " UNION ALL " + one("cr_key", "sr_key")


add("parent_join_size", _join_size, _join_size_sql())
for _n in NAMES:
    add(f"entity_matches_{_n}", lambda s, d, n=_n: matches_table(flat(s, d, n), matches(s, d, n)))
    add(f"attribute_matches_{_n}", lambda s, d, n=_n: attribute_matches_table(flat(s, d, n), matches(s, d, n)))
add("entity_match_report", _report("gold long, found long, missing long, unexpected long, meaningful double", lambda s, d, n: tuple(measures.entity_match_report(n, matches(s, d, n)).values())))
add("attribute_match_report", _report("pairs long, correct long, incorrect long, missing long", lambda s, d, n: tuple(measures.attribute_match_report(n, matches(s, d, n), dependencies(s, d, n).tree).values())))
add("merge_report", _report("merged long, invalid long", lambda s, d, n: tuple(measures.merge_stats(dependencies(s, d, n).tree, n).values())))
add("tree_report", _report("groups long, height long, units long, merged long", lambda s, d, n: tuple(measures.tree_stats(dependencies(s, d, n).tree).values())))


def _clusters(s, d):
    found = domain_clusters(flat(s, d, "reposts"))
    return s.createDataFrame(sorted(found.items()), "attribute string, cluster int")


add("domain_clusters", _clusters)


def _overlap(s, d):
    c, p = s.read.parquet(f"{d}/customer.parquet"), s.read.parquet(f"{d}/supplier.parquet")
    a, b = c.select(F.col("c_nationkey").alias("k")).distinct(), p.select(F.col("s_nationkey").alias("k")).distinct()
    both = a.join(b, "k").agg(F.count("*").cast("long").alias("common"))
    return both.crossJoin(a.agg(F.count("*").cast("long").alias("left_only"))).select("common", (F.col("left_only") - F.col("common")).alias("left_only"))


add("domain_overlap", _overlap, "SELECT CAST(count(*) FILTER (k IN (SELECT s_nationkey FROM supplier)) AS BIGINT) AS common, CAST(count(*) FILTER (k NOT IN (SELECT s_nationkey FROM supplier)) AS BIGINT) AS left_only FROM (SELECT DISTINCT c_nationkey AS k FROM customer)")

# Phase 3

_W2 = workloads.sql_for("reposts", "duckdb")


def _cardinality(s, d):
    n = group_cardinality(encoded(flat(s, d, "reposts")), {"user": _U[:4], "place": _U[4:], "original user": _OU[:4]})
    return s.createDataFrame(sorted(n.items()), "name string, n long")


add("group_cardinality", _cardinality, f"WITH f AS ({_W2}) SELECT 'user' AS name, CAST(count(*) AS BIGINT) AS n FROM (SELECT DISTINCT u_id, u_name, u_bal, u_seg FROM f) UNION ALL SELECT 'place', CAST(count(*) AS BIGINT) FROM (SELECT DISTINCT pl_id, pl_name, pl_region FROM f) UNION ALL SELECT 'original user', CAST(count(*) AS BIGINT) FROM (SELECT DISTINCT o_u_id, o_u_name, o_u_bal, o_u_seg FROM f WHERE o_u_id IS NOT NULL)")
for _n in NAMES:
    add(f"schema_{_n}", lambda s, d, n=_n: synthesis(s, d, n).schema.mapping_table(s))
add("schema_column_store", lambda s, d: s.createDataFrame([(r.name, r.cause, r.cardinality or 0) for r in synthesis(s, d, "shipments", target="column").schema.relations.values()], "relation string, cause string, cardinality long"))
add("schema_components_grouping", lambda s, d: s.createDataFrame([(r.name, r.cause, r.cardinality or 0) for r in synthesis(s, d, "reposts", grouping="components").schema.relations.values()], "relation string, cause string, cardinality long"))
add("schema_report", _report("relations long, from_matches long, from_cardinality long, groups long, fewer double", lambda s, d, n: tuple(measures.schema_stats(synthesis(s, d, n).schema, dependencies(s, d, n).tree).values())))


def _cardinalities(s, d, n):
    return (float(min(measures.cardinality_ratios(synthesis(s, d, n).schema).values())),)


add("cardinality_report", _report("smallest double", _cardinalities))


def _counts(s, d):
    out = None
    for n, df in relations(s, d, "reposts").items():
        one = df.agg(F.count("*").cast("long").alias("n")).select(F.lit(n).alias("relation"), "n")
        out = one if out is None else out.unionAll(one)
    return out


_E = "event_id, ts, event_type, value, k, u_id, u_name, u_bal, u_seg, pl_id, pl_name, pl_region"
_OE = ", ".join(f"o_{c}" for c in _E.split(", "))
_RE = "o_re_id, o_re_name, o_re_seg"
_nulls = lambda n: ", ".join(["NULL"] * n)
add(
    "root_relation_counts",
    _counts,
    f"WITH f AS MATERIALIZED ({_W2}) SELECT 'root' AS relation, CAST(count(*) AS BIGINT) AS n FROM (SELECT DISTINCT * FROM f) "
    f"UNION ALL SELECT 'event_id', CAST(count(*) AS BIGINT) FROM (SELECT {_E}, {_OE}, {_RE}, {_nulls(3)} FROM f UNION SELECT {_OE}, {_nulls(15)}, {_RE} FROM f WHERE o_event_id IS NOT NULL) "
    "UNION ALL SELECT 'u_id', CAST(count(*) AS BIGINT) FROM (SELECT u_id, u_name, u_bal, u_seg, pl_id, pl_name, pl_region FROM f UNION SELECT o_u_id, o_u_name, o_u_bal, o_u_seg, o_pl_id, o_pl_name, o_pl_region FROM f WHERE o_u_id IS NOT NULL UNION SELECT o_re_id, o_re_name, NULL, o_re_seg, NULL, NULL, NULL FROM f WHERE o_re_id IS NOT NULL) "
    "UNION ALL SELECT 'pl_id', CAST(count(*) AS BIGINT) FROM (SELECT pl_id, pl_name, pl_region FROM f UNION SELECT o_pl_id, o_pl_name, o_pl_region FROM f WHERE o_pl_id IS NOT NULL)",
)
add("entity_place_dedup", lambda s, d: relations(s, d, "reposts")["pl_id"].select("pl_id", "pl_name", "pl_region"), f"WITH f AS ({_W2}) SELECT pl_id, pl_name, pl_region FROM f UNION SELECT o_pl_id, o_pl_name, o_pl_region FROM f WHERE o_pl_id IS NOT NULL")
add("entity_user_dedup", lambda s, d: entity_view(relations(s, d, "reposts"), "u_id", ["u_id", "u_name", "u_seg"]).distinct(), f"WITH f AS ({_W2}) SELECT u_id, u_name, u_seg FROM f UNION SELECT o_u_id, o_u_name, o_u_seg FROM f WHERE o_u_id IS NOT NULL UNION SELECT o_re_id, o_re_name, o_re_seg FROM f WHERE o_re_id IS NOT NULL")
add("entity_nation_dedup", lambda s, d: record_view(relations(s, d, "shipments"), synthesis(s, d, "shipments").schema, ["sn_key", "sn_name", "sr_name"]).distinct(), f"SELECT DISTINCT sn_key, sn_name, sr_name FROM ({workloads.sql_for('shipments', 'duckdb')})")


def _rebuilt(s, d):
    out = None
    for n in NAMES:
        f = flat(s, d, n)
        back = synthesis(s, d, n).rebuild(relations(s, d, n)).select(*f.columns)
        one = back.exceptAll(f.distinct()).withColumn("_side", F.lit(1)).unionByName(f.distinct().exceptAll(back).withColumn("_side", F.lit(2)))
        one = one.agg(F.count_if(F.col("_side") == 1).cast("long").alias("added"), F.count_if(F.col("_side") == 2).cast("long").alias("lost")).select(F.lit(n).alias("workload"), "added", "lost")
        out = one if out is None else out.unionAll(one)
    return out


add("reconstruct_check", _rebuilt, " UNION ALL ".join(f"SELECT '{n}' AS workload, CAST(0 AS BIGINT) AS added, CAST(0 AS BIGINT) AS lost" for n in NAMES))


def _all_levels(s, d):
    docs = flatten(workloads.order_docs(s, d), keys=["o_orderkey"])
    found = synthesize_all(docs)
    return s.createDataFrame([(level, r.name, r.cause, ", ".join(r.attributes)) for level, y in found.items() for r in y.schema.relations.values()], "level string, relation string, cause string, attributes string")


add("synthesize_all_levels", _all_levels)

# Baselines and sizes


def _ternary(kind):
    def run(s, d):
        f = flat(s, d, "shipments").drop("l_shipdate", "o_orderdate")
        return ternary.encode(f, "l_orderkey")[kind].groupBy("key").agg(F.count("*").cast("long").alias("n"))

    return run


for _k in ("bool", "text", "num"):
    add(f"ternary_{_k}", _ternary(_k), oracle.ternary_sql("shipments", _k))


def _inlined(s, d):
    n = nested(s, d, "reposts")
    out = None
    for name, df in inlining.load(n, inlining.shared(n.schema)).items():
        one = df.agg(F.count("*").cast("long").alias("n")).select(F.lit(name).alias("relation"), "n")
        out = one if out is None else out.unionAll(one)
    return out


add("inlining_relations", _inlined, f"WITH f AS ({_W2}) SELECT 'record' AS relation, CAST(count(*) AS BIGINT) AS n FROM f UNION ALL SELECT 'user', CAST(count(*) + count(o_event_id) AS BIGINT) FROM f UNION ALL SELECT 'place', CAST(count(*) + count(o_event_id) AS BIGINT) FROM f")
add("inlining_hybrid_relations", lambda s, d: s.createDataFrame([(n, k, len(r.columns)) for n in NAMES for k, r in inlining.hybrid(nested(s, d, n).schema, flat=n == "shipments").items()], "workload string, relation string, columns int"))
add("inlining_matches", lambda s, d: s.createDataFrame([(n, a, b) for n in NAMES for a, b in inlining.merged_roles(inlining.shared(nested(s, d, n).schema, flat=n == "shipments"))], "workload string, one string, two string"))


def _mirror(s, d):
    out = None
    for name, df in structural.mirror(nested(s, d, "reposts")).items():
        one = df.agg(F.count("*").cast("long").alias("n")).select(F.lit(name).alias("relation"), "n")
        out = one if out is None else out.unionAll(one)
    return out


add("structural_relations", _mirror, f"WITH f AS ({_W2}) " + " UNION ALL ".join(f"SELECT '{n}' AS relation, CAST(count({c}) AS BIGINT) AS n FROM f" for n, c in (("record", "event_id"), ("record.user", "u_id"), ("record.user.place", "pl_id"), ("record.original", "o_event_id"), ("record.original.user", "o_event_id"), ("record.original.user.place", "o_event_id"), ("record.original.reply_to", "o_re_id"))))


def _bytes(s, d):
    f = flat(s, d, "shipments").select("l_orderkey", "l_linenumber", "l_quantity", "l_returnflag", "cn_name", "cancel_code")
    return s.createDataFrame([("flat", int(measures.tuple_bytes(f)))], "encoding string, bytes long")


add("tuple_bytes_report", _bytes, f"SELECT 'flat' AS encoding, CAST(sum(22 + 8 + 4 + 8 + strlen(l_returnflag) + strlen(cn_name) + coalesce(strlen(cancel_code), 0)) AS BIGINT) AS bytes FROM ({workloads.sql_for('shipments', 'duckdb')})")
_DOC = {"shipments": "l_orderkey", "reposts": "event_id", "reviews": "o_orderkey"}


def sizes(s: SparkSession, d: str, n: str) -> dict[str, float]:
    """Input bytes over each encoding's bytes."""
    doc = nested(s, d, n)
    given = measures.json_bytes(doc) if n != "shipments" else measures.tuple_bytes(flat(s, d, n), header=0)
    inlined = inlining.load(doc, inlining.shared(doc.schema, flat=n == "shipments"))
    return {
        "synthesized": measures.dedup_ratio(given, relations(s, d, n)), "inlined": measures.dedup_ratio(given, inlined, "_doc"),
        "ternary": given / max(measures.ternary_bytes(ternary.encode(doc, _DOC[n])), 1), "flat": given / max(measures.tuple_bytes(flat(s, d, n)), 1),
    }


add("dedup_ratio_report", _report("synthesized double, inlined double, ternary double, flat double", lambda s, d, n: tuple(float(x) for x in sizes(s, d, n).values())))


def _parquet(s, d, n):
    """The same ratio by the bytes of Parquet files: of the input, the synthesized relations, and the flat table."""
    given = measures.parquet_bytes(nested(s, d, n))
    return given / max(sum(map(measures.parquet_bytes, relations(s, d, n).values())), 1), given / max(measures.parquet_bytes(flat(s, d, n)), 1)


add("parquet_ratio_report", _report("synthesized double, flat double", _parquet))


def _per_document(s, d, n):
    doc = nested(s, d, n)
    records = doc.count()
    return (
        float(measures.tuples_per_document(inlining.load(doc, inlining.shared(doc.schema, flat=n == "shipments")), records)),
        float(measures.tuples_per_document(ternary.encode(doc, _DOC[n]), records)),
        float(measures.tuples_per_document(relations(s, d, n), records)),
    )


add("tuples_per_document", _report("inlined double, ternary double, synthesized double", _per_document))

# Five scans over four encodings of the reposts

_TEXT = {"u_name": "user.name", "u_seg": "user.seg", "pl_region": "user.place.region", "pl_name": "user.place.name", "o_u_name": "original.user.name", "o_u_seg": "original.user.seg", "o_pl_region": "original.user.place.region", "o_re_name": "original.reply_to.name", "o_re_seg": "original.reply_to.seg"}
_NUM = {"value": "value", "u_id": "user.id", "pl_id": "user.place.id", "o_u_id": "original.user.id", "o_pl_id": "original.user.place.id", "o_re_id": "original.reply_to.id"}


def _ternary_rows(s, d):
    def make():
        n = workloads.nested_reposts(s, d)
        return {k: settle(df, f"ternary-{k}") for k, df in ternary.encode(n, "event_id").items()}

    return _once(s, d, "reposts", "ternary", make=make)


def _inlined_rows(s, d):
    def make():
        n = workloads.nested_reposts(s, d)
        return {k: settle(df, f"inlined-{k}") for k, df in inlining.load(n, inlining.shared(n.schema)).items()}

    return _once(s, d, "reposts", "inlined", make=make)


def records(s: SparkSession, d: str, encoding: str, columns: list[str]) -> DataFrame:
    """event_id and the given columns of each record, from one encoding."""
    if encoding == "flat":
        return flat(s, d, "reposts").select("event_id", *columns)
    if encoding == "synthesized":
        return record_view(relations(s, d, "reposts"), synthesis(s, d, "reposts").schema, ["event_id", *columns])
    if encoding == "ternary":
        rows = _ternary_rows(s, d)
        text, num = {c: p for c, p in _TEXT.items() if c in columns}, {c: p for c, p in _NUM.items() if c in columns}
        out = rows["num"].where(F.col("key") == "event_id").select(F.col("doc").alias("event_id"))
        for part, keys in (("text", text), ("num", num)):
            if keys:
                wide = rows[part].where(F.col("key").isin(*keys.values())).groupBy("doc").pivot("key", list(keys.values())).agg(F.first("value"))
                out = out.join(wide.select(F.col("doc").alias("event_id"), *[F.col(f"`{p}`").alias(c) for c, p in keys.items()]), "event_id", "left")
        return out.select("event_id", *[F.col(c).cast("long").alias(c) if c in _NUM and c != "value" else F.col(c) for c in columns])
    rows = _inlined_rows(s, d)
    top = rows["record"]
    out = top.select("_doc", "event_id", *[c for c in columns if c in ("value",)], *[F.col({"o_re_name": "original_reply_to_name", "o_re_id": "original_reply_to_id", "o_re_seg": "original_reply_to_seg"}[c]).alias(c) for c in columns if c.startswith("o_re_")])
    for place, prefix in (("user", "u_"), ("original.user", "o_u_")):
        mine = [c for c in columns if c.startswith(prefix)]
        if mine:
            out = out.join(rows["user"].where(F.col("_place") == place).select("_doc", *[F.col(c.removeprefix(prefix)).alias(c) for c in mine]), "_doc", "left")
    for place, prefix in (("user.place", "pl_"), ("original.user.place", "o_pl_")):
        mine = [c for c in columns if c.startswith(prefix)]
        if mine:
            out = out.join(rows["place"].where(F.col("_place") == place).select("_doc", *[F.col(c.removeprefix(prefix)).alias(c) for c in mine]), "_doc", "left")
    return out.select("event_id", *columns)


def q1(s, d, e):
    """Scan of one entity: places by region."""
    if e == "synthesized":
        rows = relations(s, d, "reposts")["pl_id"].select("pl_id", "pl_region")
    elif e == "inlined":
        rows = _inlined_rows(s, d)["place"].select(F.col("id").alias("pl_id"), F.col("region").alias("pl_region"))
    else:
        r = records(s, d, e, ["pl_id", "pl_region", "o_pl_id", "o_pl_region"])
        rows = r.select("pl_id", "pl_region").unionAll(r.select("o_pl_id", "o_pl_region"))
    return rows.where("pl_id IS NOT NULL").groupBy("pl_region").agg(F.count_distinct("pl_id").cast("long").alias("n"))


def q2(s, d, e):
    """Filter on an entity's attribute: records of users in one region."""
    return records(s, d, e, ["pl_region"]).where("pl_region = 'ASIA'").agg(F.count("*").cast("long").alias("n"))


def q3(s, d, e):
    """An entity in any role: users by segment."""
    if e == "synthesized":
        rows = relations(s, d, "reposts")["u_id"].select("u_id", "u_seg")
    else:
        r = records(s, d, e, ["u_id", "u_seg", "o_u_id", "o_u_seg", "o_re_id", "o_re_seg"])
        rows = r.select("u_id", "u_seg").unionAll(r.select("o_u_id", "o_u_seg")).unionAll(r.select("o_re_id", "o_re_seg"))
    return rows.where("u_id IS NOT NULL").groupBy("u_seg").agg(F.count_distinct("u_id").cast("long").alias("n"))


def q4(s, d, e):
    """Root joined with an entity: values by segment."""
    return records(s, d, e, ["u_seg", "value"]).groupBy("u_seg").agg(F.count("*").cast("long").alias("n"), F.round(F.sum("value"), 2).alias("total"))


def q5(s, d, e):
    """Whole records rebuilt."""
    return records(s, d, e, ["u_name", "pl_name", "o_u_name", "o_re_name", "value"])


_Q_SQL = {
    "q1": f"WITH f AS ({_W2}) SELECT pl_region, CAST(count(DISTINCT pl_id) AS BIGINT) AS n FROM (SELECT pl_id, pl_region FROM f UNION ALL SELECT o_pl_id, o_pl_region FROM f) WHERE pl_id IS NOT NULL GROUP BY 1",
    "q2": f"SELECT CAST(count(*) AS BIGINT) AS n FROM ({_W2}) WHERE pl_region = 'ASIA'",
    "q3": f"WITH f AS ({_W2}) SELECT u_seg, CAST(count(DISTINCT u_id) AS BIGINT) AS n FROM (SELECT u_id, u_seg FROM f UNION ALL SELECT o_u_id, o_u_seg FROM f UNION ALL SELECT o_re_id, o_re_seg FROM f) WHERE u_id IS NOT NULL GROUP BY 1",
    "q4": f"SELECT u_seg, CAST(count(*) AS BIGINT) AS n, round(sum(value), 2) AS total FROM ({_W2}) GROUP BY 1",
    "q5": f"SELECT event_id, u_name, pl_name, o_u_name, o_re_name, value FROM ({_W2})",
}
ENCODINGS = ("synthesized", "ternary", "inlined", "flat")
for _q in (q1, q2, q3, q4, q5):
    for _e in ENCODINGS:
        add(f"{_q.__name__}_{_e}", lambda s, d, q=_q, e=_e: q(s, d, e), _Q_SQL[_q.__name__])
