"""DuckDB SQL that says what the method queries compute."""

from __future__ import annotations

from itertools import combinations

from .workloads import FLAGS, sql_for

#: Columns of the flat workloads: name to family (n number, d double, s text, t time).
COLUMNS = {
    "shipments": dict(
        zip(
            "l_orderkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate o_orderdate o_totalprice o_orderstatus o_orderpriority c_custkey c_name c_acctbal c_mktsegment cn_key cn_name cr_key cr_name s_suppkey s_name s_acctbal sn_key sn_name sr_key sr_name p_partkey p_name p_brand p_type p_size p_retailprice cancelled cancel_code hold".split(),
            "n n d d d d s s t t d s s n s d s n s n s n s d n s n s n s s s n d d s s".split(),
            strict=True,
        )
    ),
    "reposts": dict(
        zip(
            "event_id ts event_type value k u_id u_name u_bal u_seg pl_id pl_name pl_region o_event_id o_ts o_event_type o_value o_k o_u_id o_u_name o_u_bal o_u_seg o_pl_id o_pl_name o_pl_region o_re_id o_re_name o_re_seg".split(),
            "n t s d n n s d s n s s n t s d n n s d s n s s n s s".split(),
            strict=True,
        )
    ),
}
COLUMNS["reviews"] = (
    {"o_orderkey": "n", "o_orderdate": "t", "o_totalprice": "d", "o_orderstatus": "s", "o_orderpriority": "s"}
    | {f"{p}_{c}": k for p in ("buyer", "payer", "rvw", "asg") for c, k in (("id", "n"), ("name", "s"), ("bal", "d"), ("seg", "s"), ("nkey", "n"), ("nname", "s"), ("rkey", "n"))}
    | {f"{p}_{c}": k for p in ("hs", "bs") for c, k in (("id", "n"), ("name", "s"), ("bal", "d"), ("nkey", "n"))}
    | {"pr_id": "n", "pr_name": "s", "pr_brand": "s", "pr_type": "s", "pr_size": "n", "buyer_orders_so_far": "n"}
)


COLUMNS["docs_labels"] = {"doc_id": "n", "lang": "s", "source": "s", "n_chars": "n", "quality": "n", "toxic": "n"}
COLUMNS["flagged"] = {
    "l_orderkey": "n", "l_linenumber": "n", "l_extendedprice": "d", "l_shipmode_day": "n", "o_totalprice": "d", "o_orderstatus": "s",
    "c_custkey": "n", "c_name": "s", "c_mktsegment": "s", "p_partkey": "n", "p_name": "s", "p_brand": "s",
} | dict.fromkeys(FLAGS, "s")


def _flat(workload: str) -> str:
    return f"f AS MATERIALIZED ({sql_for(workload, 'duckdb')})"


def _text(c: str, kind: str) -> str:
    return f"CASE WHEN {c} = floor({c}) THEN CAST(CAST({c} AS BIGINT) AS VARCHAR) ELSE CAST({c} AS VARCHAR) END" if kind == "d" else f"CAST({c} AS VARCHAR)"


def profile_sql(workload: str) -> str:
    parts = [
        f"SELECT '{c}' AS attr, CAST(sum(n) AS BIGINT) AS records, CAST(sum(CASE WHEN v IS NULL THEN 0 ELSE n END) AS BIGINT) AS non_null, CAST(count(*) AS BIGINT) AS distinct_values, CAST(max(n) AS BIGINT) AS mode_count FROM (SELECT {c} AS v, count(*) AS n FROM f GROUP BY 1)"
        for c in COLUMNS[workload]
    ]
    return f"WITH {_flat(workload)} " + " UNION ALL ".join(parts)


def strengths_sql(workload: str, columns: list[str] | None = None) -> str:
    """lhs, rhs, uniq, pairs, m, density_l, density_r, skew of every direction between the columns.

    Values become numbers first, the most frequent one number 1; then one pass makes all pairs of a record."""
    kinds = COLUMNS[workload]
    names = columns or list(kinds)
    at = {c: i for i, c in enumerate(names)}
    codes = ", ".join(f"v{i} AS MATERIALIZED (SELECT {c} AS v, n, row_number() OVER (ORDER BY n DESC, {c} IS NULL, {_text(c, kinds[c])}) AS i FROM (SELECT {c}, count(*) AS n FROM f GROUP BY 1))" for c, i in at.items())
    coded = f"k AS MATERIALIZED (SELECT {', '.join(f'CAST(v{i}.i AS INTEGER) AS k{i}' for i in at.values())} FROM f {' '.join(f'JOIN v{i} ON f.{c} IS NOT DISTINCT FROM v{i}.v' for c, i in at.items())})"
    prof = " UNION ALL ".join(f"SELECT {i} AS a, count(*) AS uniq, sum(CASE WHEN v IS NULL THEN 0 ELSE n END) AS dense, max(n) / sum(n) AS skew FROM v{i}" for i in at.values())
    both = list(combinations(at.values(), 2))
    lists = [", ".join(f"k{ab[side]}" for ab in both) for side in (0, 1)]
    pairs = (
        f"c AS MATERIALIZED (SELECT p, count(*) AS pairs, count(*) FILTER (y = 1) AS mb, count(*) FILTER (x = 1) AS ma FROM "
        f"(SELECT DISTINCT p, x, y FROM (SELECT unnest(range({len(both)})) AS p, unnest([{lists[0]}]) AS x, unnest([{lists[1]}]) AS y FROM k)) GROUP BY p)"
    )
    sides = f"[{', '.join(str(a) for a, _ in both)}]", f"[{', '.join(str(b) for _, b in both)}]"
    label = "[" + ", ".join(f"'{c}'" for c in names) + "]"
    return (
        f"WITH {_flat(workload)}, {codes}, {coded}, prof AS MATERIALIZED ({prof}), {pairs}, "
        f"d AS (SELECT {sides[0]}[p + 1] AS l, {sides[1]}[p + 1] AS r, pairs, mb AS m FROM c UNION ALL SELECT {sides[1]}[p + 1], {sides[0]}[p + 1], pairs, ma FROM c), "
        f"strengths AS (SELECT {label}[d.l + 1] AS lhs, {label}[d.r + 1] AS rhs, CAST(l.uniq AS BIGINT) AS uniq, CAST(pairs AS BIGINT) AS pairs, CAST(m AS BIGINT) AS m, l.dense AS dl, r.dense AS dr, l.uniq AS ul, r.uniq AS ur, r.skew AS skew "
        "FROM d JOIN prof l ON d.l = l.a JOIN prof r ON d.r = r.a) "
    )


def hard_sql(workloads: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT '{w}' AS workload, * FROM ({strengths_sql(w)} SELECT CAST(count(*) FILTER (uniq = pairs) AS BIGINT) AS hard FROM strengths WHERE ul > 1 AND ur > 1 AND dl >= dr)" for w in workloads)


def excluded_sql(workloads: list[str], alpha: float = 0.99) -> str:
    """What the plain formula accepts and the discounted one does not: its share, and how skewed the dependents are."""
    gone = f"NOT coalesce(pairs > m AND (uniq - m) / (pairs - m) > {alpha}, false)"
    return " UNION ALL ".join(
        f"SELECT '{w}' AS workload, * FROM ({strengths_sql(w)} SELECT coalesce(count(*) FILTER ({gone}) / nullif(count(*), 0), 0.0) AS excluded_share, coalesce(avg(skew) FILTER ({gone}), 0.0) AS excluded_skew "
        f"FROM strengths WHERE ul > 1 AND ur > 1 AND dl >= dr AND uniq / pairs > {alpha})"
        for w in workloads
    )


def alpha_sql(workload: str, alphas: list[float]) -> str:
    counts = " UNION ALL ".join(f"SELECT CAST({a} AS DOUBLE) AS alpha, CAST(count(*) FILTER (pairs > m AND (uniq - m) / (pairs - m) > {a}) AS BIGINT) AS dependencies FROM strengths WHERE ul > 1 AND ur > 1 AND dl >= dr" for a in alphas)
    return strengths_sql(workload) + counts


def top_sql(workload: str, most: int) -> str:
    return strengths_sql(workload) + (
        f"SELECT lhs, rhs, uniq, pairs, m, round(s, 6) AS strength FROM (SELECT *, (uniq - m) / (pairs - m) AS s FROM strengths WHERE ul > 1 AND ur > 1 AND pairs > m) WHERE s < 1 ORDER BY s DESC, lhs, rhs LIMIT {most}"
    )


def soft_fds_sql(workload: str, alpha: float = 0.99) -> str:
    return strengths_sql(workload) + (
        "SELECT lhs, rhs, uniq, pairs, m, round((uniq - m) / (pairs - m), 6) AS strength FROM strengths "
        f"WHERE ul > 1 AND ur > 1 AND pairs > m AND (uniq - m) / (pairs - m) > {alpha} AND dl >= dr"
    )


def strength_sql(workload: str, columns: list[str], formula: str) -> str:
    value = "uniq / pairs" if formula == "plain" else "CASE WHEN pairs > m THEN (uniq - m) / (pairs - m) END"
    return strengths_sql(workload, columns) + f"SELECT lhs, rhs, uniq, pairs, m, round({value}, 6) AS strength FROM strengths WHERE ul > 1 AND ur > 1"


def fd_count_sql(workloads: list[str], alpha: float = 0.99) -> str:
    parts = []
    for w in workloads:
        parts.append(
            f"SELECT '{w}' AS workload, * FROM ({strengths_sql(w)} SELECT CAST(count(*) FILTER (uniq / pairs > {alpha}) AS BIGINT) AS plain, "
            f"CAST(count(*) FILTER (pairs > m AND (uniq - m) / (pairs - m) > {alpha}) AS BIGINT) AS discounted FROM strengths WHERE ul > 1 AND ur > 1 AND dl >= dr)"
        )
    return " UNION ALL ".join(parts)


def matrix_sql(workload: str, p1: str, p2: str, one: list[str], two: list[str]) -> str:
    kinds = COLUMNS[workload]
    fam = lambda c: "n" if kinds[c] in "nd" else kinds[c]
    n = f"(SELECT CAST(sum(a.n * b.n) AS BIGINT) FROM (SELECT {p1} AS v, count(*) AS n FROM f WHERE {p1} IS NOT NULL GROUP BY 1) a JOIN (SELECT {p2} AS v, count(*) AS n FROM f GROUP BY 1) b ON a.v = b.v)"
    parts = [
        f"SELECT '{a}' AS attribute_one, '{b}' AS attribute_two, CAST(sum(x.c * y.c) AS BIGINT) AS hits, {n} AS join_rows FROM (SELECT {p1} AS v, {a} AS x, count(*) AS c FROM f GROUP BY 1, 2) x JOIN (SELECT {p2} AS v, {b} AS x, count(*) AS c FROM f GROUP BY 1, 2) y ON x.v = y.v AND x.x = y.x HAVING count(*) > 0"
        for a in one
        for b in two
        if fam(a) == fam(b)
    ]
    return f"WITH {_flat(workload)} " + " UNION ALL ".join(parts)


def best_sql(matrix: str, alpha: float = 0.99) -> str:
    return (
        f"SELECT attribute_one, attribute_two, hits, CAST(r AS BIGINT) AS rank FROM (SELECT *, rank() OVER (PARTITION BY attribute_one ORDER BY hits DESC) AS r FROM ({matrix}) WHERE hits / join_rows >= {alpha**2}) WHERE r = 1"
    )


def ternary_sql(workload: str, kind: str) -> str:
    """Rows and value bytes of each key in one of the three relations."""
    of = {"num": "nd", "text": "st", "bool": "b"}[kind]
    cols = [c for c, k in COLUMNS[workload].items() if k in of and k != "t"]
    if not cols:
        return "SELECT '' AS key, CAST(0 AS BIGINT) AS n WHERE false"
    return f"WITH {_flat(workload)} " + " UNION ALL ".join(f"SELECT '{c}' AS key, CAST(count({c}) AS BIGINT) AS n FROM f HAVING count({c}) > 0" for c in cols)
