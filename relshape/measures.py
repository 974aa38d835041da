"""What the experiments measure: dependency counts, matches against an analyst's list, sizes of encodings."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import workloads
from .operators.matching import Match
from .operators.softfd import Edge, Profile, accepted
from .plans.attrtree import Tree
from .plans.schema import Schema
from .session import settle

#: Fixed values of the storage model: bytes of a tuple header, of a document id, and of fixed-width values.
HEADER, DOC_ID = 22, 8


def fd_counts(edges: list[Edge], profile: list[Profile], alpha: float = 0.99) -> dict[str, float]:
    """Dependencies by either formula, the share that discounting excludes, and the average skew of the excluded ones' dependents."""
    plain = {(e.lhs, e.rhs) for e in accepted(edges, alpha, "plain")}
    kept = {(e.lhs, e.rhs) for e in accepted(edges, alpha, "discounted")}
    skew = {p.name: p.mode_count / p.records for p in profile if p.records}
    gone = plain - kept
    return {
        "plain": len(plain), "discounted": len(kept), "excluded_share": len(gone) / len(plain) if plain else 0.0,
        "excluded_skew": sum(skew[b] for _, b in gone) / len(gone) if gone else 0.0,
    }


def tree_stats(tree: Tree) -> dict[str, int]:
    return {"groups": len(tree.groups), "height": tree.height(), "units": len(tree.parent), "merged": len(tree.merged)}


def merge_stats(tree: Tree, workload: str) -> dict[str, int]:
    """Merged units, and those that join attributes of several roles (by the analyst's list)."""
    invalid = [u for u in tree.merged if len({workloads.role_of(workload, a) for a in u}) > 1]
    return {"merged": len(tree.merged), "invalid": len(invalid)}


def _pair_of(m: Match) -> frozenset[str]:
    return frozenset((m.pair.one.name, m.pair.two.name))


def entity_match_report(workload: str, found: list[Match]) -> dict[str, float]:
    """Expected pairs found and missing, unexpected ones, and the share of these that make sense."""
    gold = workloads.GOLD[workload]

    def hit(m: Match, pair: tuple[str, str]) -> bool:
        a, b = m.pair.one.root, m.pair.two.root
        return pair[0] in a and pair[1] in b or pair[0] in b and pair[1] in a

    matches = [m for m in found if not m.verdict]
    expected = [g for g in gold["expected"] if any(hit(m, g) for m in matches)]
    other = [m for m in matches if not any(hit(m, g) for g in gold["expected"])]
    sense = [m for m in other if any(hit(m, g) for g in gold["meaningful"])]
    return {
        "gold": len(gold["expected"]), "found": len(expected), "missing": len(gold["expected"]) - len(expected), "unexpected": len(other),
        "meaningful": len(sense) / len(other) if other else 1.0,
    }


def attribute_match_report(workload: str, found: list[Match], tree: Tree) -> dict[str, int]:
    """Mapped attribute pairs of the matched pairs: correct, incorrect, and unmapped attributes that have an equivalent elsewhere."""
    same = lambda a, b: workloads.equivalent(workload, a, b)
    right = wrong = missing = 0
    everything = [a for u in tree.parent for a in u]
    for m in (m for m in found if not m.verdict):
        for a, bs in m.mapping.items():
            good = any(same(a, b) for b in bs)
            right += good
            wrong += not good
        for a in m.orphans:
            missing += a not in m.adopted and any(same(a, b) for b in everything if b not in m.pair.attributes_one)
    return {"pairs": right + wrong, "correct": right, "incorrect": wrong, "missing": missing}


def schema_stats(schema: Schema, tree: Tree) -> dict[str, float]:
    n, groups = len(schema.relations), len(tree.groups)
    causes = [r.cause for r in schema.relations.values()]
    return {"relations": n, "from_matches": causes.count("match"), "from_cardinality": causes.count("cardinality"), "groups": groups, "fewer": 1 - n / groups if groups else 0.0}


def cardinality_ratios(schema: Schema) -> dict[str, float]:
    top = schema.relations["root"].cardinality or 1
    return {n: (r.cardinality or 0) / top for n, r in schema.relations.items()}


def value_bytes(c: Column, kind: T.DataType) -> Column:
    """Bytes of a value in the storage model: fixed widths, text by its UTF-8 length, NULL nothing."""
    if isinstance(kind, T.BooleanType):
        size = F.lit(1)
    elif isinstance(kind, (T.IntegerType, T.ShortType, T.ByteType)):
        size = F.lit(4)
    elif isinstance(kind, T.StringType):
        size = F.octet_length(c)
    elif isinstance(kind, T.StructType):
        size = reduce(lambda a, b: a + b, [value_bytes(c[f.name], f.dataType) for f in kind.fields], F.lit(0))
    elif isinstance(kind, T.ArrayType):
        size = F.aggregate(c, F.lit(0).cast("long"), lambda acc, x: acc + value_bytes(x, kind.elementType).cast("long"))
    else:
        size = F.lit(8)
    return F.when(c.isNull(), F.lit(0)).otherwise(size).cast("long")


def tuple_bytes(df: DataFrame, header: int = HEADER, skip: tuple[str, ...] = (), extra: int = 0) -> int:
    """Bytes of a table in the storage model: each row's header (and ``extra``) and its values."""
    return total_bytes([df], header, skip, extra)


def total_bytes(tables: list[DataFrame], header: int = HEADER, skip: tuple[str, ...] = (), extra: int = 0) -> int:
    """:func:`tuple_bytes` of several tables together, in one job."""

    def rows(df: DataFrame) -> DataFrame:
        size = reduce(lambda a, b: a + b, [value_bytes(F.col(f"`{f.name}`"), f.dataType) for f in df.schema.fields if f.name not in skip], F.lit(header + extra).cast("long"))
        return df.select(size.alias("bytes"))

    return reduce(DataFrame.unionAll, map(rows, tables)).agg(F.sum("bytes")).first()[0] or 0 if tables else 0


def json_bytes(df: DataFrame) -> int:
    """Bytes of the records as JSON lines: the self-describing input."""
    return df.agg(F.sum(F.octet_length(F.to_json(F.struct(*[f"`{c}`" for c in df.columns]))) + 1)).first()[0] or 0


def dedup_ratio(input_bytes: int, relations: dict[str, DataFrame], doc: str | None = None) -> float:
    """Input bytes over the relations' bytes; ``doc`` names a digest column that counts as a document id."""
    total = total_bytes(list(relations.values()), skip=(doc, "_place") if doc else (), extra=DOC_ID if doc else 0)
    return input_bytes / total if total else 0.0


def ternary_bytes(rows: dict[str, DataFrame]) -> int:
    """Header, document id, key text and value of every row."""
    return total_bytes(list(rows.values()), skip=("doc",), extra=DOC_ID)


def tuples_per_document(relations: dict[str, DataFrame], documents: int) -> float:
    return sum(df.count() for df in relations.values()) / documents if documents else 0.0


def parquet_bytes(df: DataFrame) -> int:
    """Bytes of a table as written Parquet files, in the shared folder and any store that Spark reads."""
    spark = df.sparkSession
    files = settle(df, "parquet-size").inputFiles()
    conf = spark._jsparkSession.sessionState().newHadoopConf()
    total = 0
    for folder in {f.rsplit("/", 1)[0] for f in files}:
        path = spark._jvm.org.apache.hadoop.fs.Path(folder)
        total += sum(s.getLen() for s in path.getFileSystem(conf).listStatus(path) if s.getPath().getName().endswith(".parquet"))
    return total
