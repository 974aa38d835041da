"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time


def main() -> None:
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", "8"))
    from relshape import measures, queries
    from relshape.engine import synthesize
    from relshape.session import local_session

    spark = local_session(cpus, max(8, cpus), os.environ.get("BENCH_MEMORY", "12g"), "bench")
    took: dict[str, float] = {}
    found: dict[str, object] = {}

    def run(name, f):
        start = time.time()
        out = f()
        took[name] = round(time.time() - start, 3)
        print(name, took[name], file=sys.stderr, flush=True)
        return out

    for n in queries.NAMES:
        run(f"flat_{n}", lambda n=n: queries.flat(spark, d, n).count())
        y = synthesize(queries.flat(spark, d, n), queries.ALPHA)
        queries._shared[(spark.sparkContext.applicationId, d, n, "synthesis", ())] = y
        took |= {f"{phase}_{n}": round(s, 3) for phase, s in y.seconds.items()}
        print(n, y.seconds, file=sys.stderr, flush=True)
        rel = run(f"load_{n}", lambda n=n: queries.relations(spark, d, n))
        counts = measures.fd_counts(y.edges, y.profile)
        found[n] = {
            "records": y.profile[0].records, "attributes": len(y.profile), "dependencies_plain": counts["plain"], "dependencies": counts["discounted"], "groups": len(y.tree.groups),
            "matches": measures.entity_match_report(n, y.matches), "attribute_pairs": measures.attribute_match_report(n, y.matches, y.tree), "relations": {k: v.count() for k, v in rel.items()},
        }
    for q in (queries.q1, queries.q2, queries.q3, queries.q4, queries.q5):
        for e in queries.ENCODINGS:
            q(spark, d, e).count()  # the encoding is made and read once before it is timed
            run(f"{q.__name__}_{e}", lambda q=q, e=e: q(spark, d, e).write.format("noop").mode("overwrite").save())
    for n in queries.NAMES:
        found[n]["size_ratio"] = {k: round(v, 3) for k, v in run(f"sizes_{n}", lambda n=n: queries.sizes(spark, d, n)).items()}
    print(json.dumps({"metric": "headline queries", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": os.path.basename(d.rstrip("/")).removeprefix("sf"), "found": found}))
    sys.stdout.flush()


if __name__ == "__main__":
    main()
