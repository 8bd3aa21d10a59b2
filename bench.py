"""Times the headline queries and prints one JSON line.

Mining: chain tests against the every-candidate baseline by threshold, guide and log size; caching: all policies.
Containment tests are counted beside the seconds, since they, unlike seconds, compare across machines.
"""

from __future__ import annotations

import json
import os
import shutil
import tempfile
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def measured(spark, patterns: int = 8, queries: int = 4000) -> dict[str, float]:
    """Mean seconds a query by policy: the commonest queries' patterns are run on the store, as asked and as merged.

    Patterns beyond those are charged by their modelled cost, at the seconds a unit of those that ran.
    """
    from twigmine.operators import cache
    from twigmine.plans import queries as P
    from twigmine.sources import xmlstore
    from twigmine.state import settled

    elements = settled(P._elements(spark, SF))
    stream = P.prepared_queries(spark, SF)
    trace = cache.simulate(stream, [(p, int(P.store_bytes(spark, SF) * P.CACHE_MB / P.STORE_MB), queries) for p in ("lru", "pattern_lru")])
    rows = stream.select("qid", "nodes", "kept_nodes")
    common = [tuple(r["nodes"]) for r in rows.groupBy("nodes").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "nodes").limit(patterns).collect()]
    merged = [tuple(r["kept_nodes"]) for r in rows.groupBy("kept_nodes").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "kept_nodes").limit(patterns).collect()]
    took = {}
    for nodes in sorted({*common, *merged}):
        began = time.time()
        xmlstore.evaluate(elements, xmlstore.RECORDS, list(nodes), {"year": "1997"}).count()
        took[nodes] = time.time() - began
    out = {}
    cost = {}
    for r in trace.join(rows, "qid").select("policy", "nodes", "kept_nodes", "hit", "paid").collect():  # `queries` rows a policy
        ran = tuple(r["kept_nodes"] if r["policy"].startswith("pattern") else r["nodes"])
        cost.setdefault(r["policy"], []).append((ran, r["paid"], r["hit"]))
    known = [(took[x], paid) for v in cost.values() for x, paid, hit in v if not hit and x in took]
    unit = sum(a for a, _ in known) / max(1, sum(b for _, b in known))
    for policy, v in cost.items():
        out[policy] = round(sum(0 if hit else took.get(x, paid * unit) for x, paid, hit in v) / len(v), 4)
    return out


def main() -> None:
    shared = tempfile.mkdtemp(prefix="bench-")  # one machine: its folder is shared
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.checkpoint.dir", shared)
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g"))
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from twigmine.guides import G11, G67, G98
    from twigmine.operators import mining
    from twigmine.plans.queries import QUERIES
    from twigmine.sources import logs
    from twigmine.state import settled

    seconds: dict[str, float] = {}
    facts: dict[str, object] = {}

    def timed(name, f):
        began = time.time()
        out = f()
        seconds[name] = round(time.time() - began, 2)
        return out

    def drawn(guide, uniform=False, share=100):
        return settled(logs.drawn_log(spark, SF, guide, uniform, share).select(F.col("key").alias("tid"), "nodes"))

    orders = settled(logs.order_log(spark, SF))
    timed("warm_up", lambda: mining.mine_by_class(orders, G11, "0.5"))
    # the threshold sweep on the largest guide, to full depth: chains tested alone, and every candidate, in one frame
    large = drawn(G98)
    n = large.count()
    for sigma in ("0.02", "0.005", "0.001"):
        run = timed(f"chain_test_g98_{sigma}", lambda s=sigma: mining.mine_by_class(large, G98, s))
        base = timed(f"every_candidate_g98_{sigma}", lambda s=sigma: mining.mine_by_class(large, G98, s, tests="every"))
        facts[f"g98_{sigma}"] = {"frequent": run.levels[0][3], "chain_tests": run.levels[0][4], "every_tests": base.levels[0][4], "ratio": round(base.levels[0][4] / run.levels[0][4], 1)}
    # the published baseline pays a whole-tree test for every candidate and pattern
    share = drawn(G98, share=10)
    for name, guide, log, sigma in (("g98", G98, share, "0.06"), ("g67", G67, drawn(G67, share=10), "0.06"), ("g11", G11, orders, "0.01")):
        a = timed(f"chain_test_{name}_{sigma}", lambda g=guide, x=log, s=sigma: mining.mine_by_class(x, g, s))
        b = timed(f"whole_tree_{name}_{sigma}", lambda g=guide, x=log, s=sigma: mining.mine_every_candidate(x, g, s, semantics="tree", prune="none"))
        facts[f"{name}_{sigma}"] = {"tests": [a.levels[0][4], sum(x[4] for x in b.levels)], "seconds": [seconds[f"chain_test_{name}_{sigma}"], seconds[f"whole_tree_{name}_{sigma}"]]}
    # log size: the whole draw, and copies of it, up to over a million patterns
    million = large.select("nodes", F.explode(F.sequence(F.lit(1), F.lit(max(1, -(-1_000_000 // n))))).alias("copy")).select("nodes")
    run = timed("class_g98_million_0.01", lambda: mining.mine_by_class(million, G98, "0.01"))
    facts["patterns_per_second_million"] = round(run.n / seconds["class_g98_million_0.01"])
    for name in ("mine_order", "mine_session", "w9_store", "w7_query_count", "w8_cache_size"):
        rows = timed(name, lambda k=name: QUERIES[k](spark, SF).collect())
        if name == "w8_cache_size":
            facts["cache"] = sorted((r.policy, r.capacity, r.csr, r.avg_response) for r in rows)
    facts["measured_response"] = measured(spark)
    print(json.dumps({"metric": "seconds of all headline queries", "value": round(sum(seconds.values()) - seconds["warm_up"], 2), "unit": "sec", "queries": seconds, "sf": SF, "patterns": n, "facts": facts}))
    spark.stop()
    shutil.rmtree(shared, ignore_errors=True)


if __name__ == "__main__":
    main()
