"""Headline queries and the average registration time of a document, as one JSON line; each figure goes to stderr as it comes.

BENCH_SF_DIR: the tables (sf0.1); BENCH_CPUS: cores; BENCH_SWEEP=0 leaves the sweep out; BENCH_FULL=1 takes the median of three runs of each cell.
"""

from __future__ import annotations

import json
import os
import statistics
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from rulecast import metrics
from rulecast import queries as engine
from rulecast import workloads as wl
from rulecast.operators import baselines, cascade, publish
from rulecast.operators.hub import Hub
from rulecast.operators.state import World, cut
from rulecast.sources.tables import Tables

HEADLINE = ("flagship", "wl_oid", "wl_path", "wl_join", "wl_comp", "wl_comp_ranks", "wl_natural", "base_evaluate_all", "base_scan_rules", "base_one_by_one", "nogroups_equal", "noshare_equal", "upd_notifications", "hub_update")
RULES, BATCHES, SHARES = (10_000, 100_000), (1, 10, 100, 1000, 10_000), (1, 5, 10, 20, 50)
#: Cells with more matches than this are run once, without a run before to warm up.
LARGE = 5_000_000
SYNTH = 1000


def timed(f) -> float:
    began = time.perf_counter()
    f()
    return time.perf_counter() - began


def say(*what) -> None:
    print(*what, file=sys.stderr, flush=True)


def cell(run, matches: int) -> dict:
    """One run after another that warms up, or the median of three."""
    if matches <= LARGE:
        run()
    runs = [run() for _ in range(3 if os.environ.get("BENCH_FULL") else 1)]
    row = sorted(runs, key=lambda r: r.total_ms)[len(runs) // 2].row()
    say(json.dumps(row))
    return row


def sweep(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Registration time by rule type, rule base, batch size and share of matched rules. A batch lies ready as a table of its own, as documents that arrive do."""
    key = F.regexp_extract("uri", "/([0-9]+)#", 1).cast("long")
    tables = Tables(spark, sf_dir, SYNTH)
    heads = tables.frame("OrderHeader").select("uri", "o_orderpriority", "synth", "facts")
    facts = tables.frame("OrderFacts").select("uri", "o_orderkey", "one")
    batch = {b: {"OrderHeader": cut(heads.where(key < b).coalesce(8), "batch"), "OrderFacts": cut(facts.where(key < b).coalesce(8), "batch")} for b in BATCHES}
    kinds = {
        "OID": lambda n: wl.oid(range(n)),
        "PATH": lambda n: wl.path(range(n)),
        "JOIN": lambda n: wl.join(range(n)),
        "COMP": lambda n: wl.comp([i * 10 * SYNTH / n for i in range(n)], "OrderHeader", "synth"),  # a tenth of the rules match
    }
    rows = []
    for kind, make in kinds.items():
        for n in RULES:
            began = time.perf_counter()
            catalog = make(n)
            say(f"{kind}: {n} rules registered in {time.perf_counter() - began:.1f} s")
            for b in BATCHES:
                frames = batch[b] if kind in ("PATH", "JOIN") else {"OrderHeader": batch[b]["OrderHeader"]}
                w = World(spark, engine.REGISTRY, frames)
                rows.append(cell(lambda: metrics.registration(kind, w, catalog, b, matcher="sorted"), b * n // 10 if kind == "COMP" else b))  # noqa: B023
    catalog = wl.comp(range(10_000), "OrderHeader", "synth")
    for b in (10, 1000):
        for share in SHARES:
            w = World(spark, engine.REGISTRY, {"OrderHeader": cut(batch[b]["OrderHeader"].withColumn("synth", F.lit(100 * share)), "batch")})
            rows.append(cell(lambda: metrics.registration("COMP", w, catalog, b, f"share {share} %", matcher="sorted"), 0))  # noqa: B023
    return rows


def shapes(rows: list[dict], differences: int) -> dict[str, object]:
    ms = {(r["type"], r["rules"], r["docs"]): r["avg_ms_per_doc"] for r in rows if not r["variant"]}
    few, many = RULES
    growth = lambda k: {str(b): round(ms[k, many, b] / ms[k, few, b], 2) for b in BATCHES}
    falls = lambda k: {str(n): [round(ms[k, n, b], 2) for b in BATCHES] for n in RULES}
    share = {str(b): [round(r["avg_ms_per_doc"], 2) for r in rows if r["variant"] and r["docs"] == b] for b in (10, 1000)}
    return {
        "S1_oid_100k_over_10k": growth("OID"),
        "S2_path_100k_over_10k": growth("PATH"),
        "S2_join_100k_over_10k": growth("JOIN"),
        "S3_comp_100k_over_10k": growth("COMP"),
        "S4_ms_per_doc_by_batch": {k: falls(k) for k in ("OID", "PATH", "JOIN")},
        "S5_comp_ms_per_doc_by_batch": falls("COMP"),
        "S6_comp_ms_per_doc_by_share": share,
        "S7_rounds": {k: max(r["rounds"] for r in rows if r["type"] == k) for k in ("OID", "COMP", "PATH", "JOIN")},
        "S8_differences_from_evaluating_all": differences,
    }


def exactness(spark: SparkSession, sf_dir: str) -> int:
    """Rows in which the filter and the evaluation of every rule differ."""
    rules = {k: wl.NATURAL[k] for k in engine.SOME}
    w = engine.world(spark, sf_dir, "OrderHeader", "Customer")
    c = engine._some_catalog()
    return metrics.difference(publish.route(cascade.run(w, c).matches, c).select("rule_name", "uri"), baselines.evaluate_all(w, rules, engine.REGISTRY))


def edge_times(spark: SparkSession, sf_dir: str) -> dict[str, float]:
    """A query over an edge's cache and over the whole hub."""
    hub = Hub(spark, engine.REGISTRY, Tables(spark, sf_dir).frames("OrderHeader", "OrderFacts", "Customer"))
    hub.subscribe("E2", engine.E2_RULES)
    return {k: round(v, 3) for k, v in metrics.query_times(hub, "E2", "FROM OrderHeader h WHERE h.customer.c_acctbal > 0 SEND h").items()}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "4")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    queries = engine.queries()
    sink = lambda q: queries[q](spark, sf_dir).write.format("noop").mode("overwrite").save()
    sink("wl_path")  # starts workers and compiles code
    times = {}
    for q in HEADLINE:
        times[q] = round(timed(lambda: sink(q)), 3)  # noqa: B023
        say(q, times[q])
    headline = dict(times)
    out = {"metric": "sum of headline queries", "value": round(sum(headline.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(sf_dir.rstrip("/")), "median_headline": statistics.median(headline.values())}
    if os.environ.get("BENCH_SWEEP", "1") == "1":
        rows = sweep(spark, sf_dir)
        for r in rows:
            times[f"{r['type']}_rules{r['rules']}_batch{r['docs']}{r['variant'] and '_' + r['variant'].replace(' ', '')}"] = round(r["total_ms"] / 1000, 3)
        out |= {"edge_query_sec": edge_times(spark, sf_dir), "shapes": shapes(rows, exactness(spark, sf_dir)), "registrations": rows}
    print(json.dumps(out))
    spark.stop()


if __name__ == "__main__":
    main()
