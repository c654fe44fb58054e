"""Runs headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

    python bench.py            the headline queries, one warm run each after fixtures are made
    python bench.py --grid     push-down grid, stage breakdown, scaling and memory, as lines for people
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = ("w01_products_all", "w02_labels", "w03_ledger", "w04_snak_lines", "w05_footprints", "w06_atlas_box", "w12_count_none", "w12_count_early", "w12_star_none", "w12_star_early", "w12_star_late", "w14_geo_join", "w15_nested_count", "w16_multi_path", "h1_h2_convert_then_line_reader")


def session():
    from pyspark.sql import SparkSession

    s = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    return s


def drain(df) -> None:
    df.write.format("noop").mode("overwrite").save()


def main() -> None:
    spark = session()
    from ptree_spark import fixtures
    from ptree_spark.operators import workloads as w

    for name in ("catalog.json", "ledger.json", "entities.json", "entities.jsonl", "footprints.geojson", "atlas.geojson"):
        fixtures.document(spark, SF, name)
    took = {}
    for name in HEADLINE:
        drain(w.Q[name](spark, SF))  # compiles, starts workers, makes what is made once
        if name.startswith("h1_"):  # conversion counts: it is part of that way
            path = fixtures.document(spark, SF, "catalog.json") + ".lines"
            os.remove(path)
        t = time.perf_counter()
        drain(w.Q[name](spark, SF))
        took[name] = round(time.perf_counter() - t, 3)
    print(json.dumps({"metric": "total seconds of headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF}))


def grid() -> None:
    spark = session()
    from pyspark.sql import types as T

    from ptree_spark import api, fixtures, meter
    from ptree_spark.operators import baselines as b
    from ptree_spark.operators import workloads as w

    path = fixtures.document(spark, SF, "catalog.json")
    mb = os.path.getsize(path) / 1e6
    print(f"catalog: {mb:.1f} MB, {CPUS} cores")
    for on in (True, False):
        for s in ("count", "star"):
            for where in ("none", "early", "late"):
                f = w._grid(s, where)
                drain(f(spark, SF, pushProjection=on, pushFilter=on))
                r = meter.run(lambda: drain(f(spark, SF, pushProjection=on, pushFilter=on)), 5)
                print(f"push-down {'on' if on else 'off'}, {s}, {where} filter: {r['mean']:.2f} s")
    for part in ("speculative", "full"):
        for inf in ("optimistic", "pessimistic"):
            s = api.open(spark, path, "$.products[*]", partitioner=part, inference=inf, rangeBytes=4 << 20)
            s.schema, s.plan
            with s.stages("parsing"):
                drain(s.to_df())
            print(f"stages {part}, {inf}:", {k: round(v, 2) for k, v in s.stages.report().items()})
    for copies in (1, 2, 4, 8):
        p = fixtures.scaled(path, copies)
        t = time.perf_counter()
        drain(api.open(spark, p, "$.products[*]", rangeBytes=8 << 20).to_df())
        direct = time.perf_counter() - t
        t = time.perf_counter()
        b.convert_to_lines(p, "$.products[*]", p + ".lines")
        conv = time.perf_counter() - t
        drain(b.line_reader(spark, p + ".lines"))
        both = time.perf_counter() - t
        print(f"x{copies} ({os.path.getsize(p) / 1e6:.0f} MB): direct {direct:.2f} s, convert {conv:.2f} + read {both - conv:.2f} s, ratio {meter.speedup(both, direct):.2f}")
    for name in ("w07_seconds", "w10_memory", "w11_stages"):
        for row in w.Q[name](spark, SF).collect():
            print(name, *(round(x, 2) if isinstance(x, float) else x for x in row))
    q = "$.products[*].labels[*]"
    raw = open(path, "rb").read()  # noqa: SIM115
    for name, fn in (("structural", b.structural_local), ("whole document", b.whole_document_path), ("automaton", b.automaton_sequential)):
        r = meter.run(lambda: fn(raw, q))
        print(f"single machine, {name}: {r['mean']:.2f} s, {mb / r['mean']:.1f} MB/s, peak {meter.peak_mb():.0f} MB")
    s = api.open(spark, path, "$.products[*]")
    r = meter.run(s.count)
    print(f"framing only: {mb / r['mean']:.1f} MB/s; footprint {meter.footprint(s.tree, s.plan)} bytes; empty {s.tree.prune(T.StructType([])).empty()}")


if __name__ == "__main__":
    grid() if "--grid" in sys.argv else main()
