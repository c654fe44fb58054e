"""Measures that must move as they should."""

import numpy as np

from ptree_spark import fixtures, meter
from ptree_spark.operators import workloads


def test_peak_is_reset_and_seen():
    meter.reset_peak()
    before = meter.peak_mb()
    x = np.ones(40 << 20, np.uint8)
    assert meter.peak_mb() > before + 30
    del x
    meter.reset_peak()
    assert meter.peak_mb() < before + 30
    assert meter.saving(10, 5) == 0.5 and meter.speedup(10, 5) == 2 and meter.selectivity(1, 100) == 0.01


def test_memory_of_whole_document_ways_grows_with_the_document(spark):
    """The engine's reader holds blocks, the others the document."""
    rows = {(r.system, r.factor): r for r in workloads.w10_memory(spark, "/root/testdata/sf0.01").collect()}
    grown = lambda s: rows[(s, 4)].peak_mb - rows[(s, 2)].peak_mb
    print({k: round(r.peak_mb) for k, r in rows.items()})
    assert grown("engine") < 15 < 50 < grown("structural") and grown("serial tree") > 50
    assert all(rows[(s, k)].n == k * rows[("engine", 1)].n for s, k in rows)


def test_stages_name_every_document(spark, sf):
    rows = workloads.w11_stages(spark, sf).collect()
    assert {r.data for r in rows} == set(workloads.DATA) and {r.stage for r in rows} >= {"schema", "partitioning", "parsing", "verification", "other", "total"}
    total = {r.data: r.seconds for r in rows if r.stage == "total"}
    assert all(r.seconds <= 0.1 * total[r.data] for r in rows if r.stage == "verification")


def test_scaled_documents_hold_their_records(spark, sf):
    from ptree_spark.operators.baselines import peak_of

    p = fixtures.document(spark, sf, "catalog.json")
    assert peak_of("engine", fixtures.scaled(p, 3), "$.products[*]")[0] == 600
