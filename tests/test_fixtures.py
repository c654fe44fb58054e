"""Derived documents follow the contents of the tables."""

import pytest
from pyspark.sql import functions as F

from ptree_spark import api, fixtures


def test_every_document_names_its_sources(spark, sf):
    assert set(fixtures.SOURCES) == set(fixtures.MAKERS)


def test_documents_follow_the_tables(spark, sf, tmp_path):
    """Tables that are folders keep their size when their rows change: the document must not be the old one."""
    part = spark.read.parquet(f"{sf}/part.parquet").select("p_partkey", "p_retailprice")
    paths = []
    for add in (0, 0, 1):
        part.select("p_partkey", (F.col("p_retailprice") + add).alias("p_retailprice")).coalesce(1).write.mode("overwrite").parquet(str(tmp_path / "part.parquet"))
        paths.append(fixtures.document(spark, str(tmp_path), "kin.json"))
        got = api.open(spark, paths[-1], "$.products[*].price").to_df().agg(F.round(F.sum("value"), 2)).first()[0]
        assert got == pytest.approx(part.agg(F.sum(F.col("p_retailprice") + add)).first()[0], abs=0.01)
    assert paths[0] == paths[1] != paths[2]


@pytest.mark.parametrize("name", ["catalog.json", "ledger.json", "footprints.geojson"])
def test_spark_reads_the_tables_though_the_document_is_there(spark, sf, name):
    fixtures.document(spark, sf, name)
    tracker = spark.sparkContext.statusTracker()
    spark.sparkContext.setJobGroup(f"again {name}", "")
    try:
        fixtures.document(spark, sf, name)
        assert tracker.getJobIdsForGroup(f"again {name}")
    finally:
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)


#: Queries over a derived document, with the table whose rows they must read though the document is there.
READ_AGAIN = [
    ("h4_geojson_reader", "lineitem"),
    ("op_approx_distinct", "lineitem"),
    ("op_array_funcs", "lineitem"),
    ("op_collect_set", "part"),
    ("op_count_distinct", "lineitem"),
    ("op_cube", "part"),
    ("op_date_trunc", "orders"),
    ("op_dense_rank", "orders"),
    ("op_first_cume", "part"),
    ("op_global_sort", "orders"),
]


@pytest.mark.parametrize("query, table", READ_AGAIN, ids=[q for q, _ in READ_AGAIN])
def test_queries_read_every_row_of_their_table(spark, sf, query, table):
    """By the counters of Spark's tasks, in a run that finds the document made; the rows that come from the document have no bytes there."""
    from __spark_entry__ import queries

    rows = spark.read.parquet(f"{sf}/{table}.parquet").count()
    queries()[query](spark, sf).collect()
    sc, group = spark.sparkContext, f"reads of {query}"
    sc.setJobGroup(group, "")
    try:
        assert queries()[query](spark, sf).collect()
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store, track = sc._jsc.sc().statusStore(), sc.statusTracker()
    stages = {s for j in track.getJobIdsForGroup(group) for s in track.getJobInfo(j).stageIds}
    assert sum(x.inputRecords() for s in stages if (x := store.lastStageAttempt(s)).inputBytes()) >= rows


def test_the_geojson_reader_takes_ranges_that_grow_with_the_document(spark, sf, monkeypatch):
    """Two for each core; ranges of a fixed size make ever more tasks."""
    import os

    from ptree_spark.operators import baselines, workloads

    size, sizes, read = os.path.getsize(fixtures.document(spark, sf, "footprints.geojson")), [], baselines.read_geojson
    monkeypatch.setattr(workloads, "SMALL", 1 << 10)
    monkeypatch.setattr(baselines, "read_geojson", lambda s, path, n: sizes.append(n) or read(s, path, n))
    assert workloads.h4_geojson_reader(spark, sf).collect()
    assert sizes == [size // (2 * spark.sparkContext.defaultParallelism)] and sizes[0] > 1 << 10


def test_shares_are_rounded_as_the_sql_rounds_them(spark, sf, tmp_path):
    """333 of 640 is 0.5203125, as a double a little less."""
    import duckdb

    from __spark_entry__ import oracle_sql, queries

    for t in ("lineitem", "supplier", "nation"):
        (tmp_path / f"{t}.parquet").symlink_to(f"{sf}/{t}.parquet")
    part = spark.read.parquet(f"{sf}/part.parquet").limit(1).drop("p_partkey", "p_retailprice")
    part.crossJoin(spark.range(640).select(F.col("id").alias("p_partkey"), F.col("id").cast("double").alias("p_retailprice"))).coalesce(1).write.parquet(str(tmp_path / "part.parquet"))
    got = queries()["op_first_cume"](spark, str(tmp_path)).collect()
    db = duckdb.connect()
    db.execute(f"CREATE VIEW part AS SELECT * FROM '{tmp_path}/part.parquet/*.parquet'")
    want = db.execute(f"SELECT id, first, share FROM ({oracle_sql()['op_first_cume']})").fetchall()
    assert sorted(map(tuple, got)) == sorted(want)


def test_lines_pack_as_their_points_do():
    import struct

    from ptree_spark.operators.baselines import compact

    ring = [[0, 1.5, 9], ["2", True], [3, 4]]
    points = b"".join(struct.pack("<2d", *map(float, p[:2])) for p in ring)
    assert compact({"type": "Polygon", "coordinates": [ring, []]}) == struct.pack("<BI", 1, 3) + struct.pack("<I", 2) + struct.pack("<I", 3) + points + struct.pack("<I", 0)
    with pytest.raises(struct.error):
        compact({"type": "LineString", "coordinates": [[1], [2, 3]]})


def test_a_catalog_is_repeated_without_holding_it(tmp_path):
    import tracemalloc

    rows = b",\n".join(b'{"id":%d,"name":"%s"}' % (i, b"n" * 1000) for i in range(12_000))
    (tmp_path / "c.json").write_bytes(b'{"total": 1, "products": [\n' + rows + b'\n], "footer": {"count": 1}}\n')
    tracemalloc.start()
    try:
        out = fixtures.scaled(str(tmp_path / "c.json"), 2)
        assert tracemalloc.get_traced_memory()[1] < 4 << 20 < len(rows)
    finally:
        tracemalloc.stop()
    with open(out, "rb") as f:
        assert f.read() == b'{"total": 1, "products": [\n' + rows + b"\n,\n" + rows + b'\n], "footer": {"count": 1}}\n'
