"""The data source's own planning: streams by name, packed small files, options that are not known."""

import json
import os
import subprocess
import sys

import pytest

from ptree_spark import api
from ptree_spark.sources.json_source import NewFiles, packed
from ptree_spark.plans.ranges import Range
from pyspark.sql import types as T


def put(folder, name, ids, time):
    p = folder / name
    p.write_text(json.dumps([{"id": i} for i in ids]))
    os.utime(p, (time, time))


def stream_of(spark, folder, state, out):
    api.install(spark)
    s = spark.readStream.format("ptree_json").schema("id long").options(path=str(folder), queries="[*]").load()
    s.writeStream.format("parquet").option("path", str(out)).option("checkpointLocation", str(state)).trigger(availableNow=True).start().awaitTermination()
    return sorted(r.id for r in spark.read.parquet(str(out)).collect())


def test_stream_takes_late_stamped_files_once(spark, tmp_path):
    folder = tmp_path / "in"
    folder.mkdir()
    put(folder, "b.json", [1], 2_000_000)
    put(folder, "c.json", [2], 3_000_000)
    assert stream_of(spark, folder, tmp_path / "state", tmp_path / "out") == [1, 2]
    put(folder, "a.json", [3], 2_500_000)  # older than what was read
    assert stream_of(spark, folder, tmp_path / "state", tmp_path / "out") == [1, 2, 3]
    assert stream_of(spark, folder, tmp_path / "state", tmp_path / "out") == [1, 2, 3]


def test_stream_offsets_forget_old_files(tmp_path):
    for name, t in (("old.json", 1_000), ("new.json", 1_000_000)):
        put(tmp_path, name, [1], t)
    schema = T.StructType([T.StructField("id", T.LongType())])
    names = lambda o: [os.path.basename(f) for f in json.loads(NewFiles({"path": str(tmp_path)} | o, schema).latestOffset()["files"])]
    assert names({"maxFileAge": "5000"}) == ["new.json"] and names({}) == names({"maxFileAge": "2000000"}) == ["new.json", "old.json"]


def test_stream_plans_without_the_package_on_the_path(tmp_path):
    """A driver that found the package through sys.path only."""
    (tmp_path / "in").mkdir()
    put(tmp_path / "in", "a.json", [1, 2, 3], 5_000)
    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = f"""
import sys; sys.path.insert(0, {top!r})
from pyspark.sql import SparkSession
from ptree_spark import api
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").getOrCreate()
api.install(s)
d = s.readStream.format("ptree_json").schema("id long").options(path={str(tmp_path / "in")!r}, queries="[*]").load()
d.writeStream.format("memory").queryName("t").trigger(availableNow=True).option("checkpointLocation", {str(tmp_path / "state")!r}).start().awaitTermination()
print("ROWS", s.table("t").count())
"""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=200)
    assert "ROWS 3" in done.stdout, done.stderr[-2000:]


def test_small_files_share_tasks(spark, tmp_path):
    for i in range(60):
        put(tmp_path, f"f{i:02d}.json", [i, 100 + i], 1_000)
    s = api.open(spark, str(tmp_path), "[*]", order=True)
    d = s.to_df()
    assert 1 < d.rdd.getNumPartitions() <= 16
    rows = d.collect()
    assert sorted(r.id for r in rows) == sorted([*range(60), *range(100, 160)])
    assert {(r._part, r._ord) for r in rows} == {(i, k) for i in range(60) for k in (0, 1)}
    assert spark.read.format("ptree_json").option("queries", "[*]").load(str(tmp_path)).rdd.getNumPartitions() <= 3


def test_ranges_of_large_files_stay_apart():
    plan = [Range("a", 0, 0, 10, ()), Range("b", 0, 0, 10, ()), Range("c", 0, 0, 10, ()), Range("c", 1, 10, 20, ()), Range("d", 0, 0, 10, ()), Range("e", 0, 0, 10, ())]
    assert [[i for i, _ in p.ranges] for p in packed(plan, 1 << 30)] == [[0, 1], [2], [3], [4, 5]]
    assert [len(p.ranges) for p in packed(plan, 0)] == [1] * 6


def test_unknown_options_are_refused(spark, tmp_path):
    put(tmp_path, "a.json", [1], 1_000)
    api.install(spark)
    with pytest.raises(Exception, match="unknown options"):
        spark.read.format("ptree_json").option("queries", "[*]").option("rangeByte", "5").load(str(tmp_path)).count()
    with pytest.raises(Exception, match="unknown partitioner"):
        spark.read.format("ptree_json").option("queries", "[*]").option("partitioner", "ful").load(str(tmp_path)).count()


def test_star_takes_each_record_as_it_is(spark, tmp_path):
    p = tmp_path / "x.json"
    p.write_text(json.dumps({"r": [{"a": i, "b": {"c": [{"d": i}]}, "e": "t"} for i in range(50)]}))

    def parts(text):
        s = api.open(spark, str(p), "$.r[*]")
        s.schema
        s.meter.value.clear()
        rows = s.sql(text).collect()
        return rows, s.meter.value["values"]

    rows, n = parts("SELECT * FROM records")
    assert n == 50 and rows[7].b.c[0].d == 7
    rows, n = parts("SELECT * FROM records WHERE a < 10")
    assert n == 10 and len(rows) == 10
    rows, n = parts("SELECT a, b FROM records")
    assert n == 100 and rows[3].b.c[0].d == 3
    rows, n = parts("SELECT b.c.d FROM records")
    assert n == 50 and rows[3].d == [3]


def test_gzip_is_inflated_as_it_is_read(spark, tmp_path):
    import gzip

    from ptree_spark.sources.files import Blocks

    text = "\n".join(json.dumps({"id": i, "t": "x" * (i % 50)}) for i in range(30_000)).encode()
    p = tmp_path / "a.jsonl.gz"
    p.write_bytes(gzip.compress(text[:1_000_000]) + gzip.compress(text[1_000_000:]))  # two members
    assert api.open(spark, str(p), "[*].id").to_df().count() == 30_000
    doc = tmp_path / "b.json.gz"
    doc.write_bytes(gzip.compress(b"[" + text.replace(b"\n", b",") + b"]"))
    assert api.open(spark, str(doc), "[*].id", rangeBytes=1000).to_df().count() == 30_000 and api.validate(spark, str(doc), 1000).count() == 0
    with Blocks(str(p)) as f:
        f.data.KEEP = 1000
        assert all(f.read(k, 100) == text[k : k + 100] for k in range(0, len(text), 99_991)) and len(f.data.buf) < len(text)
        assert f.read(5, 50) == text[5:55] and f.read(len(text) - 10, 100) == text[-10:] and f.size == len(text) and f.read(len(text), 5) == b""
