"""Opening, inference, push-down, decoding, sources and sinks, end to end in Spark."""

import gzip
import json

import pytest
from hypothesis import given
from hypothesis import strategies as st
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ptree_spark import api, fixtures
from ptree_spark.errors import StructureError
from ptree_spark.operators import baselines, workloads
from ptree_spark.plans import infer, pushdown

jsons = st.recursive(st.one_of(st.none(), st.booleans(), st.integers(-3, 2**65), st.floats(allow_nan=False, allow_infinity=False), st.text(max_size=3)), lambda x: st.one_of(st.lists(x, max_size=3), st.dictionaries(st.sampled_from("abc"), x, max_size=3)), max_leaves=8)


@given(jsons, jsons, jsons)
def test_lattice(a, b, c):
    a, b, c = map(infer.type_of, (a, b, c))
    m = infer.merge_types
    norm = lambda t: m(t, t)
    assert norm(m(a, b)) == norm(m(b, a)) and norm(m(m(a, b), c)) == norm(m(a, m(b, c))) and m(norm(a), norm(a)) == norm(a)


@given(st.lists(jsons, max_size=6))
def test_merging_by_shape_gives_the_type_of_all(values):
    """As merging the types one by one does."""
    m = infer.Merged()
    t = T.NullType()
    for v in values:
        m.add(json.dumps(v).encode())
        t = infer.merge_types(t, infer.type_of(v))
    assert infer.merge_types(m.type, m.type) == infer.merge_types(t, t)


def test_lattice_table():
    t = {"null": T.NullType(), "bool": T.BooleanType(), "long": T.LongType(), "double": T.DoubleType(), "string": T.StringType()}
    assert infer.merge_types(t["long"], t["double"]) == t["double"] and infer.merge_types(t["null"], t["bool"]) == t["bool"]
    assert infer.merge_types(t["bool"], t["long"]) == t["string"] and infer.merge_types(T.ArrayType(t["long"]), t["long"]) == t["string"]
    assert infer.type_of(2**70) == infer.BIG and infer.type_of(2**70, "double") == T.DoubleType()
    assert infer.settle(infer.type_of({"a": 1, "b": 2, "c": 3}), lazy=2) == T.StringType()
    assert infer.settle(infer.type_of({"a": 1, "b": 2, "c": 3}), map_threshold=2) == T.MapType(T.StringType(), T.LongType())
    assert infer.estimate_row_bytes(infer.type_of({str(i): "x" for i in range(20)})) == 400


def put(tmp_path, doc, name="d.json", **dump):
    p = tmp_path / name
    p.write_text(doc if isinstance(doc, str) else json.dumps(doc, **dump))
    return str(p)


def test_all_ways_give_the_same_rows(spark, sf):
    """Range size, partitioner, inference, decode and push-down do not show in the rows."""
    p = fixtures.document(spark, sf, "catalog.json")
    want = None
    for o in (
        {"partitioner": "none"}, {"rangeBytes": 9_001}, {"rangeBytes": 50_000, "partitioner": "full"}, {"rangeBytes": 50_000, "partitioner": "full", "stringStart": "retry"}, {"rangeBytes": 50_000, "inference": "pessimistic"},
        {"rangeBytes": 50_000, "anchorVotes": 3}, {"decode": "tree"}, {"convert": False}, {"rangeBytes": 70_000, "pushFilter": False}, {"rangeBytes": 70_000, "pushProjection": False},
    ):
        got = sorted(map(str, api.open(spark, p, "$.products[*]", **o).sql("SELECT id, price, origin.nation, size(offers), tail FROM records WHERE head < 30").collect()))
        want = want or got
        assert got == want and len(got) == 60, o


def test_missing_is_kept_by_paths_and_dropped_by_sql(spark, tmp_path):
    p = put(tmp_path, {"r": [{"x": 1, "y": 1}, {"x": 2}, {"x": 3, "y": None}, {"x": 4, "y": 9}]})
    assert sorted(r.x for r in api.open(spark, p, "$.r[?(@.y == 1)].x;$.r[*].y").to_df().collect()) == [1, 2]
    assert sorted(r.x for r in api.open(spark, p, "$.r[*]").sql("SELECT x FROM records WHERE y = 1").collect()) == [1]
    assert sorted(r.x for r in api.open(spark, p, "$.r[?(@.y == 1)].x;$.r[*].y", missing="drop").to_df().collect()) == [1]


@pytest.mark.parametrize("decode", ["catalyst", "tree"])
def test_mismatched_types_are_converted_or_null(spark, tmp_path, decode):
    p = put(tmp_path, '{"r": [{"n": 1, "s": "a", "d": 1.5, "b": true, "l": [1]}, {"n": "12", "s": 7, "d": "2.5", "b": "false", "l": ["3", "x"]}, {"n": "x", "s": {"k": 1}, "d": [1], "b": 3, "l": 5}, {"n": true}]}')
    s = api.open(spark, p, "$.r[*]", schema="n long, s string, d double, b boolean, l array<long>", decode=decode)
    assert [tuple(r) for r in s.to_df().collect()] == [(1, "a", 1.5, True, [1]), (12, "7", 2.5, False, [3, None]), (None, '{"k":1}', None, None, None), (None, None, None, None, None)]


def test_push_down_reads_less(spark, sf):
    p = fixtures.document(spark, sf, "catalog.json")
    n = spark.read.parquet(f"{sf}/part.parquet").count()

    def counters(text, **o):
        s = api.open(spark, p, "$.products[*]", **o)
        s.schema
        s.meter.value.clear()
        rows = s.sql(text).collect()
        return rows, dict(s.meter.value)

    rows, c = counters("SELECT count(*) AS n FROM records")
    assert rows[0].n == n and "values" not in c
    _, narrow = counters("SELECT id FROM records")
    assert narrow["values"] == n
    _, early = counters("SELECT * FROM records WHERE head = 7")
    _, late = counters("SELECT * FROM records WHERE tail = 7")
    assert early["rows_dropped_early"] == late["rows_dropped_early"] == n - 2 and early["bytes_skipped"] > 2 * late["bytes_skipped"]
    _, off = counters("SELECT * FROM records WHERE head = 7", pushFilter=False)
    assert off["rows"] == n


def test_shadow_requirements(spark):
    schema = T._parse_datatype_string("price double, id long, addr struct<city:string,zip:string,x:long>, ship array<struct<cost:double,lvl:long>>")
    r = pushdown.required(spark, "SELECT addr.city, explode(ship.cost) FROM v WHERE addr.zip = 'a' AND price > 3", schema, "v")
    assert r.schema.simpleString() == "struct<price:double,addr:struct<city:string,zip:string>,ship:array<struct<cost:double>>>"
    assert len(r.filters) == 2
    assert pushdown.required(spark, "SELECT count(*) FROM v", schema, "v").schema.fields == []
    both = pushdown.required(spark, "SELECT a.id FROM v a JOIN v b ON a.price = b.price WHERE b.id > 1", schema, "v")
    assert both.schema.names == ["price", "id"] and both.filters == []


def test_lines(spark, tmp_path):
    good = [{"id": i, "t": "a\\n{" * (i % 3), "v": {"k": i}} for i in range(200)]
    text = "\n".join(json.dumps(x) for x in good)
    p = put(tmp_path, text + '\n{"id": 1]\n\n' + json.dumps({"id": 999}), "x.jsonl")
    for size in (64, 1000, 1 << 20):
        s = api.open(spark, p, "[*].id", rangeBytes=size)
        assert s.line_format and sorted(r.value for r in s.to_df().collect()) == [*range(200), 999]
    s = api.open(spark, p, "[*]", rangeBytes=500, inference="pessimistic")
    assert s.schema.names == ["id", "t", "v"] and s.to_df().where("v.k = 7").count() == 1


def test_files_directories_globs_gzip(spark, tmp_path):
    for i in range(3):
        put(tmp_path, {"r": [{"i": i}] * (i + 1)}, f"f{i}.json")
    with gzip.open(tmp_path / "g.json.gz", "wb") as f:
        f.write(json.dumps({"r": [{"i": 9}] * 50}).encode())
    put(tmp_path, "not read", "_SUCCESS")
    assert api.open(spark, str(tmp_path), "$.r[*]").count() == 56
    assert api.open(spark, f"{tmp_path}/f*.json", "$.r[*]").count() == 6
    assert api.open(spark, str(tmp_path / "g.json.gz"), "$.r[*].i", rangeBytes=10).to_df().count() == 50
    with pytest.raises(FileNotFoundError):
        api.open(spark, str(tmp_path / "none.json"), "$.r[*]")


def test_documents_in_a_column(spark):
    d = spark.createDataFrame([(1, '{"a":[1,2]}'), (2, None), (3, "{]"), (4, '{"a":[]}'), (5, '{"a":[3]}')], "k long, doc string")
    out = api.from_docs(d, "doc", "$.a[*]", keep=["k"])
    assert sorted((r.k, r.value) for r in out.collect()) == [(1, 1), (1, 2), (5, 3)]


def test_validate(spark, tmp_path):
    put(tmp_path, {"a": [1, {"b": "}"}]}, "good.json")
    put(tmp_path, '{"a": [1, {"b": 2]}', "kind.json")
    put(tmp_path, '{"a": [1, {"b": 2}', "open.json")
    put(tmp_path, '{"a": 1}}', "extra.json")
    put(tmp_path, '{"a": "x', "string.json")
    put(tmp_path, "", "empty.json")
    for size in (5, 1 << 20):
        got = {r.file.rsplit("/", 1)[1] for r in api.validate(spark, str(tmp_path), size).collect()}
        assert got == {"kind.json", "open.json", "extra.json", "string.json", "empty.json"}


def test_fatal_closer_names_the_place(spark, tmp_path):
    p = put(tmp_path, '{"r": [{"x": 1}, {"x": 2]]}')
    with pytest.raises(Exception, match="wrong kind"):
        api.open(spark, p, "$.r[*]", schema="x long").to_df().collect()
    with pytest.raises(StructureError):
        api.open(spark, p, "$.r[*]").schema


def test_write_document_round_trip(spark, tmp_path):
    d = spark.range(1000).select("id", F.array(F.struct(F.col("id").alias("x"))).alias("a")).repartition(7, "id").sortWithinPartitions("id")
    p = str(tmp_path / "out.json")
    api.write_json_document(d, p, '{"rows": [', '], "n": 1000}')
    assert len(json.load(open(p))["rows"]) == 1000  # noqa: SIM115
    assert api.open(spark, p, "$.rows[*]", rangeBytes=3000).to_df().agg(F.sum("id")).first()[0] == 499500
    with pytest.raises(Exception, match="out.json"):
        api.write_json_document(d, p)
    empty = str(tmp_path / "empty.json")
    api.write_json_document(d.limit(0), empty)
    assert json.load(open(empty)) == []  # noqa: SIM115


def test_convert_baseline(spark, sf, tmp_path):
    p = fixtures.document(spark, sf, "catalog.json")
    assert baselines.convert_to_lines(p, "$.products[*]", str(tmp_path / "l")) == 200
    assert baselines.line_reader(spark, str(tmp_path / "l")).count() == 200


def test_flagship_and_scaling(spark, sf):
    assert workloads.w15_nested_count(spark, sf).first().n >= 0
    p = fixtures.document(spark, sf, "catalog.json")
    assert api.open(spark, fixtures.scaled(p, 3), "$.products[*]", rangeBytes=200_000).count() == 600


def test_schema_sizes_fall(spark):
    rows = {r.variant: r.row_bytes for r in workloads.w20_schema(spark, "/root/testdata/sf0.01").collect()}
    assert rows["everything"] > rows["filtered"] and rows["everything"] > rows["lazy"] and rows["everything"] > rows["paths"]


def test_tasks_do_not_carry_the_plan(spark, sf):
    from pyspark import cloudpickle

    from ptree_spark.sources.json_source import TEXT_SCHEMA, Job, PTreeReader

    s = api.open(spark, fixtures.document(spark, sf, "catalog.json"), "$.products[*]", rangeBytes=1 << 12)
    reader = PTreeReader(Job(s.tree, s.plan * 100), False, TEXT_SCHEMA)
    assert len(reader.partitions()) == 100 * len(s.plan) and len(cloudpickle.dumps(reader)) < 20_000


def test_strict_mode(spark, tmp_path):
    for name, text in (("cut.json", '{"r": [{"x": 1}, {"x": 2}'), ("twice.json", '{"r": [{"x": 1, "x": 2, "y": 1}]}')):
        p = put(tmp_path, text, name)
        assert api.open(spark, p, "$.r[*].x;$.r[*].y", schema="x long, y long").to_df().count() >= 1
        with pytest.raises(Exception, match="open brackets|repeated keys"):
            api.open(spark, p, "$.r[*].x;$.r[*].y", schema="x long, y long", mode="strict").to_df().collect()


def test_notes(spark, tmp_path):
    p = put(tmp_path, {"a": list(range(500))})
    assert "no place to cut" in api.open(spark, p, "$", rangeBytes=100, partitioner="none").notes()[0]


def test_footprint_is_small(spark, sf):
    s = api.open(spark, fixtures.document(spark, sf, "catalog.json"), "$.products[*]", rangeBytes=10_000)
    assert s.measures()["footprint"] < 300_000 and "ranges:" in s.explain()


def test_driver_reads_small_blocks(spark, tmp_path, monkeypatch):
    """Inference and conversion on the driver index a megabyte at once."""
    from ptree_spark.operators.baselines import convert_to_lines
    from ptree_spark.plans import ranges

    text = b'{"p":[' + b",".join(b'{"id":%d,"t":"%s"}' % (i, b"x" * 900) for i in range(6000)) + b"]}"
    (tmp_path / "d.json").write_bytes(text)
    sizes, known = [], ranges.indexed
    monkeypatch.setattr(ranges, "indexed", lambda raw, **o: (sizes.append(len(raw)), known(raw, **o))[1])
    assert api.open(spark, str(tmp_path / "d.json"), "$.p[*]", sampleRecords=5000).schema.names == ["id", "t"]
    assert convert_to_lines(str(tmp_path / "d.json"), "$.p[*]", str(tmp_path / "l")) == 6000
    assert max(sizes) < 2 << 20 < len(text) // 2
