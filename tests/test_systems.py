"""Systems against each other: what they are compared by is done by tasks."""

import os

import pytest

from ptree_spark import api, fixtures
from ptree_spark.operators import baselines, workloads
from ptree_spark.plans import ranges


def lines_in(folder):
    return b"".join((folder / n).read_bytes() for n in sorted(os.listdir(folder)) if n.startswith("part-"))


def refuse(*_, **__):
    raise AssertionError("the driver does this by itself")


@pytest.mark.parametrize("file, query, head", [(*workloads.DATA["catalog"], 1 << 20), (*workloads.DATA["ledger"], 1 << 20), ("moved.json", "$.rows[*]", 1 << 12)])
def test_tasks_convert_to_the_same_lines(spark, sf, tmp_path, monkeypatch, file, query, head):
    """Also where starts are guessed wrong; the driver reads no record."""
    monkeypatch.setitem(api.OPTIONS, "headBytes", head)
    path = fixtures.document(spark, sf, file)
    n = baselines.convert_to_lines(path, query, str(tmp_path / "alone"))
    monkeypatch.setattr(ranges, "range_rows", refuse)
    assert baselines.convert_to_lines(path, query, str(tmp_path / "tasks"), spark, 20_000) == n > 100
    assert len([x for x in os.listdir(tmp_path / "tasks") if x.startswith("part-")]) > 1
    assert lines_in(tmp_path / "tasks") == (tmp_path / "alone").read_bytes()


@pytest.mark.parametrize("file, query", [*workloads.DATA.values(), ("prose.json", "$.documents[*]"), ("kin.json", "$.products[*]..id")])
def test_tasks_decode_the_same_matches(spark, sf, file, query):
    path = fixtures.document(spark, sf, file)
    assert baselines.count_decoded(spark, path, query, 20_000) == sum(1 for _ in baselines.decoded(path, query)) > 0


def test_a_piece_that_begins_in_a_string_is_cut_exactly(spark, tmp_path):
    """The text looks as if it began outside of the string."""
    record = '{"t":"' + '\\",\\"a\\":{},' * 3000 + '"}'
    (tmp_path / "d.json").write_text('{"p":[' + ",".join([record] * 7) + '],"q":[1]}')
    for piece in (1000, 5001, 20_000):
        assert baselines.count_decoded(spark, str(tmp_path / "d.json"), "$.p[*]", piece) == 7


def test_comparison_leaves_no_document_to_the_driver(spark, sf, monkeypatch):
    monkeypatch.setattr(baselines, "decoded", refuse)
    monkeypatch.setattr(ranges, "range_rows", refuse)
    path, query = fixtures.document(spark, sf, "catalog.json"), "$.products[*]"
    got = {s: (x, n) for _, s, x, n, _ in baselines.compare(spark, {"catalog": (path, query)}, "")}
    assert got == {"engine": ("direct", 200), "line reader": ("converted", 200), "text and path reader": ("converted", 200), "geographic reader": ("unsupported", 0)}


def test_lines_are_counted_without_keeping_them(spark, tmp_path, monkeypatch):
    """Broken lines are rows as well."""
    from pyspark.sql import DataFrame

    monkeypatch.setattr(DataFrame, "cache", refuse)
    monkeypatch.setattr(DataFrame, "persist", refuse)
    (tmp_path / "l").write_text('{"a":1}\n{"a":\n\nno\n{"a":"x","b":[1]}\n')
    assert baselines._rows_of_lines(spark, str(tmp_path / "l"), "$") == 4
    (tmp_path / "c").write_text('{"id":1,"claims":{"P1":[{"snak":{"v":1}},{"snak":{"v":2}}],"P2":[{"snak":{"v":3}}]}}\n{"id":2,"claims":{}}\n{"id"\n')
    assert baselines._rows_of_lines(spark, str(tmp_path / "c"), "[*].claims..snak") == 3


def test_ranges_of_the_comparison_grow_with_the_document(spark, sf, monkeypatch):
    """Eight for each core; ranges of a fixed size make ever more tasks."""
    sizes = []
    monkeypatch.setattr(baselines, "list_files", lambda p: [(p, 64 << 30)])
    monkeypatch.setattr(baselines, "read_geojson", lambda s, p, n: sizes.append(n) or spark.range(1).selectExpr("id AS geometry"))
    baselines._systems(spark, "a.geojson", "$.features[*]", "")["geographic reader"][0]()
    assert sizes == [(8 << 30) // spark.sparkContext.defaultParallelism]
