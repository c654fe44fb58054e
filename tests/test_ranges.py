"""Partitioning: summaries, their algebra, speculation, and that rows never depend on how a file is cut."""

import json

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pyspark.errors import PySparkException

from ptree_spark.errors import SpeculationError
from ptree_spark.functions.walker import local_rows
from ptree_spark.plans import ranges
from ptree_spark.plans.ptree import tree_of
from ptree_spark.plans.ranges import Range, Summary, apply_summary, both_summaries, compose, cut_ranges, end_frames, frames_text, key_census, local_full, pick_anchor_keys, prune_ranges, range_rows, resolve, speculate, start_from, summarise_range
from ptree_spark.sources.files import Blocks, lines, list_files


def full_plan(path, tree, size):
    """The full pass without Spark."""
    n = len(open(path, "rb").read())
    cuts = cut_ranges([(path, n)], size)
    with Blocks(path) as f:
        rows = []
        for name, part, lo, hi in cuts:
            both = both_summaries(f, lo, hi)
            rows.append({"file": name, "part": part, "lo": lo, "hi": hi, "outside": both[0], "inside": both[1]})
        starts = [(0, ())]
        for _, part, lo, hi, frames, state in resolve(rows):
            if part and (got := start_from(f, lo, frames, state, tree.split_frames, hi)):
                starts.append(got)
    ends = [s[0] for s in starts[1:]] + [n]
    return [Range(path, i, s, e, fr) for i, ((s, fr), e) in enumerate(zip(starts, ends))]


def rows_of(plan, tree, block=1 << 16):
    return [x for r in plan for x in range_rows(r, tree, block=block) if not isinstance(x, tuple)]


keys = st.sampled_from(["a", "b", "p", 'q"', "é"])
scalars = st.one_of(st.none(), st.integers(-9, 99999), st.text('xy"\\{}[]:,é\U0001f600', max_size=9))
values = st.recursive(scalars, lambda x: st.one_of(st.lists(x, max_size=4), st.dictionaries(keys, x, max_size=4)), max_leaves=12)
documents = st.fixed_dictionaries({"a": values, "p": st.lists(st.dictionaries(keys, values, max_size=4), min_size=1, max_size=8), "z": values})


@settings(max_examples=150, deadline=None)
@given(documents, st.integers(7, 80), st.sampled_from(["$.p[*]", "$.p[*].a", "$..b", "$.p[*].a[*]", "$.p[?(@.a != null)].b", "$"]), st.sampled_from([None, 1]))
def test_rows_do_not_depend_on_ranges(tmp_path_factory, doc, size, q, indent):
    path = str(tmp_path_factory.mktemp("d") / "doc.json")
    raw = json.dumps(doc, ensure_ascii=False, indent=indent).encode()
    with open(path, "wb") as f:
        f.write(raw)
    tree = tree_of(q)
    plan = full_plan(path, tree, size)
    assert rows_of(plan, tree, block=32) == local_rows(raw, tree)
    assert rows_of(prune_ranges(plan, tree), tree) == local_rows(raw, tree)
    for a, b in zip(plan, plan[1:]):
        assert end_frames(a, tree) == b.frames


def test_summaries_of_three_parts():
    """An element cut behind a key, then a nested object cut open."""
    a = '{"total": 2, "products": [{"id": 1, "productId": '
    b = '15, "locations": [{"id": 3, "address": {"street": "s"}}]}, {"id": 2, "productId": 7, "locations": [{"id": 4, "address": {"street": "t", '
    c = '"city": "u"}}]}]}'
    with open("/tmp/ptree_three_parts.json", "w") as f:
        f.write(a + b + c)
    with Blocks("/tmp/ptree_three_parts.json") as f:
        n = [0, len(a), len(a + b), len(a + b + c)]
        s = [summarise_range(f, n[i], n[i + 1], False) for i in range(3)]
    one = apply_summary((), s[0])
    two = apply_summary(one, s[1])
    assert frames_text(one) == "{ products [ { productId"
    assert [k for k, _ in two] == list("{[{[{{") and [k for _, k in two][:4] == ["products", None, "locations", None]
    assert s[2].closers == "}}]}]}" and apply_summary(two, s[2]) == ()


frames = st.lists(st.tuples(st.just("{"), st.sampled_from(["k", "l"])), max_size=3).map(tuple)
summaries = st.builds(Summary, st.text("}", max_size=3), st.sampled_from([None, "m", "n"]), frames, st.just(False))


@given(summaries, summaries, summaries)
def test_composition_is_associative(a, b, c):
    assert compose(compose(a, b), c) == compose(a, compose(b, c))
    assert compose(Summary(), a) == a == compose(a, Summary())


def test_census_and_anchors(tmp_path):
    doc = {"total": 1, "products": [{"id": i, "name": "n", "locations": [{"id": 1, "address": {"city": "c"}}]} for i in range(50)]}
    census = key_census(json.dumps(doc).encode())
    assert census["city"] == {(("{", "products"), ("[", None), ("{", "locations"), ("[", None), ("{", "address"), ("{", None)): 50}
    assert len(census["id"]) == 2
    anchors = pick_anchor_keys(census, tree_of("$.products[*]"))
    assert "id" not in anchors and {"name", "city", "address", "locations"} <= set(anchors) and "total" not in anchors


@pytest.mark.parametrize("votes", [1, 3])
def test_speculation_is_right_on_regular_documents(tmp_path, votes):
    doc = {"total": 1, "products": [{"id": i, "name": f'n"{i}', "loc": [{"city": "c" * (i % 7)}], "o": {"id": 5}, "offers": [{"cost": i, "delivery": {"day": i, "ship": "s"}}] * (i % 9)} for i in range(300)], "footer": {"n": 1}}
    path = str(tmp_path / "d.json")
    raw = json.dumps(doc).encode()
    with open(path, "wb") as f:
        f.write(raw)
    for q in ("$.products[*]", "$.products[*].loc[*]", "$.products[*].offers[*].delivery", "$.products[*].id"):
        tree = tree_of(q)
        anchors = pick_anchor_keys(key_census(raw[:6000]), tree)
        with Blocks(path) as f:
            starts = [(0, ())] + [g[:2] for lo in range(700, len(raw), 700) if (g := speculate(f, lo, min(lo + 700, len(raw)), anchors, tree.split_frames, votes))]
        plan = [Range(path, i, s, e, fr) for i, ((s, fr), e) in enumerate(zip(starts, [s[0] for s in starts[1:]] + [len(raw)]))]
        assert len(plan) > 10 and rows_of(plan, tree) == local_rows(raw, tree)
        assert all(end_frames(a, tree) == b.frames for a, b in zip(plan, plan[1:]))


def test_pruning_keeps_equal_paths_of_other_records(tmp_path):
    """Inside another record's part of the same name is not the same place; a part of the root is."""
    doc = {"other": [{"x": "y" * 30}] * 40, "p": [{"a": [{"v": i}], "b": [{"w": "z" * 50}] * 6} for i in range(40)]}
    path = str(tmp_path / "d.json")
    raw = json.dumps(doc).encode()
    with open(path, "wb") as f:
        f.write(raw)
    tree = tree_of("$.p[*].a[*]")
    plan = full_plan(path, tree, 150)
    left = prune_ranges(plan, tree)
    assert rows_of(left, tree) == local_rows(raw, tree) and len(local_rows(raw, tree)) == 40
    assert 0 < len(plan) - len(left) <= 1 + 40 * 40 // 150


def test_lines_of_ranges(tmp_path):
    text = b"".join(b"%d" % i * (i % 5 + 1) + b"\n" for i in range(40)) + b"last"
    p = str(tmp_path / "x.jsonl")
    with open(p, "wb") as f:
        f.write(text)
    for size in (1, 3, 7, 50, 1000):
        got = b"".join(b for lo in range(0, len(text), size) for _, b in lines(p, lo, min(lo + size, len(text)), block=8))
        assert got == text


def test_recursive_records_refuse_speculation(spark, sf):
    from ptree_spark import api, fixtures

    with pytest.raises(SpeculationError):
        api.open(spark, fixtures.document(spark, sf, "kin.json"), "$.products[*]", rangeBytes=1 << 12, partitioner="speculative").plan


def test_wrong_guess_fails_loudly(spark, tmp_path, monkeypatch):
    """A key that moves to another depth behind the head: the check must see it."""
    from ptree_spark import api

    head = [{"id": i, "mark": "m" * 20} for i in range(40)]
    tail = [{"id": i, "deep": [{"deeper": {"mark": "m" * 20, "x": [1, 2]}}]} for i in range(200)]
    p = tmp_path / "shift.json"
    p.write_text(json.dumps({"rows": head + tail}))
    o = {"rangeBytes": 1500, "headBytes": 1000}
    with pytest.raises((SpeculationError, PySparkException), match="guessed"):  # by the task that reads the range before
        api.open(spark, str(p), "$.rows[*]", partitioner="speculative", **o).to_df().count()
    with pytest.raises(SpeculationError):
        api.open(spark, str(p), "$.rows[*]", partitioner="speculative", verify="before", **o).to_df().count()
    s = api.open(spark, str(p), "$.rows[*]", partitioner="auto", **o)
    assert s.run(lambda x: x.to_df().count()) == 240 and not s.speculated
    unprobed = api.open(spark, str(p), "$.rows[*]", partitioner="auto", **o)
    monkeypatch.setattr(api, "PROBED_RANGES", 1)  # the first range alone, which is right
    assert unprobed.plan and unprobed.speculated and unprobed.count() == 240 and not unprobed.speculated
    wrong = api.open(spark, str(p), "$.rows[*]", partitioner="speculative", **o).verify().collect()
    assert wrong and all(r.guessed != r.found for r in wrong)


def test_grouped_resolution_equals_fold(spark, sf):
    from ptree_spark import api, fixtures
    from ptree_spark.plans import ranges
    from ptree_spark.sources.files import list_files

    api.install(spark)
    files = list_files(fixtures.document(spark, sf, "catalog.json"))
    tree = tree_of("$.products[*]")
    a = ranges.plan_full(spark, files, tree, 20_000)
    b = ranges.plan_full(spark, files, tree, 20_000, driver_ranges=3)
    c = ranges.plan_full(spark, files, tree, 20_000, string_start="dual")
    assert a == b == c and len(a) > 20


@pytest.mark.parametrize("block", [1, 2, 3, 7, 30])
def test_summaries_do_not_depend_on_blocks(tmp_path, monkeypatch, block):
    doc = {"a \\\" : {": [{"k": 'q" \\', "long": ", : ] {" * 9, "m": {"n": [1, [2, "x"], {}], "": None}}, "s"], "last": {"key": {"deep": [[{"z": "\\\\"}]]}}}
    text = json.dumps(doc, indent=1).encode()
    (tmp_path / "d.json").write_bytes(text)
    with Blocks(str(tmp_path / "d.json")) as f:
        for lo in range(0, len(text), 5):
            for hi in (lo + 1, lo + 20, len(text)):
                whole = both_summaries(f, lo, min(hi, len(text)))
                with monkeypatch.context() as m:
                    m.setattr(ranges, "BLOCK", block)
                    inside = summarise_range(f, 0, lo, False).ends_in_string if lo else False
                    assert json.loads(both_summaries(f, lo, min(hi, len(text)))[inside]) == json.loads(whole[inside])


def test_wrong_side_of_a_string_is_not_read_to_the_end(tmp_path, monkeypatch):
    """Records with hardly a bracket or comma in their strings show no mark from the wrong side; the summary of a range stays near it."""
    text = b'{"rows": [' + b",".join(b'{"id":%d,"name":"n%s%d","xs":[1,2]}' % (i, b"," if i == 3500 else b"", i) for i in range(60_000)) + b"]}"
    (tmp_path / "d.json").write_bytes(text)
    monkeypatch.setattr(ranges, "LOOK", 1 << 14, raising=False)
    monkeypatch.setattr(ranges, "BLOCK", 1 << 16)
    most = 0

    class Watched(Blocks):
        def read(self, offset, n):
            nonlocal most
            most = max(most, offset + n)
            return super().read(offset, n)

    with Watched(str(tmp_path / "d.json")) as f:
        both = both_summaries(f, 100_000, 200_000)
    assert most < 200_000 + (1 << 18) < len(text)
    rows = []
    with Blocks(str(tmp_path / "d.json")) as f:
        for name, part, lo, hi in cut_ranges([(f.path, len(text))], 100_000):
            outside, inside = both_summaries(f, lo, hi)
            rows.append({"file": name, "part": part, "lo": lo, "hi": hi, "outside": outside, "inside": inside})
        # the side that is left open is summed up when the range does start there
        state = resolve(rows)[1][5]
        rows[1]["inside" if state else "outside"] = ranges.UNDECIDED
        assert len(resolve(rows)) == len(rows)
    assert ranges.UNDECIDED in both


def test_long_string_behind_a_range(tmp_path, monkeypatch):
    """A string longer than the bound, of text without marks, ends ranges as any other."""
    text = json.dumps({"rows": [{"id": i, "t": "word " * 3000, "n": {"m": i}} for i in range(20)]}).encode()
    (tmp_path / "d.json").write_bytes(text)
    monkeypatch.setattr(ranges, "LOOK", 256, raising=False)
    plan = local_full([(str(tmp_path / "d.json"), len(text))], tree_of("$.rows[*].n.m"), 2_000)
    assert len(plan) > 10
    got = [x for r in plan for x in range_rows(r, tree_of("$.rows[*].n.m")) if not isinstance(x, tuple)]
    assert [json.loads(x) for x in got] == list(range(20))


@pytest.mark.parametrize("q", ["$.footer.count", "$.footer.list[*]", "$.head.x", "$.rows[*].n", "$..count"])
def test_parts_off_the_path_are_read_in_blocks(tmp_path, monkeypatch, q):
    """A large part that no path leads to is not gathered into one buffer, and the rows stay."""
    doc = {"head": {"x": 1, "y": [1, [2]]}, "rows": [{"id": i, "n": {"m": [i, "]"]}, "t": "x, y"} for i in range(2000)], "footer": {"count": 7, "list": [1, {"z": 2}, []]}}
    text = json.dumps(doc).encode()
    (tmp_path / "d.json").write_bytes(text)
    tree, sizes, known = tree_of(q), [], ranges.indexed
    monkeypatch.setattr(ranges, "indexed", lambda raw, **o: (sizes.append(len(raw)), known(raw, **o))[1])
    got = [x for x in range_rows(Range(str(tmp_path / "d.json"), 0, 0, len(text), ()), tree, block=2000) if not isinstance(x, tuple)]
    assert got == local_rows(text, tree)
    if q != "$..count":
        assert max(sizes) < 10_000 < len(text) // 8


#: Queries that summarise ranges of a derived document, with the document.
SUMMARISED = [
    ("w13_atlas_full_optimistic", "atlas.geojson"),
    ("w13_atlas_full_pessimistic", "atlas.geojson"),
    ("w13_ledger_full_optimistic", "ledger.json"),
    ("w13_ledger_full_pessimistic", "ledger.json"),
    ("w14_geo_join", "entities.json"),
    ("w04_snak", "entities.json"),
    ("w13_footprints_full_pessimistic", "footprints.geojson"),
    ("w13_full_pessimistic", "catalog.json"),
    ("census_catalog", "catalog.json"),
    ("validate_documents", "kin.json"),
]


@pytest.mark.parametrize("query, name", SUMMARISED, ids=[q for q, _ in SUMMARISED])
def test_no_range_of_a_document_is_read_far_beyond_its_end(spark, sf, monkeypatch, query, name):
    """Whichever side of a string a range is taken to start on: so what a task holds does not grow with the document behind its range."""
    from ptree_spark import fixtures

    monkeypatch.setattr(ranges, "LOOK", 1 << 12, raising=False)
    monkeypatch.setattr(ranges, "BLOCK", 1 << 12, raising=False)
    path = fixtures.document(spark, sf, name)
    size, rows, behind, held = list_files(path)[0][1], [], 0, 0

    class Watched(Blocks):
        def read(self, offset, n):
            nonlocal behind, held
            got = super().read(offset, n)
            behind, held = max(behind, offset + len(got) - hi), max(held, len(got))
            return got

    with Watched(path) as f:
        for _, part, lo, hi in cut_ranges([(path, size)], size // 12):
            outside, inside = both_summaries(f, lo, hi)
            rows.append({"file": path, "part": part, "lo": lo, "hi": hi, "outside": outside, "inside": inside})
    assert behind <= 1 << 13 and held <= 1 << 13 and size > 1 << 14
    assert len(resolve(rows)) == len(rows) >= 12


def test_a_census_decodes_each_key_once(monkeypatch):
    """By the census of a whole document (census_catalog), a name or path that recurs costs no more than a count."""
    calls = []
    monkeypatch.setattr(ranges, "plain_key", lambda raw: calls.append(raw) or raw.decode())
    doc = b'{"p": [' + b",".join(b'{"id": %d, "o": [{"cost": 1}, {"cost": 2}]}' % i for i in range(1000)) + b"]}"
    got = ranges.key_census(doc)
    row = (("{", "p"), ("[", None), ("{", None))
    inner = (*row[:2], ("{", "o"), ("[", None), ("{", None))
    assert got == {"p": {(("{", None),): 1}, "id": {row: 1000}, "o": {row: 1000}, "cost": {inner: 2000}}
    assert len(calls) == 4


def test_a_reader_holds_little_beside_the_records(tmp_path):
    """Small records: what is held is the index of one block."""
    import tracemalloc

    one = b'{"type":"Feature","properties":{"line":%d,"flag":"N"},"geometry":{"type":"Polygon","coordinates":[[[1.0,2.0],[2.0,2.0],[2.0,3.0],[1.0,3.0],[1.0,2.0]]]}}'
    data = b'{"features": [' + b",\n".join(one % i for i in range(80_000)) + b"]}"
    (tmp_path / "f.json").write_bytes(data)
    tracemalloc.start()
    try:
        rows = sum(not isinstance(x, tuple) for x in range_rows(Range(str(tmp_path / "f.json"), 0, 0, len(data), ()), tree_of("$.features[*]")))
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert rows == 80_000
    assert peak < 180 << 20, peak
