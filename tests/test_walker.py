"""The row parser against decoding the whole document, on fixed and random documents."""

import io
import json

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from ptree_spark.errors import StructureError
from ptree_spark.functions.structidx import StructIndex
from ptree_spark.functions.walker import Counters, Walker, local_rows
from ptree_spark.operators.baselines import _decoded, _Window, automaton_parallel, automaton_sequential, decoded, evaluate, incremental_decode, on_pieces, serial_tree, structural_local, whole_document_path
from ptree_spark.plans.pathlang import lex_path
from ptree_spark.plans.ptree import tree_of
from pyspark.sql import types as T

keys = st.sampled_from(["a", "b", "c", "d\"q", "é", "a\\b"])
scalars = st.one_of(st.none(), st.booleans(), st.integers(-5, 5), st.floats(allow_nan=False, allow_infinity=False, width=32), st.text('ab"\\{}[]:,é\U0001f600\n', max_size=6))
docs = st.recursive(scalars, lambda x: st.one_of(st.lists(x, max_size=4), st.dictionaries(keys, x, max_size=4)), max_leaves=25)
QUERIES = ["$", "$.a", "[*]", "$.a[*]", "[*].a", "$..a", "$..b", "[*]..c", "$.a..b", "$[?(@.a > 1)]", "$.a[?(@.b == 'x')].c", "$.b(?(@.a != null))", "[*][*]"]


def rows(doc, q, **dump):
    return [json.loads(x) for x in local_rows(json.dumps(doc, **dump).encode(), tree_of(q))]


@settings(max_examples=300, deadline=None)
@given(docs, st.sampled_from(QUERIES), st.sampled_from([{}, {"indent": 2}, {"ensure_ascii": False}, {"separators": (",", ":")}]))
def test_equals_whole_document(doc, q, dump):
    assert rows(doc, q, **dump) == list(evaluate(doc, lex_path(q)))


def products(n=6):
    return {
        "total": n,
        "products": [
            {"head": i, "id": i, "categoryId": 10 + i % 3, "price": 900 + i, "labels": [{"id": "a"}, {"id": "b"}], "offers": [{"cost": i * 1.5, "delivery": {"secondDay": i + 0.5}}, {"cost": 2, "delivery": {"secondDay": None}}], "tail": i}
            for i in range(n)
        ],
        "footer": {"count": n},
    }


def test_multi_path_record():
    q = ["$.products[?(@.categoryId==11)].id", "$.products[*].price", "$.products[*]..secondDay", "$.products[*].offers[*].cost"]
    got = [json.loads(x) for x in local_rows(json.dumps(products()).encode(), tree_of(q))]
    assert got == [{"id": i, "price": 900 + i, "offers": [{"cost": i * 1.5}, {"cost": 2}], "secondDay": [i + 0.5, None]} for i in (1, 4)]


def test_nested_matches_in_order():
    assert rows({"a": {"a": {"a": 1}}}, "$..a") == [{"a": {"a": 1}}, {"a": 1}, 1]


def test_early_stop_and_counts():
    """An early filter reads fewer values than a late one; a count builds none."""
    raw = json.dumps(products(200)).encode()
    skipped = {}
    for key in ("head", "tail"):
        c = Counters()
        local_rows(raw, tree_of(f"$.products[?(@.{key} == 7)]"), c)
        skipped[key] = c["bytes_skipped"]
    assert skipped["head"] > skipped["tail"]
    c = Counters()
    assert len(local_rows(raw, tree_of("$.products[*]").prune(T.StructType([])), c)) == 200 and "values" not in c


def test_permissive():
    assert local_rows(b'[1 2, 3 "x" {"a":1 "b":2} {"a":3}]', tree_of("[*]")) == [b"1", b"2", b"3", b'"x"', b'{"a":1 ,"b":2}', b'{"a":3}']
    assert local_rows(b'[{"a":1 "b":2}]', tree_of("[*].a;[*].b")) == [b'{"a":1,"b":2}']
    assert local_rows(b"\xef\xbb\xbf[1]", tree_of("[*]")) == [b"1"]
    assert local_rows(b"", tree_of("[*]")) == [] and local_rows(b"7", tree_of("$.a")) == []
    assert local_rows(b'[{"a":1,"a":2}]', tree_of("[*].a;[*].b")) == [b'{"a":1}']


def test_truncated_tail_keeps_finished_records():
    whole = json.dumps({"p": [{"x": 1, "y": "q"}, {"x": 2, "y": "r"}]}).encode()
    second = whole.index(b'{"x": 2')
    for cut in range(second, len(whole)):
        got = local_rows(whole[:cut], tree_of("$.p[*]"))
        assert got[:1] == [b'{"x": 1, "y": "q"}'] and len(got) == (2 if cut >= whole.rindex(b"}]") + 1 else 1)


@pytest.mark.parametrize("bad, at", [(b'{"a":[1}', 7), (b'[1,{"b":2]', 9), (b"[1]]", 3)])
def test_wrong_closer_is_fatal(bad, at):
    with pytest.raises(StructureError) as e:
        local_rows(bad, tree_of("[*]"))
    assert e.value.offset == at


def test_structural_index_strings():
    raw = b'{"a\\"}":"{\\\\","b":[1]}'
    ix = StructIndex(raw)
    assert bytes(ix.code.tolist()) == b'{":",":[]}' and ix.match[0] == len(ix.code) - 1


def test_local_baselines_agree():
    raw = json.dumps(products()).encode()
    want = [x for p in products()["products"] for x in p["labels"]]
    q = "$.products[*].labels[*]"
    assert whole_document_path(raw, q) == want == [json.loads(x) for x in automaton_sequential(raw, q)]
    assert [x for p in incremental_decode(raw, "products") for x in p["labels"]] == want


def test_decoding_one_by_one_is_decoding_whole(tmp_path):
    doc = {"total": 1, "other": {"products": [7]}, "products": [*products()["products"], 12, -3.5, "x", None], "footer": {"count": [1, 2]}}
    (tmp_path / "d.json").write_bytes(json.dumps(doc, ensure_ascii=False, indent=2).encode())
    (tmp_path / "a.json").write_bytes(json.dumps(doc["products"]).encode())
    (tmp_path / "a.jsonl").write_bytes("".join(json.dumps(x) + "\n" for x in doc["products"]).encode())
    for q in ("$.products[*]", "$.products[*].labels[*]", "$.footer.count[*]", "$..count", "$", "$.total", "$.missing[*]"):
        assert list(decoded(str(tmp_path / "d.json"), q)) == whole_document_path((tmp_path / "d.json").read_bytes(), q)
    for name in ("a.json", "a.jsonl"):
        assert list(decoded(str(tmp_path / name), "[*].labels[*]")) == whole_document_path((tmp_path / "a.json").read_bytes(), "[*].labels[*]")


@pytest.mark.parametrize("block", [1, 5, 64])
def test_decoding_in_small_windows(block):
    text = json.dumps({"a": [1, 234567, "q\"é", {"b": [2.25e3]}, True], "z": 99}, ensure_ascii=False, indent=1)
    tokens = lex_path("$.a[*]")
    assert list(_decoded(_Window(io.StringIO(text), block), tokens)) == list(evaluate(json.loads(text), tokens))


@pytest.mark.parametrize("way", ["structural", "serial tree", "whole document", "automaton"])
def test_pieces_are_documents(spark, tmp_path, monkeypatch, way):
    """Every single-machine way on pieces of a document gives what it gives on the whole, and no piece is much larger than asked for."""
    raw = json.dumps({"total": 1, **products(200), "footer": {"count": 1, "list": [1, 2, {"x": "}"}]}}, indent=1).encode()
    (tmp_path / "d.json").write_bytes(raw)
    q, most = "$.products[*].labels[*]", 6_000

    def run(text):
        assert len(text) < most
        json.loads(text)
        out = {"structural": structural_local, "serial tree": lambda t, p: evaluate(serial_tree(t), lex_path(p)), "whole document": whole_document_path, "automaton": lambda t, p: automaton_parallel(t, p, run=map)}[way](text, q)
        return [{"id": str(v["id"]), "name": v.get("name")} for v in (json.loads(x) if isinstance(x, bytes) else x for x in out)]

    got = on_pieces(spark, str(tmp_path / "d.json"), "$.products[*]", run, piece=3_000).collect()
    want = [x for p in products(200)["products"] for x in p["labels"]]
    assert len(raw) > 5 * most and sorted((r.id, r.name) for r in got) == sorted((str(x["id"]), x.get("name")) for x in want)


def test_whole_rows_need_no_tokens_of_their_own():
    """What stands within a row is not listed, where rows are taken whole; broken ends give the same rows."""
    record = b'{"a":[1,{"b":"x,]}"},[]],"c":{"d":null}}'
    text = b'{"n":{"p":[3]},"p":[' + b", ".join([record, b"7", b'"s"', b"[[1],2]", record]) + b'],"q":[' + record + b"]}"
    index = StructIndex(text)
    for query, rows in (("$.p[*]", 5), ("$.p[*].a[*]", 6), ("$.p[*].c", 2), ("$.p[?(@.c==1)]", 3)):
        w = Walker(tree_of(query), index)
        assert len(list(w.rows())) == rows
        assert (w.n < len(index.code) // 2) == (query == "$.p[*]")
    for cut in range(len(text)):
        whole = [json.dumps(json.loads(x)) for x in local_rows(text[:cut], tree_of("$.p[*]"))]
        assert whole == [json.dumps(x) for x in json.loads(text)["p"]][: len(whole)]
