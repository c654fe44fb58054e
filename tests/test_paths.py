"""Lexing, filters, trees, projector and split node."""

import pytest
from hypothesis import given
from hypothesis import strategies as st

from ptree_spark.errors import PathError
from ptree_spark.plans.pathlang import ArrayAny, Descend, Key, lex_path
from ptree_spark.plans.predicate import Compiled, parse_filter, register_predicate, to_sql
from ptree_spark.plans.ptree import build_tree, tree_of


def test_lex_token_kinds():
    assert lex_path("$.a[*]..b") == [Key("a"), ArrayAny(), Descend("b")]
    assert lex_path("[*].a") == [ArrayAny(), Key("a")]
    assert lex_path("$") == []
    assert lex_path("$.'odd key'[*]")[0] == Key("odd key")
    t = lex_path("$.p[*].address(?(@.city == Seattle))")
    assert isinstance(t[2], Key) and t[2].filter is not None


@pytest.mark.parametrize("q", ["$.a[0]", "$.a[", "$.", "", "$.a(?(@.x == 1)", "$.a[?(@.x = 1)]", "$x", "$.a[?(1 == 2)]", "$.a[?(nope(@.x))]"])
def test_lex_refuses(q):
    with pytest.raises(PathError):
        lex_path(q)


@pytest.mark.parametrize(
    "q, split",
    [
        ("$.products[*]", (("{", "products"), ("[", None))),
        ("$.products[*].offers[*]", (("{", "products"), ("[", None), ("{", "offers"), ("[", None))),
        ("$.products[?(@.price > 950)].offers[*]", (("{", "products"), ("[", None))),
        ("$.products[*].origin(?(@.nation != null))", (("{", "products"), ("[", None), ("{", None))),
        ("[*].claims..snak", (("[", None), ("{", "claims"))),
        ("$.footer", (("{", None),)),
        ("$", ()),
    ],
)
def test_split_node(q, split):
    assert build_tree(q).split_frames == split


def test_merge_and_projector():
    t = tree_of(["$.products[?(@.categoryId==11)].id", "$.products[*].price", "$.products[*]..secondDay", "$.products[*].offers[*].cost"])
    assert t.tokens() == [("root", None), ("object", None), ("key", "products"), ("array", None), ("object", None)]
    assert set(t.projector.keys) == {"id", "price", "offers"} and set(t.projector.desc) == {"secondDay"}
    assert t.projector.filter is not None and t.split_path[-1] == ("array", None)
    assert "projector" in t.explain()


def test_merge_rules():
    wide = tree_of(["$.a[*].b", "$.a[*].b.c"])
    assert wide.projector.keys == {} and wide.projector.leaf
    both = tree_of(["$.a[?(@.x > 1)].b", "$.a[?(@.y > 1)].c"])
    assert both.projector.filter.op == "and"
    with pytest.raises(PathError):
        tree_of(["$.a.b", "$.a[*]"])
    with pytest.raises(PathError):
        tree_of(["$.a[*].b", "$.a[*]..b"])


def verdict(text, **values):
    s = Compiled(parse_filter(text)).start()
    last = None
    for k, v in values.items():
        last = s.feed((k,), v)
    return last, s.finish()


def test_incremental_verdicts():
    assert verdict("@.a == 1 && @.b == 2", a=2) == (False, False)
    assert verdict("@.a == 1 || @.b == 2", a=1) == (True, True)
    assert verdict("@.a == 1 && @.b == 2", a=1) == (None, True)  # missing operand keeps
    assert verdict("@.a == 1 && @.b != null", a=1) == (None, False)
    assert verdict("!(@.a == 1)", a=1) == (False, False)
    assert verdict("@.a < 'x'", a=3)[1] is False
    assert verdict("@.a <= 3 && (@.b >= 2.5 || @.c == true)", a=3, c=True) == (True, True)
    assert verdict("@.a == null", a=None) == (True, True)


def test_user_predicate():
    register_predicate("even", lambda v: None if v is None else v % 2 == 0)
    assert verdict("even(@.a)", a=4) == (True, True)
    assert verdict("even(@.a)", a=3) == (False, False)


def test_to_sql():
    assert to_sql(parse_filter("@.a == 1 && @.b != null"), False) == "((`a` = 1) AND (`b` IS NOT NULL))"


atoms = st.builds(lambda v, op, c: f"@.{v} {op} {c}", st.sampled_from("abc"), st.sampled_from(["==", "!=", "<", "<=", ">", ">="]), st.integers(0, 3))
exprs = st.recursive(atoms, lambda e: st.one_of(st.builds(lambda x, y, o: f"({x} {o} {y})", e, e, st.sampled_from(["&&", "||"])), e.map(lambda x: f"!({x})")), max_leaves=6)


@given(exprs, st.permutations("abc"), st.lists(st.integers(0, 3), min_size=3, max_size=3))
def test_early_verdict_is_final(text, order, values):
    """Whatever the order in which values come, an early verdict equals that on the complete object."""
    val = dict(zip("abc", values))
    s = Compiled(parse_filter(text)).start()
    seen = [v for k in order if (v := s.feed((k,), val[k])) is not None]
    py = text.replace("&&", " and ").replace("||", " or ").replace("!(", " not (").replace("@.", "")
    want = eval(py, {}, val)  # noqa: S307
    assert s.finish() == want and all(v == want for v in seen)
