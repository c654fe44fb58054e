"""Filters on objects: parsing, incremental three-valued evaluation, rendering as Spark columns.

A verdict is True, False or None (not yet known). A value is fed as soon as it is read and the verdict moves up only along the
operators above its variable. At the end of an object an unknown verdict counts as true: rows are kept unless a filter is false.
"""

from __future__ import annotations

import json
import operator
import re
from collections.abc import Callable
from dataclasses import dataclass, field

from ptree_spark.errors import PathError

COMPARE = {"==": operator.eq, "!=": operator.ne, "<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}
_TOKEN = re.compile(r"""\s*(?:(?P<op>==|!=|<=|>=|<|>|&&|\|\||!|\(|\)|,)|(?P<var>@(?:\.[A-Za-z_$][\w$:-]*)+)|(?P<str>"(?:[^"\\]|\\.)*"|'(?:[^'\\]|\\.)*')|(?P<num>-?\d+(?:\.\d+)?(?:[eE][+-]?\d+)?(?![\w.]))|(?P<word>[A-Za-z_][\w.:-]*))""")
#: Named predicates on whole values, usable in filters as name(@.field, constants...).
REGISTRY: dict[str, Callable[..., bool | None]] = {}


def register_predicate(name: str, fn: Callable[..., bool | None]) -> None:
    """fn(value, *constants) -> True, False or None; workers must be able to import or unpickle it."""
    REGISTRY[name] = fn


@dataclass(frozen=True)
class Var:
    path: tuple[str, ...]


@dataclass(frozen=True)
class Const:
    value: object


@dataclass(frozen=True)
class Compare:
    op: str
    left: Var | Const
    right: Var | Const


@dataclass(frozen=True)
class Call:
    name: str
    var: Var
    args: tuple
    fn: Callable = field(compare=False)


@dataclass(frozen=True)
class Not:
    item: object


@dataclass(frozen=True)
class Many:
    op: str  # and, or
    items: tuple


@dataclass(frozen=True)
class Member:
    """SQL's IN, and null tests, which only push-down makes."""

    var: Var
    values: tuple


@dataclass(frozen=True)
class Present:
    var: Var
    wanted: bool


def parse_filter(text: str):
    """The expression tree of the text between ?( and )."""
    at, toks = 0, []
    while text[at:].strip():
        m = _TOKEN.match(text, at)
        if not m or m.end() == at:
            raise PathError("filter not understood", text, at)
        toks.append((m.lastgroup, m.group(m.lastgroup), at))
        at = m.end()
    pos = 0

    def peek(v=None):
        return pos < len(toks) and (v is None or toks[pos][1] == v and toks[pos][0] == "op")

    def take(v=None):
        nonlocal pos
        if not peek(v):
            raise PathError(f"expected {v or 'more'}", text, toks[pos][2] if pos < len(toks) else len(text))
        pos += 1
        return toks[pos - 1]

    def many(op, sign, below):
        items = [below()]
        while peek(sign):
            take(sign)
            items.append(below())
        return items[0] if len(items) == 1 else Many(op, tuple(items))

    def either():
        return many("or", "||", both)

    def both():
        return many("and", "&&", unary)

    def unary():
        if peek("!"):
            take("!")
            return Not(unary())
        if peek("("):
            take("(")
            inner = either()
            take(")")
            return inner
        left = operand()
        if isinstance(left, Call):
            return left
        if pos < len(toks) and toks[pos][1] in COMPARE:
            op = take()[1]
            right = operand()
            if isinstance(left, Const) and isinstance(right, Const):
                raise PathError("comparison without a field", text)
            return Compare(op, left, right)
        if isinstance(left, Var):  # a bare field: it is there
            return Compare("!=", left, Const(None))
        raise PathError("comparison expected", text)

    def operand():
        kind, v, where = take()
        if kind == "var":
            return Var(tuple(v[2:].split(".")))
        if kind == "str":
            return Const(json.loads(v) if v[0] == '"' else re.sub(r"\\(.)", r"\1", v[1:-1]))
        if kind == "num":
            return Const(json.loads(v))
        if kind == "word":
            if peek("("):
                if v not in REGISTRY:
                    raise PathError(f"no predicate named {v}", text, where)
                take("(")
                var, args = operand(), []
                while peek(","):
                    take(",")
                    args.append(operand().value)
                take(")")
                return Call(v, var, tuple(args), REGISTRY[v])
            return Const({"true": True, "false": False, "null": None}.get(v, v))
        raise PathError("value expected", text, where)

    out = either()
    if pos < len(toks):
        raise PathError("text after the filter", text, toks[pos][2])
    return out


def conjunction(items: list):
    flat = [y for x in items if x is not None for y in (x.items if isinstance(x, Many) and x.op == "and" else (x,))]
    return None if not flat else flat[0] if len(flat) == 1 else Many("and", tuple(flat))


def _children(e) -> tuple:
    return e.items if isinstance(e, Many) else (e.item,) if isinstance(e, Not) else ()


def variables(e) -> set[tuple[str, ...]]:
    if isinstance(e, Compare):
        return {x.path for x in (e.left, e.right) if isinstance(x, Var)}
    if isinstance(e, (Call, Member, Present)):
        return {e.var.path}
    return set().union(*map(variables, _children(e))) if e is not None else set()


def compare(op: str, a, b) -> bool | None:
    """None where the two cannot be ordered."""
    if a is None or b is None:
        return {"==": a is b, "!=": a is not b}.get(op)
    number = lambda x: isinstance(x, (int, float)) and not isinstance(x, bool)
    if number(a) != number(b) or type(a) is not type(b) and not number(a):
        return {"==": False, "!=": True}.get(op, False)
    try:
        return COMPARE[op](a, b)
    except TypeError:
        return False


class _Judge:
    def __init__(self, e, text: bool):
        self.e, self.text = e, text

    def __call__(self, v, *_):
        if v is None or isinstance(v, (bool, dict, list)) or isinstance(v, str) != self.text:
            return None
        e = self.e
        return compare(e.op, v, e.right.value) if isinstance(e, Compare) else any(compare("==", v, x) for x in e.values)


def guarded(e: Compare | Member, text: bool) -> Call:
    """A pushed comparison that only judges values of the column's own kind; others may be converted and are left to Spark."""
    return Call("pushed", e.left if isinstance(e, Compare) else e.var, (), _Judge(e, text))


_MISSING = object()


class Compiled:
    """Flattened expression: leaves by variable, each node's operator and parent."""

    def __init__(self, expr, sql: bool = False):
        self.expr, self.sql = expr, sql
        self.nodes: list[tuple] = []  # (expression, parent)
        self.uses: dict[tuple[str, ...], list[int]] = {}
        self._add(expr, -1)
        self.first_keys = {p[0] for p in self.uses}

    def _add(self, e, parent: int) -> None:
        me = len(self.nodes)
        self.nodes.append((e, parent))
        for c in _children(e):
            self._add(c, me)
        if not _children(e):
            for p in variables(e):
                self.uses.setdefault(p, []).append(me)

    def start(self) -> State:
        return State(self)


class State:
    """Values of one object so far."""

    __slots__ = ("of", "values", "known")

    def __init__(self, of: Compiled):
        self.of, self.values, self.known = of, {}, {}

    def feed(self, path: tuple[str, ...], value) -> bool | None:
        """The filter's verdict after this value; the first value of a repeated key stays."""
        if path in self.values:
            return self.known.get(0)
        self.values[path] = value
        for leaf in self.of.uses.get(path, ()):
            if (v := self._leaf(self.of.nodes[leaf][0])) is not None:
                self._settle(leaf, v)
        return self.known.get(0)

    def known_root(self) -> bool | None:
        return self.known.get(0)

    def _value(self, x):
        return x.value if isinstance(x, Const) else self.values.get(x.path, _MISSING)

    def _leaf(self, e) -> bool | None:
        if isinstance(e, Compare):
            a, b = self._value(e.left), self._value(e.right)
            if a is _MISSING or b is _MISSING:
                return None
            if self.of.sql and (a is None or b is None):
                return None
            return compare(e.op, a, b)
        v = self._value(e.var)
        if v is _MISSING:
            return None
        if isinstance(e, Present):
            return (v is not None) == e.wanted
        if isinstance(e, Member):
            return None if v is None else any(compare("==", v, x) for x in e.values)
        return e.fn(v, *e.args)

    def _settle(self, node: int, v: bool) -> None:
        while True:
            self.known[node] = v
            parent = self.of.nodes[node][1]
            if parent < 0 or parent in self.known:
                return
            e = self.of.nodes[parent][0]
            if isinstance(e, Not):
                v = not v
            elif v != (e.op == "and"):
                pass  # false ends an and, true ends an or
            elif all(self.known.get(i) is v for i, (_, p) in enumerate(self.of.nodes) if p == parent):
                pass
            else:
                return
            node = parent

    def finish(self) -> bool:
        """Verdict at the end of the object. A value that never came is null for tests of presence; other unknowns keep the row."""
        if self.of.sql:
            return self.known.get(0) is not False
        for path, leaves in self.of.uses.items():
            if path not in self.values:
                for leaf in leaves:
                    e = self.of.nodes[leaf][0]
                    if isinstance(e, Compare) and leaf not in self.known and (isinstance(e.right, Const) and e.right.value is None or isinstance(e.left, Const) and e.left.value is None):
                        self._settle(leaf, e.op == "==")
        return self.known.get(0) is not False


def to_sql(e, missing_true: bool = True) -> str:
    """The filter as a Spark SQL condition over columns of the object; unknown keeps the row if missing_true."""

    def name(v: Var) -> str:
        return ".".join(f"`{p}`" for p in v.path)

    def lit(x) -> str:
        return "NULL" if x is None else str(x).lower() if isinstance(x, bool) else repr(x) if isinstance(x, (int, float)) else "'" + str(x).replace("\\", "\\\\").replace("'", "\\'") + "'"

    def go(e) -> str:
        if isinstance(e, Compare):
            null = next((x for x in (e.left, e.right) if isinstance(x, Const) and x.value is None), None)
            if null is not None:
                v = e.left if e.right is null else e.right
                return f"({name(v)} IS {'NOT ' if e.op == '!=' else ''}NULL)"
            side = lambda x: name(x) if isinstance(x, Var) else lit(x.value)
            return f"({side(e.left)} {'=' if e.op == '==' else e.op} {side(e.right)})"
        if isinstance(e, Many):
            return "(" + f" {e.op.upper()} ".join(map(go, e.items)) + ")"
        if isinstance(e, Not):
            return f"(NOT {go(e.item)})"
        if isinstance(e, Member):
            return f"({name(e.var)} IN ({', '.join(map(lit, e.values))}))"
        if isinstance(e, Present):
            return f"({name(e.var)} IS {'NOT ' if e.wanted else ''}NULL)"
        raise PathError(f"predicate {e.name} has no SQL form")

    return f"coalesce({go(e)}, true)" if missing_true else go(e)
