"""The projection tree: what of a document is needed, where a row begins, and where a range may.

A node stands for a value. Its edges say what may follow if the value is an object (keys), an array (one element edge) or anything
(descendant keys, live at any depth below). A leaf wants its whole value.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import types as T

from ptree_spark.errors import PathError
from ptree_spark.plans.pathlang import ArrayAny, Descend, Key, lex_path
from ptree_spark.plans.predicate import Compiled, conjunction


@dataclass
class Node:
    keys: dict[str, Node] = field(default_factory=dict)
    elem: Node | None = None
    desc: dict[str, Node] = field(default_factory=dict)
    leaf: bool = False
    filter: object = None  # path tier: unknown keeps
    sql: object = None  # SQL tier: only a definite false skips
    hidden: bool = False  # read for a filter, not emitted

    def edges(self):
        yield from (("key", k, n) for k, n in self.keys.items())
        yield from (("descend", k, n) for k, n in self.desc.items())
        if self.elem is not None:
            yield "array", None, self.elem

    def compiled(self) -> list[Compiled]:
        """The filters of the object, ready to evaluate."""
        if not hasattr(self, "_compiled"):
            self._compiled = [Compiled(e, sql) for e, sql in ((self.filter, False), (self.sql, True)) if e is not None]
        return self._compiled

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_compiled"}

    def copy(self) -> Node:
        return Node({k: n.copy() for k, n in self.keys.items()}, self.elem and self.elem.copy(), {k: n.copy() for k, n in self.desc.items()}, self.leaf, self.filter, self.sql, self.hidden)


class PTree:
    def __init__(self, root: Node, path: list[tuple[str, str | None]]):
        self.root = root
        #: Edges from the root to the projector.
        self.path = path

    @property
    def projector(self) -> Node:
        return self.chain()[-1]

    def chain(self) -> list[Node]:
        """Nodes from the root to the projector."""
        out = [self.root]
        for kind, name in self.path:
            n = out[-1]
            out.append(n.elem if kind == "array" else n.keys[name] if kind == "key" else n.desc[name])
        return out

    @property
    def whole_rows_at(self) -> int | None:
        """How many brackets enclose a row if rows are taken whole or only counted, and nothing is filtered; None otherwise."""
        *above, row = self.chain()
        if any(k == "descend" for k, _ in self.path) or any(x.filter is not None or x.sql is not None for x in (*above, row)):
            return None
        return len(self.path) if row.leaf or not (row.keys or row.desc or row.elem) else None

    def tokens(self) -> list[tuple[str, str | None]]:
        """The root-to-projector path as document tokens; an object stands before every key."""
        out: list[tuple[str, str | None]] = [("root", None)]
        for kind, name in self.path:
            out += [("object", None), ("key", name)] if kind == "key" else [(kind, name)]
        if self.projector.keys or self.projector.filter is not None or self.projector.sql is not None:
            out.append(("object", None))
        return out

    @property
    def split_path(self) -> list[tuple[str, str | None]]:
        """Tokens from the root to the split node: the last one above the projector and above any object with a filter.

        A descendant key has no fixed place, so the split node is above the first one.
        """
        out: list[tuple[str, str | None]] = [("root", None)]
        for node, (kind, name) in zip(self.chain(), self.path):
            if node.filter is not None or node.sql is not None:  # this value is a filtered object
                return out
            if kind == "descend":
                return out
            out += [("object", None), ("key", name)] if kind == "key" else [("array", None)]
        return out[:-1] if self._row_is_last(out) else out

    def _row_is_last(self, out) -> bool:
        """Whether the last token is the row itself: a key whose value is the projector. Array elements lie below their array token."""
        return bool(self.path) and self.path[-1][0] == "key" and len(out) == 1 + sum(2 if k == "key" else 1 for k, _ in self.path)

    @property
    def split_frames(self) -> tuple[tuple[str, str | None], ...]:
        """The split path as open brackets, each object with the key that leads on."""
        frames: list[tuple[str, str | None]] = []
        for kind, name in self.split_path[1:]:
            if kind == "object":
                frames.append(("{", None))
            elif kind == "key":
                frames[-1] = ("{", name)
            else:
                frames.append(("[", None))
        return tuple(frames)

    def attach_filter(self, node: Node, expr, tier: str = "path") -> None:
        if tier == "path":
            node.filter = conjunction([node.filter, expr])
        else:
            node.sql = conjunction([node.sql, expr])
        node.__dict__.pop("_compiled", None)

    def copy(self) -> PTree:
        return PTree(self.root.copy(), list(self.path))

    def prune(self, required: T.StructType, value_column: str | None = None, whole: T.StructType | None = None) -> PTree:
        """A copy in which only the required columns are read. required: nested columns of the record; value_column: name of the
        one column of records that are not objects; whole: all columns, so that values wanted whole are not taken apart."""
        out = self.copy()
        p = out.projector
        if value_column is not None:
            if not required.fields:
                p.keys, p.desc, p.elem, p.leaf, p.hidden = {}, {}, None, False, False
            return out
        _prune(p, required, whole)
        return out

    def empty(self) -> bool:
        """Whether nothing of the rows is read (a count)."""
        p = self.projector
        return not (p.leaf or p.keys or p.desc or p.elem)

    def explain(self) -> str:
        split = self.split_path
        lines, projector = [], self.projector

        def show(node: Node, label: str, depth: int):
            marks = [m for m, on in (("projector", node is projector), ("leaf", node.leaf), ("filter only", node.hidden), (f"filter {node.filter}", node.filter is not None), (f"sql {node.sql}", node.sql is not None)) if on]
            lines.append("  " * depth + label + (f"  <{'; '.join(marks)}>" if marks else ""))
            for kind, name, n in node.edges():
                show(n, {"key": f".{name}", "descend": f"..{name}", "array": "[*]"}[kind], depth + 1)

        show(self.root, "$", 0)
        return "\n".join([*lines, "split: " + " ".join(name or kind for kind, name in split)])


def _prune(node: Node, required: T.StructType, whole: T.StructType | None = None) -> None:
    wanted = {f.name: f.dataType for f in required.fields}
    if node.leaf:
        node.leaf = False
        all_of = {f.name for f in required.fields if whole is not None and f.name in whole.names and whole[f.name].dataType == f.dataType}
        node.keys = {k: Node(leaf=True) if k in all_of else _wanted(t) for k, t in wanted.items()}
        return
    node.keys = {k: n for k, n in node.keys.items() if k in wanted}
    node.desc = {k: n for k, n in node.desc.items() if k in wanted}
    for k, n in node.keys.items():
        _narrow(n, wanted[k])


def _narrow(node: Node, t: T.DataType) -> None:
    if isinstance(t, T.StructType) and node.elem is None and (node.leaf or node.keys or node.desc):
        _prune(node, t)
    elif isinstance(t, T.ArrayType) and node.elem is not None:
        _narrow(node.elem, t.elementType)
    elif isinstance(t, T.ArrayType) and node.leaf:
        inner = _wanted(t)
        node.leaf, node.elem = inner.leaf, inner.elem


def _wanted(t: T.DataType) -> Node:
    if isinstance(t, T.StructType):
        return Node(keys={f.name: _wanted(f.dataType) for f in t.fields}) if t.fields else Node(leaf=True)
    if isinstance(t, T.ArrayType) and isinstance(t.elementType, (T.StructType, T.ArrayType)):
        return Node(elem=_wanted(t.elementType))
    return Node(leaf=True)


def build_tree(query: str) -> PTree:
    """Tree of one path query; its projector is the last token's value."""
    root = node = Node()
    path: list[tuple[str, str | None]] = []
    for tok in lex_path(query):
        below = Node(filter=tok.filter)
        if isinstance(tok, Key):
            node.keys[tok.name] = below
            path.append(("key", tok.name))
        elif isinstance(tok, Descend):
            node.desc[tok.name] = below
            path.append(("descend", tok.name))
        else:
            assert isinstance(tok, ArrayAny)
            node.elem = below
            path.append(("array", None))
        node = below
    node.leaf = True
    return PTree(root, path)


def merge_trees(trees: list[PTree]) -> PTree:
    """One tree for all; filters at the same place are joined by and, and the projector is the last node all paths share."""
    paths = [t.path for t in trees]
    common: list[tuple[str, str | None]] = []
    for steps in zip(*paths):
        if len(set(steps)) > 1:
            break
        common.append(steps[0])
    root = Node()
    for t in trees:
        _merge(root, t.root, "$")
    out = PTree(root, common)
    _widest(root)
    return out


def _merge(a: Node, b: Node, where: str) -> None:
    if (a.elem is not None and (b.keys or b.desc)) or (b.elem is not None and (a.keys or a.desc)):
        raise PathError("one path wants an object and another an array", where)
    a.filter = conjunction([a.filter, b.filter]) if a.filter != b.filter else a.filter
    a.leaf = a.leaf or b.leaf
    for mine, theirs, sign in ((a.keys, b.keys, "."), (a.desc, b.desc, "..")):
        for k, n in theirs.items():
            _merge(mine.setdefault(k, Node()), n, f"{where}{sign}{k}")
    if both := set(a.keys) & set(a.desc):
        raise PathError(f"columns of one name: {sorted(both)}", where)
    if b.elem is not None:
        a.elem = a.elem or Node()
        _merge(a.elem, b.elem, f"{where}[*]")


def _widest(node: Node) -> None:
    """A wanted value holds what narrower paths want of it."""
    if node.leaf:
        node.keys, node.desc, node.elem = {}, {}, None
    for _, _, n in node.edges():
        _widest(n)


def tree_of(queries: str | list[str]) -> PTree:
    q = [x for x in queries.split(";") if x.strip()] if isinstance(queries, str) else list(queries)
    if not q:
        raise PathError("no path query")
    return merge_trees([build_tree(x) for x in q])
