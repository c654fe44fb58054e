"""Path queries: `$` or nothing, then `.key`, `..key`, `[*]`, `[?(filter)]`, and `(?(filter))` after a key."""

from __future__ import annotations

import re
from dataclasses import dataclass

from ptree_spark.errors import PathError
from ptree_spark.plans.predicate import parse_filter

_KEY = re.compile(r"[^.\[\]()\s]+")


@dataclass(frozen=True)
class Key:
    name: str
    filter: object = None


@dataclass(frozen=True)
class Descend:
    name: str
    filter: object = None


@dataclass(frozen=True)
class ArrayAny:
    filter: object = None


def _balanced(q: str, at: int) -> int:
    """Where the bracket opened at q[at] closes; quotes are skipped."""
    depth, quote = 0, None
    for i in range(at, len(q)):
        c = q[i]
        if quote:
            if c == quote and q[i - 1] != "\\":
                quote = None
        elif c in "\"'":
            quote = c
        elif c == "(":
            depth += 1
        elif c == ")":
            depth -= 1
            if depth == 0:
                return i
    raise PathError("bracket is not closed", q, at)


def lex_path(q: str) -> list[Key | Descend | ArrayAny]:
    """Tokens of a path query, without the root."""
    q = q.strip()
    at, out = 1 if q.startswith("$") else 0, []
    if not q:
        raise PathError("empty path", q)
    while at < len(q):
        if q.startswith("..", at) or q[at] == ".":
            kind = Descend if q.startswith("..", at) else Key
            at += 2 if kind is Descend else 1
            if at < len(q) and q[at] in "\"'":
                end = q.find(q[at], at + 1)
                if end < 0:
                    raise PathError("quote is not closed", q, at)
                name, at = q[at + 1 : end], end + 1
            else:
                m = _KEY.match(q, at)
                if not m:
                    raise PathError("key expected", q, at)
                name, at = m[0], m.end()
            cond = None
            if q.startswith("(?", at):
                end = _balanced(q, at)
                cond, at = parse_filter(_inner(q[at + 2 : end])), end + 1
            out.append(kind(name, cond))
        elif q[at] == "[":
            if q.startswith("[*]", at):
                out.append(ArrayAny())
                at += 3
            elif q.startswith("[?(", at):
                end = _balanced(q, at + 2)
                if not q.startswith("]", end + 1):
                    raise PathError("] expected", q, end + 1)
                out.append(ArrayAny(parse_filter(q[at + 3 : end])))
                at = end + 2
            else:
                raise PathError("an array token takes * or a filter; there is no index, use a limit or the order columns", q, at)
        else:
            raise PathError("token expected", q, at)
    return out


def _inner(text: str) -> str:
    text = text.strip()
    return text[1:-1] if text.startswith("(") and _balanced(text, 0) == len(text) - 1 else text


parse_path = lex_path
