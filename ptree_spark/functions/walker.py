"""Row parser: drives the tokens of a buffer through a projection tree and yields each record's needed text.

A buffer is a document or a piece of one with the brackets and keys that enclose it put in front, so a walk always starts at
the root. Containers that do not close are entered on the way to rows, but a row or value that does not end is left out.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import numpy as np

from ptree_spark.errors import StructureError
from ptree_spark.functions.structidx import CLOSE_ARR, CLOSE_OBJ, COLON, COMMA, OPEN_ARR, OPEN_OBJ, QUOTE, StructIndex, indexed
from ptree_spark.plans.ptree import Node, PTree

Frames = tuple[tuple[str, str | None], ...]
_BLANK = b" \t\r\n"
_PLAIN = re.compile(rb"[^\s,\]}]*")


def quoted(name: str) -> bytes:
    return json.dumps(name, ensure_ascii=False).encode()


def prefix(frames: Frames) -> bytes:
    """Text that opens these frames."""
    return b"".join(b"[" if kind == "[" else b"{" + (b"" if key is None else quoted(key) + b":") for kind, key in frames)


def plain_key(raw: bytes) -> str:
    return json.loads(b'"' + raw + b'"') if b"\\" in raw else raw.decode("utf-8", "replace")


class Truncated(Exception):
    pass


class Counters(dict):
    """How much was met, skipped and built; plain numbers that add up."""

    def add(self, name: str, n: int = 1) -> None:
        self[name] = self.get(name, 0) + n


class Walker:
    def __init__(self, tree: PTree, index: StructIndex, upto: int | None = None, file: str = "", offset: int = 0, counters: Counters | None = None):
        n = len(index.code) if upto is None else upto
        self.tree, self.raw, self.file, self.offset = tree, index.raw, file, offset
        size = len(index.raw) if upto is None else int(index.pos[n - 1]) + 1
        code, pos, match, end = index.code[:n], index.pos[:n], np.minimum(index.match[:n], n), index.end[:n]
        level = tree.whole_rows_at
        self.tree_is_whole = level is not None
        if level is not None:  # what stands within a row is not looked at
            depth = index.depth[:n]
            keep = (depth <= level) | ((depth == level + 1) & ((code == OPEN_OBJ) | (code == OPEN_ARR)))
            place = np.append(np.cumsum(keep) - 1, np.count_nonzero(keep))
            code, pos, match, end, n = code[keep], pos[keep], place[match[keep]], end[keep], int(place[-1])
        self.code, self.pos = [*code.tolist(), 0], [*pos.tolist(), size]
        self.match, self.end = [*match.tolist(), n], [*end.tolist(), size]
        self.n, self.size = n, size
        self.count = counters if counters is not None else Counters()

    # Values: (kind, start, end, next token); kind is one of { [ " p (plain) and 0 (none).
    def value(self, i: int, at: int) -> tuple[int, int, int, int]:
        p = self.pos[i]
        if p > at and (gap := self.raw[at:p].strip(_BLANK)):
            if i == self.n and at > 0:
                raise Truncated  # a plain value that may go on
            start = self.raw.index(gap, at)
            return 1, start, start + len(gap), i
        c = self.code[i]
        if c in (OPEN_OBJ, OPEN_ARR):
            j = self.match[i]
            return c, p, self.size if j >= self.n else self.pos[j] + 1, min(j + 1, self.n)
        if c == QUOTE:
            e = self.end[i]
            if e >= self.size:
                raise Truncated
            return c, p, e + 1, i + 1
        if c == 0:
            raise Truncated
        return 0, p, p, i

    def whole(self, i: int) -> bool:
        return self.code[i] not in (OPEN_OBJ, OPEN_ARR) or self.match[i] < self.n

    def pairs(self, i: int) -> Iterator[tuple[str, int, int]]:
        """(key, token, place) of each value of the object opened at token i; ends early at the end of the buffer."""
        code, pos, raw = self.code, self.pos, self.raw
        i += 1
        while True:
            c = code[i]
            if c == QUOTE:
                if code[i + 1] == COLON:
                    k = raw[pos[i] + 1 : self.end[i]]
                    at = pos[i + 1] + 1
                    yield (plain_key(k), i + 2, at)
                    try:
                        i = self.value(i + 2, at)[3]
                    except Truncated:
                        return
                else:
                    i += 1
            elif c == CLOSE_OBJ or c == 0:
                return
            elif c == CLOSE_ARR:
                raise StructureError("closing bracket of the wrong kind", self.file, self.offset + pos[i])
            elif c in (OPEN_OBJ, OPEN_ARR):  # a value without a key
                i = min(self.match[i] + 1, self.n)
            else:
                i += 1

    def elements(self, i: int) -> Iterator[tuple[int, int]]:
        """(token, place) of each element of the array opened at token i. Plain elements need no commas."""
        code, pos, match = self.code, self.pos, self.match
        at = pos[i] + 1
        i += 1
        while True:
            c, p = code[i], pos[i]
            if p > at and (gap := self.raw[at:p]).strip(_BLANK):
                if c == 0:
                    return
                words = gap.split()
                for w in words:
                    start = self.raw.index(w, at)
                    yield (-1, start) if len(words) > 1 else (i, at)
                    at = start + len(w)
                at = p
            if c == COMMA or c == COLON:
                at = p + 1
                i += 1
            elif c == OPEN_OBJ or c == OPEN_ARR:
                yield i, p
                i = min(match[i] + 1, self.n)
                at = pos[i - 1] + 1 if i else 0
                if i == self.n and code[i] == 0 and match[i - 1] >= self.n and code[i - 1] not in (CLOSE_OBJ, CLOSE_ARR):
                    return
            elif c == QUOTE:
                yield i, p
                at = self.end[i] + 1
                i += 1
            elif c == CLOSE_OBJ:
                raise StructureError("closing bracket of the wrong kind", self.file, self.offset + p)
            else:
                return

    def descendants(self, name: str, start: int, stop: int) -> list[tuple[int, int]]:
        """(token, place) of the values of every key of this name between two places, in order."""
        needle, raw = quoted(name), self.raw
        found = []
        if b"\\" not in raw[start:stop]:
            at = raw.find(needle, start, stop)
            if at < 0:
                self.count.add("bytes_skipped", stop - start)
                return found
            if not hasattr(self, "_where"):
                self._where = np.array(self.pos[: self.n])
            while at >= 0:
                i = int(np.searchsorted(self._where, at))
                if i < self.n and self.pos[i] == at and self.code[i] == QUOTE and self.code[i + 1] == COLON:
                    found.append((i + 2, self.pos[i + 1] + 1))
                at = raw.find(needle, at + 1, stop)
            return found
        i = int(np.searchsorted(np.array(self.pos[: self.n]), start))
        while i < self.n and self.pos[i] < stop:
            if self.code[i] == QUOTE and self.code[i + 1] == COLON and plain_key(raw[self.pos[i] + 1 : self.end[i]]) == name:
                found.append((i + 2, self.pos[i + 1] + 1))
            i += 1
        return found

    # Rows
    def rows(self) -> Iterator[bytes]:
        """The text of each record: the value's own, or an object of its needed parts."""
        try:
            yield from self._seek(self.tree.root, 0, 0, 0)
        except Truncated:
            return

    def _seek(self, node: Node, level: int, i: int, at: int) -> Iterator[bytes]:
        path = self.tree.path
        if level == len(path):
            try:
                text = self.build(node, i, at, top=True)
            except Truncated:
                return
            if text is not None:
                yield text
            return
        kind, name = path[level]
        try:
            what, start, stop, _ = self.value(i, at)
        except Truncated:
            return
        if node.filter is not None or node.sql is not None:
            if what == OPEN_OBJ and (not self.whole(i) or not self._passes(node, i)):
                return
        below = node.elem if kind == "array" else node.keys[name] if kind == "key" else node.desc[name]
        if kind == "array" and what == OPEN_ARR:
            direct = below.leaf and self.tree_is_whole and level + 1 == len(path)
            for j, p in self.elements(i):
                if direct and j >= 0 and self.pos[j] == p and self.code[j] in (OPEN_OBJ, OPEN_ARR) and self.match[j] < self.n:  # as build() would
                    self.count.add("values")
                    yield self.raw[p : self.pos[self.match[j]] + 1]
                elif j >= 0:
                    yield from self._seek(below, level + 1, j, p)
                elif level + 1 == len(path) and below.leaf:
                    yield self._word(p)
        elif kind == "key" and what == OPEN_OBJ:
            for k, j, p in self.pairs(i):
                if k == name:
                    yield from self._seek(below, level + 1, j, p)
                    break
        elif kind == "descend" and what in (OPEN_OBJ, OPEN_ARR):
            for j, p in self.descendants(name, start, stop):
                yield from self._seek(below, level + 1, j, p)

    def _word(self, at: int) -> bytes:
        return _PLAIN.match(self.raw, at)[0]

    def _passes(self, node: Node, i: int) -> bool:
        states = [c.start() for c in node.compiled()]
        for k, j, p in self.pairs(i):
            for s in states:
                if k in s.of.first_keys and self._feed(s, k, j, p) is False:
                    return False
        return all(s.finish() for s in states)

    def _feed(self, state, key: str, i: int, at: int) -> bool | None:
        kind, start, stop, _ = self.value(i, at)
        verdict = state.known_root()
        paths = [p for p in state.of.uses if p[0] == key]
        try:
            v = json.loads(self.raw[start:stop]) if kind else None
        except ValueError:
            v = self.raw[start:stop].decode("utf-8", "replace") if kind == 1 else None
        for p in paths:
            x, there = v, True
            for name in p[1:]:
                there = isinstance(x, dict) and name in x
                x = x[name] if there else None
                if not there:
                    break
            if there:
                verdict = state.feed(p, x)
        self.count.add("filter_values")
        return verdict

    def build(self, node: Node, i: int, at: int, top: bool = False) -> bytes | None:
        """The value's needed text, or None if it is filtered out or of another kind."""
        kind, start, stop, _ = self.value(i, at)
        if not self.whole(i) and kind in (OPEN_OBJ, OPEN_ARR):
            raise Truncated
        states = [c.start() for c in node.compiled()] if kind == OPEN_OBJ else []
        if not states:
            if node.leaf:
                self.count.add("values")
                return self.raw[start:stop] if kind else b"null"
            if top and not (node.keys or node.desc or node.elem):
                return b"{}"
        if node.elem is not None and kind == OPEN_ARR:
            return b"[" + b",".join(x for x in (self._element(node.elem, j, p) for j, p in self.elements(i)) if x is not None) + b"]"
        if kind != OPEN_OBJ:
            return None
        parts, seen = [], set()
        open_ = len(node.keys)
        unknown = list(states)
        for k, j, p in self.pairs(i):
            child = node.keys.get(k)
            if states:
                for s in states:
                    if k in s.of.first_keys and self._feed(s, k, j, p) is False:
                        self.count.add("rows_dropped_early")
                        self.count.add("bytes_skipped", stop - self.pos[j])
                        return None
                unknown = [s for s in states if s.known_root() is None]
            if child is not None:
                if k in seen:
                    self.count.add("duplicate_keys")
                else:
                    seen.add(k)
                    open_ -= 1
                    text = self.build(child, j, p)
                    if text is not None and not child.hidden:
                        parts.append(quoted(k) + b":" + text)
            if open_ == 0 and not unknown and (not node.leaf or states) and not node.desc:
                break
        if not all(s.finish() for s in states):
            return None
        if node.leaf:
            self.count.add("values")
            return self.raw[start:stop]
        for name, child in node.desc.items():
            found = [self.build(child, j, p) for j, p in self.descendants(name, start, stop)]
            parts.append(quoted(name) + b":[" + b",".join(x for x in found if x is not None) + b"]")
        return b"{" + b",".join(parts) + b"}"

    def _element(self, node: Node, i: int, at: int) -> bytes | None:
        return self.build(node, i, at) if i >= 0 else self._word(at) if node.leaf else None


def stack_at(index: StructIndex, token: int) -> Frames:
    """The open brackets before a token, each enclosing object with the key that leads on; the innermost has none."""
    is_open = (index.code[:token] == OPEN_OBJ) | (index.code[:token] == OPEN_ARR)
    opens = np.flatnonzero(is_open & (index.match[:token] >= token)).tolist()
    out: list[tuple[str, str | None]] = []
    for i, nxt in zip(opens, [*opens[1:], None]):
        if index.code[i] == OPEN_ARR:
            out.append(("[", None))
        elif nxt is None:
            out.append(("{", None))
        else:
            out.append(("{", key_before(index, nxt)))
    return tuple(out)


def key_before(index: StructIndex, token: int) -> str | None:
    if token >= 2 and index.code[token - 1] == COLON and index.code[token - 2] == QUOTE:
        return plain_key(index.raw[index.pos[token - 2] + 1 : index.end[token - 2]])
    return None


def local_rows(raw: bytes, tree: PTree, counters: Counters | None = None) -> list[bytes]:
    """All records of a document in memory."""
    raw = raw.removeprefix(b"\xef\xbb\xbf")
    index = indexed(raw)
    if len(index.depth) and index.depth.min() < 0:
        raise StructureError("closing bracket without an open one", "", int(index.pos[np.argmax(index.depth < 0)]))
    return list(Walker(tree, index, counters=counters).rows())
