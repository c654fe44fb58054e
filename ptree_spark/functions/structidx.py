"""Structural index of a buffer of JSON: positions of brackets, commas, colons and strings, found with whole-array operations."""

from __future__ import annotations

import numpy as np

from ptree_spark.errors import StructureError

_INTEREST = np.zeros(256, bool)
_INTEREST[[ord(c) for c in '{}[]:,"']] = True
OPEN_OBJ, CLOSE_OBJ, OPEN_ARR, CLOSE_ARR, COLON, COMMA, QUOTE = b"{}[]:,\""


def unescaped_quotes(data: np.ndarray, raw: bytes) -> np.ndarray:
    """Positions of quotes with an even run of backslashes before them."""
    q = np.flatnonzero(data == QUOTE)
    if b"\\" not in raw or len(q) == 0:
        return q
    slash = np.flatnonzero(data == 0x5C)
    first = np.concatenate(([True], np.diff(slash) != 1))
    start = slash[np.maximum.accumulate(np.where(first, np.arange(len(slash)), 0))]
    at = np.searchsorted(slash, q) - 1
    before = (at >= 0) & (slash[np.maximum(at, 0)] == q - 1)
    run = np.where(before, q - start[np.maximum(at, 0)], 0)
    return q[run % 2 == 0]


class StructIndex:
    """Tokens outside strings; a string is one token at its opening quote.

    code, pos: arrays of token code and position; match[i]: token of the closer of an opener; end[i]: closing quote of a string;
    depth[i]: open brackets after the token. Openers that do not close match len(code), strings that do not end end at len(raw).
    """

    def __init__(self, raw: bytes, in_string: bool = False, file: str = "", offset: int = 0, strict: bool = True):
        self.raw = raw
        data = np.frombuffer(raw, np.uint8)
        quotes = unescaped_quotes(data, raw)
        marks = np.flatnonzero(_INTEREST[data])
        codes = data[marks]
        is_quote = codes == QUOTE
        if len(quotes) != int(is_quote.sum()):
            live = np.zeros(len(raw), bool)
            live[quotes] = True
            good = ~is_quote | live[marks]
            marks, codes, is_quote = marks[good], codes[good], is_quote[good]
        parity = (np.cumsum(is_quote) + in_string) & 1  # 1: inside a string, or at its opening quote
        keep = np.where(is_quote, parity == 1, parity == 0)
        self.pos, self.code = marks[keep], codes[keep]
        n = len(self.pos)
        self.end = np.zeros(n, np.int64)
        opens = np.flatnonzero(self.code == QUOTE)
        closing = marks[is_quote & (parity == 0)]
        if in_string and len(closing) and (len(opens) == 0 or closing[0] < self.pos[opens[0]]):
            closing = closing[1:]
        ends = np.full(len(opens), len(raw))
        ends[: len(closing)] = closing[: len(opens)]
        self.end[opens] = ends
        self.ends_in_string = bool((len(quotes) + in_string) & 1)
        step = np.zeros(n, np.int32)
        step[(self.code == OPEN_OBJ) | (self.code == OPEN_ARR)] = 1
        step[(self.code == CLOSE_OBJ) | (self.code == CLOSE_ARR)] = -1
        self.depth = np.cumsum(step)
        self.match = np.full(n, n)
        br = np.flatnonzero(step)
        if len(br):
            level = np.where(step[br] > 0, self.depth[br] - 1, self.depth[br])
            order = br[np.argsort(level.astype(np.int16) if -30000 < level.min() and level.max() < 30000 else level, kind="stable")]
            lv = np.sort(level, kind="stable")
            a, b = order[:-1], order[1:]
            pair = (step[a] > 0) & (step[b] < 0) & (lv[:-1] == lv[1:])
            self.match[a[pair]] = b[pair]
            if strict:
                wrong = self.code[b[pair]] != self.code[a[pair]] + 2
                if wrong.any():
                    raise StructureError("closing bracket of the wrong kind", file, offset + int(self.pos[b[pair][wrong]].min()))

    def missing_commas(self) -> np.ndarray:
        """Positions of keys and values that should have a comma before them."""
        prev, now = self.code[:-1], self.code[1:]
        key = (now == QUOTE) & (np.append(now[1:], 0) == COLON)
        value = ((now == QUOTE) & ~key) | (now == OPEN_OBJ) | (now == OPEN_ARR)
        ended = (prev == CLOSE_OBJ) | (prev == CLOSE_ARR) | (prev == QUOTE)
        return self.pos[1:][(key & (prev != COMMA) & (prev != OPEN_OBJ)) | (value & ended)]


def indexed(raw: bytes, **where) -> StructIndex:
    """Index of a buffer, with missing commas put in."""
    index = StructIndex(raw, **where)
    gaps = index.missing_commas()
    if len(gaps) == 0:
        return index
    return StructIndex(np.insert(np.frombuffer(raw, np.uint8), gaps, COMMA).tobytes(), **where)
