"""Fast exact encoding of many texts with one byte-level tokenizer of the tokenizers library.

Pre-tokens of a byte-level tokenizer never reach over a single blank unless there is white space on both sides of it, so a text splits at
blanks into pieces that the library may encode apart. Each distinct piece is encoded once and kept in a bounded store, from which the least
used ones are dropped; new pieces go to the library together as one text and are told apart again by their first token, the only one
that begins with a blank. Texts to which that does not apply (runs of blanks, blanks at an end, white space other than blanks and line
ends, a special token's name inside) go to the library whole.
"""

from __future__ import annotations

import json
import os

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ptree_spark.llm.bytehash import groups_of, held

STORE = 400_000
#: Characters whose pieces are looked up at once; each time the whole store is hashed with them.
GROUP = 4 << 20
#: Characters that go to the library at once; it needs some hundred bytes for each token while it works.
CALL = 256 << 10


class Store:
    """Distinct pieces, the ids of each, and how often each was used."""

    def __init__(self, width):
        self.names = pa.array([], pa.large_string())
        self.flat, self.at, self.used = np.empty(0, width), np.zeros(1, np.int64), np.empty(0, np.int64)

    def add(self, names: pa.Array, ids: np.ndarray, first: np.ndarray) -> None:
        self.names = pa.concat_arrays([self.names, names])
        self.at = np.concatenate((self.at[:-1], first + len(self.flat), [len(self.flat) + len(ids)]))
        self.flat = np.concatenate((self.flat, ids))
        self.used = np.concatenate((self.used, np.zeros(len(names), np.int64)))

    def gather(self, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of these entries in a row, and the end of each."""
        lens = self.at[number + 1] - self.at[number]
        ends = np.cumsum(lens)
        return self.flat[np.repeat(self.at[number] - (ends - lens), lens) + np.arange(ends[-1] if len(ends) else 0)], ends

    def shrink(self, most: int) -> None:
        """Forgets what was used least, down to `most` entries or fewer."""
        if len(self.used) > most:
            stay = np.flatnonzero(self.used > np.partition(self.used, len(self.used) - most)[len(self.used) - most])
            self.flat, ends = self.gather(stay)
            self.names, self.at, self.used = self.names.take(pa.array(stay)), np.concatenate(([0], ends)), self.used[stay] // 2


class Encoder:
    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        with open(path) as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        self.fast = spec.get("normalizer") is None and pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space")
        self.apart = [t["content"] for t in spec.get("added_tokens", [])] + [c for c in map(chr, range(1, 0x3001)) if c.isspace() and c not in " \n"]
        vocabulary = self.tok.get_vocab()
        self.width = np.uint16 if max(vocabulary.values()) < 1 << 16 else np.uint32
        self.opens = np.zeros(max(vocabulary.values()) + 1, bool)
        for t, i in vocabulary.items():
            self.opens[i] = t.startswith("Ġ")
        self.store = Store(self.width)

    def library(self, texts: list[str]) -> list[np.ndarray]:
        out: list[np.ndarray] = []
        for i, j in groups_of([len(t) for t in texts], CALL):
            out += [np.array(e.ids, self.width) for e in self.tok.encode_batch_fast(texts[i:j], add_special_tokens=False)]
        return out

    def _learn(self, new: pa.Array) -> None:
        """Adds pieces, each encoded with a blank before it; one that begins with a line end would join the white space before."""
        lone = pc.starts_with(new, "\n")
        if pc.any(lone).as_py():
            names = new.filter(lone)
            each = self.library([" " + n for n in names.to_pylist()])
            self.store.add(names, np.concatenate(each), np.cumsum([0, *map(len, each[:-1])]))
            new = new.filter(pc.invert(lone))
        for a, b in groups_of(pc.utf8_length(new).to_pylist(), CALL):
            part = new.slice(a, b - a)
            ids = self.library([" " + " ".join(part.to_pylist())])[0]
            first = np.flatnonzero(self.opens[ids])
            assert len(first) == len(part)
            self.store.add(part, ids, first)

    def __call__(self, texts: list[str]) -> list[np.ndarray]:
        """The ids of each text."""
        out: list[np.ndarray | None] = [None] * len(texts)
        plain = [i for i, t in enumerate(texts) if self.fast and " " in t and "  " not in t and "\n \n" not in t and t[0] != " " and t[-1] != " " and not any(s in t for s in self.apart)]
        chosen = set(plain)
        rest = [i for i in range(len(texts)) if i not in chosen]
        for i, ids in zip(rest, self.library([texts[i] for i in rest])):
            out[i] = ids
        for a, b in groups_of([len(texts[i]) for i in plain], GROUP):
            group = plain[a:b]
            if len(self.store.names) > STORE:
                self.store.shrink(STORE // 2)
            cut = [texts[i].partition(" ") for i in group]
            heads = self.library([c[0] for c in cut])
            words = pc.split_pattern(pa.array([c[2] for c in cut], pa.large_string()), " ")
            known = len(self.store.names)
            # One pass of hashing: known pieces come first and keep their numbers, new ones follow.
            coded = pa.concat_arrays([self.store.names, words.flatten()]).dictionary_encode()
            number = coded.indices.to_numpy()[known:].astype(np.int64)
            new = coded.dictionary.slice(known)
            if len(new):
                lone = pc.starts_with(new, "\n").to_numpy(zero_copy_only=False)
                place = np.empty(len(new), np.int64)  # _learn puts the lone ones first
                place[np.flatnonzero(lone)] = np.arange(lone.sum())
                place[np.flatnonzero(~lone)] = lone.sum() + np.arange((~lone).sum())
                self._learn(new)
                fresh = number >= known
                number[fresh] = known + place[number[fresh] - known]
            self.store.used += np.bincount(number, minlength=len(self.store.used))
            ids, ends = self.store.gather(number)
            cuts = np.concatenate(([0], ends))[words.offsets.to_numpy()]
            for k, i in enumerate(group):
                out[i] = np.concatenate((heads[k], ids[cuts[k] : cuts[k + 1]]))
        return out


def encoder(path: str) -> Encoder:
    return held(f"encoder {path}", lambda: Encoder(path))
