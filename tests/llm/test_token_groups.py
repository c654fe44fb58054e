"""Texts go to the store of pieces in large groups, and the ids do not depend on the groups."""

import numpy as np
from ptree_spark import _tokenizer_assets

from ptree_spark.llm import tokens


def test_few_passes_over_the_store(monkeypatch):
    texts = [f"text {i} of words that come again " * 800 + "end" for i in range(120)]
    assert 3 << 20 < sum(map(len, texts)) < 4 << 20
    calls, known = [], tokens.pc.split_pattern
    monkeypatch.setattr(tokens.pc, "split_pattern", lambda *a, **o: (calls.append(1), known(*a, **o))[1])
    got = tokens.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"))(texts)
    assert len(calls) == 1
    monkeypatch.setattr(tokens, "GROUP", 1 << 16)
    again = tokens.Encoder(_tokenizer_assets.path("byte_bpe_50k.json"))(texts)
    assert all(np.array_equal(a, b) for a, b in zip(got, again))
