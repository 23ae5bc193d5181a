"""The table of frequent pre-tokens comes from all texts, however few counts a task may hold."""

from collections import Counter

import pytest

from minorlens.llm import tokens
from minorlens.llm.common import table


@pytest.mark.parametrize("held", [tokens.HELD, 50])
def test_counts_all_texts(spark, sf, monkeypatch, held):
    monkeypatch.setattr(tokens, "HELD", held)
    docs = table(spark, sf, "documents")
    odd = spark.createDataFrame([(None,), ("",), ("x" * 100 + " x" * 3,)], "text string")
    rows = docs.select("text").union(odd)
    seen = Counter(p for r in rows.collect() for p in tokens.PRETOKEN.findall(" " + (r.text or "")) if r.text is not None and len(p) <= tokens.CACHE_CHARS)
    want = sorted((p for p, n in seen.items() if n > 1), key=lambda p: (-seen[p], p.encode()))
    assert tokens.frequent_pretokens(rows, size=500) == want[:500]
    assert tokens.frequent_pretokens(rows) == want[: tokens.TABLE_SIZE]
    assert tokens.frequent_pretokens(rows.limit(0)) == []
