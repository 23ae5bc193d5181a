"""The filter's lookups on arrays: cells meet by items that they share, and nothing is lost or found wrongly."""

import numpy as np
import pytest

from minorlens.functions.threshold import Threshold
from minorlens.operators import general, lookups
from minorlens.operators.general import count_most_general, keep_most_general
from minorlens.operators.model import GroupSpec, Layout, base_cells, encode
from minorlens.plans import search


def drawn(layout, k, values, seed=0):
    """Different cells, some of few fixed dimensions, with the apex's children among them."""
    rng = np.random.default_rng(seed)
    words = np.zeros((k, layout.words), np.int64)
    for f in layout.fields:
        words[:, f.word] |= np.where(rng.random(k) < 0.4, rng.integers(1, values + 1, k), 0) << f.shift
    words = np.unique(words, axis=0)
    return words[words.any(axis=1)]


def brute(words, above, layout):
    """Places of the words that another cell generalises, pair by pair."""
    fixed = np.zeros_like(above)
    for f in layout.fields:
        fixed[:, f.word] |= np.where(above[:, f.word] & f.mask != 0, f.mask, 0)
    return [i for i, w in enumerate(words) if (((w & fixed) == above).all(axis=1) & (above != w).any(axis=1)).any()]


@pytest.mark.parametrize("size", [3, 1 << 20])
def test_known_cells_against_all_pairs(size):
    layout = Layout.of([size] * 5)  # of one and of two words
    words = drawn(layout, 600, 3)
    assert lookups.Known(layout, words).below(words).tolist() == brute(words, words, layout)
    twice = np.concatenate([words, words])
    assert lookups.Known(layout, twice).below(words).tolist() == brute(words, words, layout)


@pytest.mark.parametrize("sent, of_item, keys", [(1 << 16, 1 << 22, 1 << 22), (3, 1 << 22, 1 << 22), (0, 1 << 22, 1), (3, 1, 1)])
def test_filter_by_items(spark, monkeypatch, sent, of_item, keys):
    layout = Layout.of([1 << 20] * 4)
    words = drawn(layout, 400, 3)
    cells = spark.createDataFrame(list(map(tuple, words.tolist())), ", ".join(f"{w} long" for w in layout.names()))
    monkeypatch.setattr(general, "MOST_SENT", sent)
    monkeypatch.setattr(general, "MOST_OF_ITEM", of_item)
    monkeypatch.setattr(general, "PASS_KEYS", keys)
    below = {tuple(words[i]) for i in brute(words, words, layout)}
    kept = {tuple(r) for r in keep_most_general(cells, layout).collect()}
    assert kept == {tuple(w) for w in words} - below and below
    assert count_most_general(cells, layout) == len(kept)


def test_cells_are_dealt_by_fixed_dimensions_not_by_group_bys_above(spark, monkeypatch):
    layout = Layout.of([3] * 8)
    words = drawn(layout, 3000, 3)
    cells = spark.createDataFrame([(int(w),) for w, in words], "w0 long")
    own, most = lookups.census(cells, layout)
    assert sum(own.values()) == len(words) and most == max(np.unique(words[:, 0] & f.mask, return_counts=True)[1][1:].max() for f in layout.fields)
    none = np.zeros((0, 1), np.int64)
    passes = lookups.below_by_items(cells, cells, layout, own, list(own), none, 1)
    assert len(passes) > 1  # a dimension's items at a time
    found = {r[0] for df in passes for r in df.collect()}
    assert found == {int(words[i, 0]) for i in brute(words, words, layout)}


def test_count_of_both_searches_is_that_of_their_lists(spark):
    rows = [(i % 5, i // 5 % 4, i // 20 % 6, None if i % 7 == 0 else i % 3, 10, i * i % 11) for i in range(360)]
    dims = ("a", "b", "c", "d")
    data = encode(base_cells(spark.createDataFrame(rows, "a int, b int, c int, d int, n long, pos long"), GroupSpec(dims, population="n", positives="pos")), dims)
    bar = Threshold.absolute("0.5").resolve(data.n, data.pos)
    for found in (search.dynamic_search(data, bar, keep="probable"), search.lookahead_search(data, bar, local_rows=search.LOCAL_ROWS, keep="probable")):
        assert found.count_general() == found.general("theta").count() > 0
