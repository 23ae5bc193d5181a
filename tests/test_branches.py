"""Branches finished inside a task against the distributed rounds, and the generality filter's ways."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from minorlens.functions.threshold import Threshold
from minorlens.operators import cube, general, summary
from minorlens.operators.model import encode
from minorlens.plans import local_kernel, search

DIMS = ("a", "b", "c", "d")


@pytest.fixture(scope="module")
def data(spark):
    dice = random.Random(5)
    rows = {tuple(dice.randrange(5) for _ in DIMS): (n := dice.randrange(1, 9), dice.randrange(n + 1)) for _ in range(150)}
    return encode(spark.createDataFrame([(*k, *v) for k, v in rows.items()], "a int, b int, c int, d int, n long, pos long"), DIMS)


@pytest.fixture(scope="module")
def bar(data):
    return Threshold.absolute("0.55").resolve(data.n, data.pos)


def cells(found):
    return sorted(tuple(r) for r in found.visited.select(*found.data.layout.names(), "n", "pos", "probable", "live", "level").collect())


def counts(found):
    return [found.counters[c] for c in ("cells_generated", "cells_searched", "probable_encountered")]


@pytest.mark.parametrize("order,generate", [("probability", "live"), ("support", "all")])
def test_dynamic_branches_visit_what_the_rounds_do(data, bar, order, generate, monkeypatch):
    monkeypatch.setattr(local_kernel, "BATCH", 16)  # many chunks
    rounds = search.dynamic_search(data, bar, order, generate, local_rows=0)
    for rows in (30, 1000):  # some branches, all of them
        local = search.dynamic_search(data, bar, order, generate, local_rows=rows)
        assert cells(local) == cells(rounds) and counts(local) == counts(rounds)
    kept = search.dynamic_search(data, bar, order, generate, keep="probable")
    assert counts(kept) == counts(rounds)
    assert sorted(map(tuple, kept.encountered.collect())) == sorted(map(tuple, rounds.encountered.collect()))


def test_lookahead_branches_and_counts_of_probable_cells(data, bar):
    rounds = search.lookahead_search(data, bar)
    local = search.lookahead_search(data, bar, local_rows=30)
    assert cells(local) == cells(rounds) and counts(local) == counts(rounds)
    every = cube.with_statistics(data, cube.candidate_cells(data, bar)).where(bar.test(F.col("n"), F.col("pos"))).count()
    assert summary.count_probable(data, bar) == every > 100


@pytest.mark.parametrize("sent,pairs", [(0, 1 << 20), (40, 1 << 20), (1 << 16, 0)])
def test_filter_by_rare_and_frequent_group_bys(data, bar, sent, pairs, monkeypatch):
    monkeypatch.setattr(general, "MOST_SENT", sent)
    monkeypatch.setattr(general, "MOST_PAIRS", pairs)
    found = search.lookahead_search(data, bar, local_rows=1000, keep="probable").encountered
    assert sorted(map(tuple, general.keep_most_general(found, data.layout).collect())) == sorted(map(tuple, general.keep_most_general(found, data.layout, "theta").collect()))


def test_large_counts_stay_exact(spark):
    """Sums beyond what a double holds decide at the bar."""
    big = 1 << 53
    rows = [(i, j, big + (i == j), big // 2 + (i == 0)) for i, j in itertools.product(range(3), range(2))]
    data = encode(spark.createDataFrame(rows, "a int, b int, n long, pos long"), ("a", "b"))
    bar = Threshold.absolute("0.5").resolve(data.n, data.pos)
    assert cells(search.dynamic_search(data, bar)) == cells(search.dynamic_search(data, bar, local_rows=0))
