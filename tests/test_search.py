"""The running example: answers, traces and counters."""

import pytest
from pyspark.sql import functions as F

from minorlens.functions.threshold import Threshold
from minorlens.operators import cube, general
from minorlens.operators.model import base_cells, encode
from minorlens.plans import search
from minorlens.sources.workloads import EXAMPLE, WORKLOADS, example

DIMS = ("a", "b", "c")
QUARTER = Threshold.absolute("0.25")
GENERAL = {("a1", None, None), (None, "b2", None), (None, "b3", "c2")}


@pytest.fixture(scope="module")
def data(spark):
    return encode(base_cells(example(spark), WORKLOADS["example"].spec), DIMS)


@pytest.fixture(scope="module")
def bar(data):
    return QUARTER.resolve(data.n, data.pos)


def rows(df):
    return {tuple(r[d] for d in DIMS) for r in df.collect()}


def test_probable_groups_by_each_strategy(spark):
    base = base_cells(example(spark), WORKLOADS["example"].spec)
    assert rows(cube.base_probable(base, QUARTER)) == {t[:3] for t in EXAMPLE if 4 * t[4] >= t[3]}
    answers = [sorted(map(str, cube.probable_groups(base, DIMS, QUARTER, s).collect())) for s in ("expand", "lattice", "bottom_up", "pruned")]
    assert len(answers[0]) == 13 and all(a == answers[0] for a in answers)
    assert cube.full_cube(base, DIMS).count() == 36
    assert sorted(map(str, cube.full_cube(base, DIMS, "lattice").collect())) == sorted(map(str, cube.full_cube(base, DIMS).collect()))


def test_iceberg(data):
    cells, touched = cube.bottom_up_cells(data, min_n=20)
    assert (cells.count(), touched) == (15, 26)
    assert cube.bottom_up_cells(data)[1] == 36


@pytest.mark.parametrize("strategy,local", [("carry", 0), ("rescan", 0), ("auto", 0), ("carry", 1000)])
def test_lookahead(data, bar, strategy, local):
    found = search.lookahead_search(data, bar, strategy, local_rows=local)
    assert (found.counters["cells_generated"], found.counters["cells_searched"], found.counters["probable_encountered"]) == (19, 17, 5)
    assert rows(data.decode(found.encountered)) == {*GENERAL, ("a2", "b2", "c1"), ("a2", "b3", "c2")}
    assert found.visited.count() == 19
    for way in ("theta", "submask", "levels"):
        assert rows(data.decode(found.general(way))) == GENERAL


@pytest.mark.parametrize("order,generate,cells,probable", [
    ("fixed", "all", 19, 5), ("fixed", "live", 14, 5), ("probability", "all", 19, 3), ("probability", "live", 11, 3),
    ("support", "all", 25, 8), ("support", "live", 17, 8), ("probability_asc", "all", 24, 10), ("probability_asc", "live", 20, 10),
])
def test_dynamic_and_ablations(data, bar, order, generate, cells, probable):
    found = search.dynamic_search(data, bar, order, generate)
    assert (found.counters["cells_generated"], found.counters["probable_encountered"]) == (cells, probable)
    assert rows(data.decode(found.general())) == GENERAL


def test_levelwise_needs_no_filter(data, bar):
    found = search.levelwise_search(data, bar)
    assert found.counters["cells_generated"] == 11
    assert rows(data.decode(found.encountered)) == GENERAL


@pytest.mark.parametrize("value,base,top", [("0.2", 8, 1), ("0.2122", 6, 4), ("0.26", 3, 3), ("0.3", 2, 3), ("0.35", 2, 2), ("0.4", 1, 1), ("0.45", 0, 0)])
def test_other_thresholds(data, value, base, top):
    bar = Threshold.absolute(value).resolve(data.n, data.pos)
    assert data.rows.where(bar.test(F.col("n"), F.col("pos"))).count() == base
    assert search.dynamic_search(data, bar).general().count() == top
