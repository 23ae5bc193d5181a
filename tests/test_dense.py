"""Group-bys of few possible cells are looked up by bits, with the same answer as without."""

import numpy as np
import pytest

from minorlens.operators import general, lookups
from minorlens.operators.general import count_most_general, keep_most_general
from minorlens.operators.model import Layout
from test_lookups import brute, drawn


@pytest.mark.parametrize("bits", [0, 70, 700, 1 << 28])
@pytest.mark.parametrize("size, part", [(3, 1), (100, 64)])
def test_bits_change_nothing(spark, monkeypatch, bits, size, part):
    monkeypatch.setattr(lookups, "DENSE_BITS", bits)
    monkeypatch.setattr(lookups, "PART_BYTES", part)
    layout = Layout.of([size] * 5)
    words = drawn(layout, 500, 3)
    rows = [(*map(int, w), None if i % 3 else f"t{i}", i % 2 == 0) for i, w in enumerate(words)]
    cells = spark.createDataFrame(rows, ", ".join(f"{w} long" for w in layout.names()) + ", tag string, odd boolean")
    below = set(brute(words, words, layout))
    want = [r for i, r in enumerate(rows) if i not in below]
    assert {tuple(r) for r in keep_most_general(cells, layout).collect()} == set(want) and below
    assert count_most_general(cells, layout) == len(want)
    assert general._without_descendants(cells.limit(0), cells, layout).count() == 0
    assert general._without_descendants(cells, cells.limit(0), layout).count() == len(rows)


def test_cells_below_bits_are_not_shuffled(spark):
    layout = Layout.of([3] * 6)
    words = drawn(layout, 1500, 3)
    cells = spark.createDataFrame([(int(w),) for w, in words], "w0 long")
    plan = keep_most_general(cells, layout)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "MapInArrow" in plan
    own, most, sets = lookups.survey(cells, layout)
    assert (own, most) == lookups.census(cells, layout)
    assert {m: int(np.unpackbits(np.frombuffer(x, np.uint8)).sum()) for m, x in sets.items()} == own
