"""Data model, thresholds, relations and invariants on random tables with nulls."""

import itertools
import random
from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from minorlens.functions.threshold import Bar, Threshold
from minorlens.operators import cube, relations, summary
from minorlens.operators.model import GroupSpec, Layout, base_cells, encode, numbered
from minorlens.plans import search


def brute(rows, dims, ratio):
    """General cells and probable cells of (values, hit) rows, by definition."""
    cells = {}
    for mask in range(1 << dims):
        for values, hit in rows:
            key = (mask, tuple(None if mask >> (dims - 1 - i) & 1 else v for i, v in enumerate(values)))
            n, p = cells.get(key, (0, 0))
            cells[key] = (n + 1, p + hit)
    good = {k for k, (n, p) in cells.items() if Fraction(p, n) >= ratio}

    def above(a, b):
        return a != b and a[0] & b[0] == b[0] and all(a[0] >> (dims - 1 - i) & 1 or a[1][i] == b[1][i] for i in range(dims))

    return {k for k in good if not any(above(o, k) for o in good)}, good


@pytest.mark.parametrize("seed", range(3))
def test_searches_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    dims = rng.choice([2, 3, 4])
    rows = [(tuple(rng.choice([None, "x", "y", "z"][: rng.randint(2, 4)]) for _ in range(dims)), rng.random() < 0.3) for _ in range(rng.choice([1, 25, 50]))]
    names = tuple(f"k{i}" for i in range(dims))
    df = spark.createDataFrame([(*v, h) for v, h in rows], ", ".join(f"{n} string" for n in names) + ", hit boolean")
    base = base_cells(df, GroupSpec(names, target="hit"))
    want, good = brute([(v, int(h)) for v, h in rows], dims, Fraction(2, 5))
    thr = Threshold.absolute("0.4")
    cells = lambda out: {(r.star_mask, tuple(r[n] for n in names)) for r in out.collect()}
    assert cells(cube.probable_groups(base, names, thr, "pruned")) == good
    for method in ("lookahead", "dynamic", "levelwise", "local"):
        assert cells(summary.most_general(base, names, thr, method)) == want, method
    assert cells(summary.most_general(base, names, thr, "lookahead", order=names[::-1])) == want


def test_edge_bars(spark):
    df = spark.createDataFrame([("a", True), ("b", False)], "k string, hit boolean")
    base = base_cells(df, GroupSpec(("k",), target="hit"))
    assert [r.star_mask for r in summary.most_general(base, ("k",), Threshold.absolute("0")).collect()] == [1]
    assert summary.most_general(base, ("k",), Threshold.absolute("1.01")).count() == 0
    nothing = base.limit(0)
    for method in ("lookahead", "dynamic", "levelwise"):
        assert summary.most_general(nothing, ("k",), Threshold.lift("1.5"), method).count() == 0
    none = base_cells(df.withColumn("hit", F.lit(None).cast("boolean")), GroupSpec(("k",), target="hit"))
    assert summary.most_general(none, ("k",), Threshold.lift("1.5")).count() == 0


def test_bar_uses_decimals_where_longs_overflow(spark):
    df = spark.createDataFrame([(10**13, 5 * 10**12), (10**13, 5 * 10**12 - 1)], "n long, pos long")
    bar = Threshold.lift("1.25").resolve(10**13, 4 * 10**12)
    big = Bar(bar.num * 10**7, bar.den * 10**7, 10**13)
    for b in (bar, big):
        assert [r[0] for r in df.select(b.test(F.col("n"), F.col("pos"))).collect()] == [True, False]


def test_population_and_probability(spark):
    df = spark.createDataFrame([("a", 1000, "0.25"), ("b", 10, "0.333333")], "k string, pop long, p string").withColumn("p", F.col("p").cast("decimal(9,6)"))
    got = {r.k: (r.n, r.pos) for r in base_cells(df, GroupSpec(("k",), population="pop", probability="p")).collect()}
    assert got == {"a": (10**9, 250_000_000), "b": (10**7, 3_333_330)}


def test_spec_refuses_what_is_not_categorical(spark):
    df = spark.createDataFrame([(1.0, [1], True)], "d double, a array<int>, hit boolean")
    for dims in (("d",), ("a",), ("missing",), (), ("hit", "hit")):
        with pytest.raises(ValueError):
            base_cells(df, GroupSpec(dims, target="hit"))


def test_layout_spreads_over_words():
    lay = Layout.of([100] * 10)
    assert lay.words == 2 and len({(f.word, f.shift) for f in lay.fields}) == 10
    assert all(a.mask & b.mask == 0 for a, b in itertools.combinations(lay.fields, 2) if a.word == b.word)


def test_support_in_every_search(spark):
    """min_n against brute force, with base cells below and above it."""
    rng = random.Random(4)
    rows = [(tuple(rng.choice("xyz") for _ in range(3)), rng.random() < 0.3) for _ in range(70)]
    names = ("k0", "k1", "k2")
    base = base_cells(spark.createDataFrame([(*v, h) for v, h in rows], "k0 string, k1 string, k2 string, hit boolean"), GroupSpec(names, target="hit"))
    cells = {}
    for mask in range(8):
        for values, hit in rows:
            key = (mask, tuple(None if mask >> (2 - i) & 1 else v for i, v in enumerate(values)))
            n, p = cells.get(key, (0, 0))
            cells[key] = (n + 1, p + int(hit))
    good = {k for k, (n, p) in cells.items() if n >= 6 and 5 * p >= 2 * n}
    above = lambda a, b: a != b and a[0] & b[0] == b[0] and all(a[0] >> (2 - i) & 1 or a[1][i] == b[1][i] for i in range(3))
    want = {k for k in good if not any(above(o, k) for o in good)}
    assert want
    for method in ("lookahead", "dynamic", "levelwise"):
        out = summary.most_general(base, names, Threshold.absolute("0.4"), method, min_n=6)
        assert {(r.star_mask, tuple(r[c] for c in names)) for r in out.collect()} == want, method


def test_complete_cubes_of_many_dimensions_are_refused(spark):
    dims = tuple(f"d{i}" for i in range(24))
    df = spark.range(3).select(*[(F.col("id") + i).alias(d) for i, d in enumerate(dims)], F.lit(1).cast("long").alias("n"), F.lit(1).cast("long").alias("pos"))
    with pytest.raises(ValueError):
        cube.full_cube(df, dims)
    with pytest.raises(ValueError):
        cube.full_cube(df, dims, "lattice")


def test_codes_given_in_many_tasks(spark):
    values = spark.createDataFrame([(None,), ("b",), ("a",), ("d",), ("c",)], "value string").repartition(3)
    assert [(r.value, r.code) for r in numbered(values).orderBy("code").collect()] == [(None, 1), ("a", 2), ("b", 3), ("c", 4), ("d", 5)]


@pytest.fixture(scope="module")
def small(spark):
    rng = random.Random(9)
    rows = [(rng.choice("ab"), rng.choice("xyz"), rng.choice([1, 2, None]), rng.random() < 0.35) for _ in range(60)]
    dims = ("a", "b", "c")
    return base_cells(spark.createDataFrame(rows, "a string, b string, c int, hit boolean"), GroupSpec(dims, target="hit")).persist(), dims


def test_invariants(small):
    base, dims = small
    thr = Threshold.absolute("0.4")
    bar = cube.resolve(base, thr)
    cells = cube.full_cube(base, dims)
    good = cells.where(bar.test(F.col("n"), F.col("pos")))
    inner = good.where("star_mask <> 0")
    # every probable cell has a probable child along each generalised dimension
    kids = relations.children(inner, base, dims).withColumn("b", F.col("cell.star_mask").bitwiseXOR(F.col("star_mask")))
    best = kids.groupBy("cell", "b").agg(F.max(bar.test(F.col("n"), F.col("pos"))).alias("some"))
    assert best.where("NOT some").count() == 0 and best.count() > 0
    path = relations.probable_path(inner.limit(5), base, dims)
    assert path.where(~bar.test(F.col("n"), F.col("pos"))).count() == 0
    # a cell covers no more than its parents
    up = relations.parents(cells, dims)
    assert up.count() == sum(3 - bin(r.star_mask).count("1") for r in cells.collect())
    data = encode(base, dims)
    for order in search.ORDERS:  # with nothing pruned each cell of the cube is generated once
        every = search.enumerate_lattice(data, bar, order)
        assert every.counters["cells_generated"] == every.visited.select(*data.layout.names()).distinct().count() == cells.count()
    assert search.dynamic_search(data, Bar(2, 1, data.n), generate="all").counters["cells_generated"] == 1
    found = search.dynamic_search(data, bar)
    assert found.visited.select(*data.layout.names()).distinct().count() == found.visited.count()


def test_classification_with_and_without_counts(small):
    base, dims = small
    thr = Threshold.absolute("0.4")
    bar = cube.resolve(base, thr)
    cells = cube.full_cube(base, dims)
    whole = summary.succinct_summary(base, dims, thr)
    sure = {(r.star_mask, r.a, r.b, r.c): r.status for r in summary.classify_cells(cells, whole, dims, base, bar).collect()}
    for r in cells.collect():
        status = sure[(r.star_mask, r.a, r.b, r.c)]
        assert bar.passes(r.n, r.pos) == (status in ("listed", "probable"))


def test_order_between_cells(spark):
    dims = ("a", "b")
    rows = [(("x", None, 1), ("x", "y", 0)), ((None, None, 3), ("x", "y", 0)), (("x", None, 1), ("z", "y", 0)), (("x", None, 1), (None, "y", 2))]
    df = spark.createDataFrame(rows, "p struct<a:string,b:string,star_mask:long>, q struct<a:string,b:string,star_mask:long>")
    out = df.select(relations.is_ancestor(dims, "p", "q"), relations.is_parent(dims, "p", "q"), relations.join_of_siblings(dims, "p", "q").alias("j")).collect()
    assert [(r[0], r[1]) for r in out] == [(True, True), (True, False), (False, False), (False, False)]
    assert tuple(out[3].j) == ("x", "y", 0) and out[0].j is None


def test_reports_top_and_drift(small):
    base, dims = small
    thr = Threshold.absolute("0.4")
    report = {r.counter: r.value for r in summary.report(base, dims, thr).collect()}
    whole = summary.succinct_summary(base, dims, thr)
    assert report["summary"] == whole.count() and report["most_general"] == whole.where("kind <> 'base'").count()
    assert summary.top_groups(whole, 2).count() == 2
    assert summary.compare_summaries(whole, whole, dims).count() == 0
    assert summary.compare_summaries(whole.limit(1), whole, dims).count() == whole.count() - 1
    assert summary.items(whole, dims).where("dim = 'a'").count() == whole.where("(star_mask & 4) = 0").count()


def test_cover_and_probability(small):
    base, dims = small
    r = relations.cell_probability(base, {"a": "a", "c": None}).first()
    want = base.where("a = 'a' AND c IS NULL").agg(F.sum("n"), F.sum("pos")).first()
    assert (r.n, r.pos) == tuple(want)
    assert relations.cell_probability(base, {"a": "nowhere"}).count() == 0
