"""Streams against batches, SQL functions, sinks and plans."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from minorlens import queries
from minorlens.functions.sqlapi import register_functions, summary_of_query
from minorlens.functions.threshold import Threshold
from minorlens.operators import around, cube, summary
from minorlens.operators.general import keep_most_general
from minorlens.operators.model import GroupSpec, base_cells, encode
from minorlens.operators.summary import succinct_summary
from minorlens.sources.tables import load, register_views, save_cells, save_table
from minorlens.sources.workloads import WORKLOADS, example
from minorlens.streaming.windows import base_cells_by_window, once, running_base_cells, summarise_windows

SPEC = GroupSpec(("k",), target="hit")


@pytest.fixture
def stream(spark, tmp_path):
    """Two files: the second has a row that is too late, a repeated event and newer windows."""
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    schema = "event_id long, ts timestamp, k string, hit boolean"
    spark.createDataFrame([(1, at(1), "a", True), (2, at(2), "b", False), (3, at(30), "a", True)], schema).coalesce(1).write.parquet(f"{tmp_path}/in/1")
    spark.createDataFrame([(3, at(30), "a", True), (4, at(3), "b", True), (5, at(80), "a", False)], schema).coalesce(1).write.parquet(f"{tmp_path}/in/2")
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(f"{tmp_path}/in")
    return rows, spark.read.schema(schema).option("recursiveFileLookup", True).parquet(f"{tmp_path}/in"), tmp_path


def test_closed_windows_are_summarised(stream):
    rows, _, tmp = stream
    seen = []
    cells = base_cells_by_window(rows, SPEC, F.window("ts", "1 day"))
    query = summarise_windows(cells, ("k",), Threshold.absolute("0.5"), lambda df, i: seen.extend(df.collect()), f"{tmp}/state")
    query.awaitTermination()
    got = {(str(r.window_start)[:10], r.k, r.star_mask, r.kind) for r in seen}
    assert ("2024-01-01", None, 1, "general") in got and all(g[0] < "2024-01-03" for g in got)


def test_running_cells_equal_batch(stream, spark):
    rows, batch, _ = stream
    query = running_base_cells(rows, SPEC).writeStream.outputMode("complete").format("memory").queryName("running").trigger(availableNow=True).start()
    query.awaitTermination()
    assert sorted(spark.table("running").collect()) == sorted(running_base_cells(batch, SPEC).collect())
    assert once(batch, "event_id").count() == 5 and once(rows, "event_id").isStreaming


def test_session_windows(stream):
    _, batch, _ = stream
    out = base_cells_by_window(batch, SPEC, F.session_window("ts", "90 minutes")).collect()
    assert len(out) == 5 or sum(r.n for r in out) == 6


def test_sql_surface(spark, sf):
    register_views(spark, sf)
    register_functions(spark)
    r = spark.sql("SELECT prob(4L, 1L) p, lift(4L, 1L, 100L, 10L) l").first()
    assert (r.p, r.l) == (0.25, 2.5)
    groups = spark.sql("SELECT * FROM class_groups(TABLE(SELECT lang, source, n_chars > 1000 AS hit FROM documents) WITH SINGLE PARTITION, 'hit')")
    want = spark.table("documents").groupBy("lang").agg(F.count("*").alias("n")).collect()
    assert {(r.value, r.n) for r in groups.where("dim = 'lang'").collect()} == {(r.lang, r.n) for r in want}
    out = summary_of_query(spark, "SELECT lang, source, n_chars > :least AS hit FROM documents", ("lang", "source"), "hit", Threshold.lift("1.2"), least=1500)
    assert out.where("kind <> 'base'").count() > 0


def test_sources_and_sinks(spark, tmp_path):
    base = base_cells(example(spark), WORKLOADS["example"].spec)
    cells = succinct_summary(base, ("a", "b", "c"), queries.QUARTER)
    save_cells(cells, f"{tmp_path}/cells")
    back = load(spark, f"{tmp_path}/cells").where("star_mask = 3")
    assert back.count() == cells.where("star_mask = 3").count() and "PartitionFilters: [isnotnull(star_mask" in back._jdf.queryExecution().toString()
    save_table(cells, "saved_cells", 2, ("star_mask",))
    assert spark.table("saved_cells").count() == cells.count()
    spark.sql("DROP TABLE saved_cells")
    with pytest.raises(ValueError):
        load(spark, str(tmp_path), "csv")


def test_plans(spark, sf):
    base = base_cells(WORKLOADS["toxic"].view(spark, sf), WORKLOADS["toxic"].spec)
    data = encode(base, WORKLOADS["toxic"].dims)
    cells = data.rows.select(F.col("r0").alias("w0"), "n", "pos")
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan(keep_most_general(cells, data.layout, "submask"))
    assert "NestedLoop" in plan(keep_most_general(cells, data.layout, "theta"))
    raw = plan(base)
    assert "Python" not in raw and "text" not in raw.split("ReadSchema")[1].split("\n")[0]


@pytest.mark.parametrize("name", ["example_counters_example", "windows_sliding"])
def test_registered_queries_run(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).count() > 0


def test_every_core_query_has_an_oracle():
    """But for searches of the ten-dimensional table, whose cube SQL cannot hold: test_search.py has them on small tables."""
    assert set(queries.QUERIES) - set(queries.ORACLES) == {"search_sweep_synthetic", "most_general_dynamic_synthetic", "dimension_search_synthetic"}


def test_summary_table_function(spark):
    """Per partition, as the distributed summary gives it."""
    register_functions(spark)
    rows = [(g, a, b, (i * 7 + len(a or "")) % 5 < 2) for i, (g, a, b) in enumerate([(g, a, b) for g in "xy" for a in ("p", "q", None) for b in ("1", "2") for _ in range(4)])]
    df = spark.createDataFrame(rows, "g string, a string, b string, hit boolean")
    df.createOrReplaceTempView("grouped")
    for g in "xy":
        out = spark.sql(f"SELECT * FROM probable_summary(TABLE(SELECT a, b, hit FROM grouped WHERE g = '{g}') WITH SINGLE PARTITION, 'hit', '0.4')").collect()
        base = base_cells(df.where(F.col("g") == g), GroupSpec(("a", "b"), target="hit"))
        want = succinct_summary(base, ("a", "b"), Threshold.absolute("0.4")).collect()
        shown = lambda r: {d: r[d] for d, m in (("a", 2), ("b", 1)) if not r.star_mask & m}
        assert sorted((str(sorted(r.cell.items())), r.n, r.pos, r.kind) for r in out) == sorted((str(sorted(shown(r).items())), r.n, r.pos, r.kind) for r in want)


def test_operators_around(spark):
    df = spark.createDataFrame([(1, 0.5), (2, 2.0), (3, None), (4, 9.0)], "k int, v double")
    assert [r[0] for r in df.orderBy("k").select(around.bucketize("v", [5, 1])).collect()] == [0, 1, None, 2]
    assert around.sizes_of_dimensions(df, ("k", "v"), exact=True).first().asDict() == {"k": 4, "v": 3}
    sweep = around.sweep_changes(df.where("v IS NOT NULL"), "k", "v").orderBy("k").collect()
    assert [(r.v_former, r.v_change, r.v_total, r.v_quarter) for r in sweep] == [(None, None, 0.5, 1), (0.5, 1.5, 2.5, 2), (2.0, 7.0, 11.5, 3)]
    spans = spark.createDataFrame([("a", 0.0, 2.0), ("b", 1.0, 10.0)], "name string, low double, high double")
    assert sorted((r.k, r.name) for r in around.in_interval(df, "v", spans, 3.0).collect()) == [(1, "a"), (2, "b"), (4, "b")]
    events = spark.createDataFrame([("x", 1), ("x", 5), ("y", 5)], "who string, t int")
    states = spark.createDataFrame([("x", 2, "low"), ("x", 5, None), ("z", 1, "no")], "who string, t int, state string")
    assert sorted((r.who, r.t, r.state) for r in around.as_of(events, states, "who", "t", "state").collect()) == [("x", 1, None), ("x", 5, None), ("y", 5, None)]
    base = base_cells(example(spark), WORKLOADS["example"].spec)
    table = summary.pivot_cells(cube.full_cube(base, ("a", "b", "c")), "a", "b", ("a", "b", "c")).orderBy("a").collect()
    assert [r.a for r in table] == ["a1", "a2"] and table[0].b2 == 4 / 11
