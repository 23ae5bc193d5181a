"""The registered queries: every method, variant, baseline and measure over the workloads."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minorlens import oracles
from minorlens.functions.threshold import Threshold
from minorlens.operators import cube, relations, summary
from minorlens.operators.model import GroupSpec, base_cells, encode
from minorlens.plans import search
from minorlens.sources.staging import shared_dir
from minorlens.sources.tables import load_table
from minorlens.sources.workloads import WORKLOADS, Workload, event_dims
from minorlens.streaming.windows import base_cells_by_window

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

QUARTER = Threshold.absolute("0.25")
#: The bars of the threshold sweeps.
BARS = ("0.45", "0.47", "0.5", "0.55", "0.6", "0.7", "0.75", "0.8", "0.9")


def bar_of(w: Workload) -> Threshold:
    return QUARTER if w.name == "example" else Threshold.lift(w.lift)


def stated(w: Workload) -> tuple[str, bool]:
    """The bar for the SQL side."""
    return ("0.25", False) if w.name == "example" else (w.lift, True)


def base_of(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    return base_cells(w.view(spark, sf_dir), w.spec)


def add(name: str, query: Query, oracle: str | None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def over(name: str, workloads: str, build: Callable[[DataFrame, Workload], DataFrame], oracle: Callable[[Workload], str] | None) -> None:
    """Register build over the base cells of each workload."""
    for w in map(WORKLOADS.__getitem__, workloads.split()):
        add(f"{name}_{w.name}", lambda spark, sf_dir, w=w: build(base_of(spark, sf_dir, w), w), oracle(w) if oracle else None)


def found(base: DataFrame, w: Workload, method: str, **options) -> search.SearchResult:
    return summary.mined(base, w.dims, bar_of(w), method, **options)


def visited(r: search.SearchResult) -> DataFrame:
    return r.data.decode(r.visited, "probable")


def counters(base: DataFrame, w: Workload) -> DataFrame:
    """Sizes of answers and work of both searches, counted the same way as the published ones."""
    data = encode(base, w.dims)
    bar = bar_of(w).resolve(data.n, data.pos)
    look, dyn = search.lookahead_search(data, bar), search.dynamic_search(data, bar)
    reached = bar.test(F.col("n"), F.col("pos"))
    cells = cube.lattice_cube(data)
    r = cells.agg(F.count("*").alias("cube_cells"), F.count(F.when(reached, 1)).alias("probable"), F.count(F.when(reached & (data.layout.star_mask() == 0), 1)).alias("base_probable")).first()
    values = r.asDict() | {"most_general": dyn.general().count()}
    for tag, s in (("lookahead", look), ("dynamic", dyn)):
        values |= {f"{tag}_generated": s.counters["cells_generated"], f"{tag}_searched": s.counters["cells_searched"], f"{tag}_encountered": s.counters["probable_encountered"]}
    return base.sparkSession.createDataFrame(sorted(values.items()), "counter string, value long")


def probable(base: DataFrame, w: Workload) -> DataFrame:
    return cube.probable_groups(base, w.dims, bar_of(w), "pruned")


def flat_children(df: DataFrame, w: Workload) -> DataFrame:
    return df.select(*[F.col(f"cell.{c}").alias(f"of_{c}") for c in (*w.dims, "star_mask")], *w.dims, "star_mask", "n", "pos", "prob")


def unpruned(base: DataFrame, w: Workload) -> search.SearchResult:
    data = encode(base, w.dims)
    return search.enumerate_lattice(data, bar_of(w).resolve(data.n, data.pos))


def joined_siblings(base: DataFrame, w: Workload) -> DataFrame:
    """What the apex's children make of each other, two by two."""
    ones = cube.full_cube(base, w.dims).where(F.bit_count("star_mask") == len(w.dims) - 1)
    side = lambda name: ones.select(F.struct(*w.dims, "star_mask").alias(name))
    pairs = side("a").join(side("b"), F.col("a.star_mask") < F.col("b.star_mask"))
    return pairs.select(relations.join_of_siblings(w.dims, "a", "b").alias("j")).where("j IS NOT NULL").select("j.*")


def flat_path(df: DataFrame, w: Workload) -> DataFrame:
    names = (*w.dims, "star_mask")
    return df.select(*[F.col(f"start.{c}").alias(f"start_{c}") for c in names], *names, "n", "pos", "step", "prob")


def both_searches(data, bar) -> list[tuple]:
    out = []
    for name, method in (("lookahead", search.lookahead_search), ("dynamic", search.dynamic_search)):
        r = method(data, bar, local_rows=search.LOCAL_ROWS, keep="probable")
        out.append((name, r.counters["cells_generated"], r.counters["cells_searched"], r.counters["probable_encountered"], r.count_general()))
        r.unstage()
    return out


def count_general(data, bar) -> int:
    r = search.dynamic_search(data, bar, keep="probable")
    n = r.count_general()
    r.unstage()
    return n


def search_sweep(values: tuple[str, ...]) -> Callable[[DataFrame, Workload], DataFrame]:
    def build(base: DataFrame, w: Workload) -> DataFrame:
        data = encode(base, w.dims)
        rows = [(v, *r) for v in values for r in both_searches(data, Threshold.absolute(v).resolve(data.n, data.pos))]
        return base.sparkSession.createDataFrame(rows, "threshold string, search string, generated long, searched long, encountered long, most_general long")

    return build


def dimension_search(sizes: tuple[int, ...], value: str) -> Callable[[DataFrame, Workload], DataFrame]:
    def build(base: DataFrame, w: Workload) -> DataFrame:
        rows = []
        for k in sizes:
            data = encode(base.groupBy(*w.dims[:k]).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos")), w.dims[:k])
            rows += [(k, *r) for r in both_searches(data, Threshold.absolute(value).resolve(data.n, data.pos))]
        return base.sparkSession.createDataFrame(rows, "dimensions int, search string, generated long, searched long, encountered long, most_general long")

    return build


def threshold_sweep(values: tuple[str, ...]) -> Callable[[DataFrame, Workload], DataFrame]:
    def build(base: DataFrame, w: Workload) -> DataFrame:
        data = encode(base, w.dims)
        rows = []
        for v in values:
            bar = Threshold.lift(v).resolve(data.n, data.pos)
            rows.append((v, summary.count_probable(data, bar), summary.base_side(data, bar).count(), count_general(data, bar)))
        return base.sparkSession.createDataFrame(rows, "threshold string, probable long, base_probable long, most_general long")

    return build


def dimension_sweep(sizes: tuple[int, ...], value: str) -> Callable[[DataFrame, Workload], DataFrame]:
    def build(base: DataFrame, w: Workload) -> DataFrame:
        rows = []
        for k in sizes:
            dims = w.dims[:k]
            data = encode(base.groupBy(*dims).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos")), dims)
            bar = Threshold.absolute(value).resolve(data.n, data.pos)
            rows.append((k, summary.count_probable(data, bar), count_general(data, bar)))
        return base.sparkSession.createDataFrame(rows, "dimensions int, probable long, most_general long")

    return build


over("base_cells", "toxic events urgent star half_normal synthetic poor signs turns pages parts leaked", lambda b, w: b, oracles.base_cells)
over("base_probable", "toxic events urgent star half_normal synthetic", lambda b, w: cube.base_probable(b, bar_of(w)), oracles.base_probable)
over("apex_stats", "toxic events urgent star half_normal synthetic", lambda b, w: cube.apex_stats(b), oracles.apex_stats)
over("cube_expand", "toxic star", lambda b, w: cube.full_cube(b, w.dims), oracles.cube)
over("cube_lattice", "toxic urgent", lambda b, w: cube.full_cube(b, w.dims, "lattice"), oracles.cube)
over("bottom_up_cube", "toxic events", lambda b, w: cube.bottom_up_cube(b, w.dims), oracles.cube)
over("iceberg", "toxic star", lambda b, w: cube.iceberg_cube(b, w.dims, min_n=20, min_pos=5), lambda w: oracles.cube(w, "n >= 20 AND pos >= 5"))
over("probable_groups", "toxic events", lambda b, w: cube.probable_groups(b, w.dims, bar_of(w)), lambda w: oracles.cube(w, "good"))
over("probable_lattice", "urgent", lambda b, w: cube.probable_groups(b, w.dims, bar_of(w), "lattice"), lambda w: oracles.cube(w, "good"))
over("probable_bottom_up", "star", lambda b, w: cube.probable_groups(b, w.dims, bar_of(w), "bottom_up"), lambda w: oracles.cube(w, "good"))
over("probable_pruned", "toxic half_normal", probable, lambda w: oracles.cube(w, "good"))
over("most_general_lookahead", "toxic events star", lambda b, w: summary.most_general(b, w.dims, bar_of(w), "lookahead"), oracles.most_general)
over("most_general_rescan", "toxic", lambda b, w: (r := found(b, w, "lookahead", strategy="rescan")).data.decode(r.general("levels")), oracles.most_general)
over("most_general_dynamic", "toxic urgent half_normal poor signs turns pages parts leaked", lambda b, w: summary.most_general(b, w.dims, bar_of(w)), oracles.most_general)
over("most_general_levelwise", "toxic star", lambda b, w: summary.most_general(b, w.dims, bar_of(w), "levelwise"), oracles.most_general)
over("most_general_localdfs", "toxic events", lambda b, w: summary.most_general(b, w.dims, bar_of(w), "local"), oracles.most_general)
over("most_general_theta", "toxic", lambda b, w: summary.most_general(b, w.dims, bar_of(w), "dynamic", "theta"), oracles.most_general)
over("most_general_supported", "toxic", lambda b, w: summary.most_general(b, w.dims, bar_of(w), "lookahead", min_n=5), lambda w: oracles.supported(w, 5))
over("summary", "toxic star half_normal", lambda b, w: summary.succinct_summary(b, w.dims, bar_of(w)), oracles.summary)
over("summary_ratio", "toxic urgent", lambda b, w: summary.summary_ratio(b, w.dims, bar_of(w)), oracles.summary_ratio)
over("lookahead_visited", "toxic urgent", lambda b, w: visited(found(b, w, "lookahead")), oracles.lookahead_visited)
over("lookahead_encountered", "toxic", lambda b, w: (r := found(b, w, "lookahead")).data.decode(r.encountered), oracles.lookahead_encountered)
over("dynamic_visited", "toxic half_normal", lambda b, w: visited(found(b, w, "dynamic")), oracles.dynamic_visited)
over("dynamic_encountered", "toxic", lambda b, w: (r := found(b, w, "dynamic")).data.decode(r.encountered), oracles.dynamic_encountered)
for _order, _make in (("fixed", "live"), ("fixed", "all"), ("probability", "all"), ("support", "live"), ("support", "all"), ("probability_asc", "all"), ("probability_asc", "live")):
    over(
        f"ablation_{_order}_{_make}", "toxic", lambda b, w, o=_order, m=_make: visited(found(b, w, "dynamic", order_by=o, generate=m)),
        lambda w, o=_order, m=_make: oracles.dynamic_visited(w, order=o, live=m == "live"),
    )
over("search_counters", "toxic star", counters, oracles.counters)
over("parents", "toxic", lambda b, w: relations.parents(probable(b, w), w.dims), oracles.parents)
over("children", "toxic", lambda b, w: flat_children(relations.children(probable(b, w), b, w.dims), w), oracles.children)
over("best_child", "toxic", lambda b, w: flat_children(relations.best_child(probable(b, w), b, w.dims), w), oracles.best_child)
over("non_monotone", "toxic", lambda b, w: relations.non_monotone_chains(cube.full_cube(b, w.dims), w.dims, cube.resolve(b, bar_of(w))), oracles.non_monotone)
over("classify", "toxic", lambda b, w: summary.classify_cells(cube.full_cube(b, w.dims), summary.succinct_summary(b, w.dims, bar_of(w)), w.dims), oracles.classify)
over("example_summary", "example", lambda b, w: summary.succinct_summary(b, w.dims, QUARTER), lambda w: oracles.summary(w, "0.25", False))
over("example_lookahead", "example", lambda b, w: visited(found(b, w, "lookahead")), lambda w: oracles.lookahead_visited(w, "0.25", False))
over("example_dynamic", "example", lambda b, w: visited(found(b, w, "dynamic")), lambda w: oracles.dynamic_visited(w, "0.25", False))
over("example_counters", "example", counters, lambda w: oracles.counters(w, "0.25", False))
over("search_measures", "toxic events", lambda b, w: summary.search_measures(b, w.dims, bar_of(w)), oracles.search_measures)
over("most_general_brute_force", "toxic", lambda b, w: summary.brute_force_most_general(b, w.dims, bar_of(w)), oracles.most_general)
over("enumerated_lattice", "toxic", lambda b, w: visited(unpruned(b, w)), lambda w: f"WITH {oracles.ctes(w)} SELECT {oracles.cell_columns(w)}, good AS probable FROM cells")
over("lookahead_reversed", "toxic", lambda b, w: visited(found(b, w, "lookahead", order=w.dims[::-1])), lambda w: oracles.lookahead_visited(w, order=w.dims[::-1]))
for _method in ("dynamic", "levelwise"):
    over(f"most_general_supported_{_method}", "toxic", lambda b, w, m=_method: summary.most_general(b, w.dims, bar_of(w), m, min_n=5), lambda w: oracles.supported(w, 5))
over("cover", "toxic", lambda b, w: relations.cover(b, {"lang": "en", "quality": 1}), lambda w: oracles.cover(w, "lang = 'en' AND quality = 1"))
over("cell_probability", "toxic", lambda b, w: relations.cell_probability(b, {"lang": "en", "quality": 0}), lambda w: oracles.cell_probability(w, "lang = 'en' AND quality = 0"))
over("sibling_join", "toxic", lambda b, w: joined_siblings(b, w), oracles.sibling_join)
over("probable_path", "toxic", lambda b, w: flat_path(relations.probable_path(summary.most_general(b, w.dims, bar_of(w)), b, w.dims), w), oracles.probable_path)
over("classify_counted", "toxic", lambda b, w: summary.classify_cells(cube.full_cube(b, w.dims), summary.succinct_summary(b, w.dims, bar_of(w)), w.dims, b, cube.resolve(b, bar_of(w))), oracles.classify_counted)
over("search_sweep", "half_normal", search_sweep(BARS), lambda w: oracles.search_sweep(w, BARS))
# the complete synthetic shape: its cube is out of reach of SQL, tests compare smaller tables with brute force
over("search_sweep", "synthetic", search_sweep(("0.47", "0.6", "0.9")), None)
over("most_general_dynamic", "synthetic", lambda b, w: summary.most_general(b, w.dims, bar_of(w)), None)
over("dimension_search", "synthetic", dimension_search((4, 6, 8), "0.6"), None)
over("dimension_sweep_counts", "synthetic", dimension_sweep((4, 5, 6), "0.5"), lambda w: oracles.dimension_sweep(w, (4, 5, 6), "0.5"))
over("threshold_sweep_counts", "toxic", threshold_sweep(("1.2", "1.5", "2", "3")), lambda w: oracles.threshold_sweep(w, ("1.2", "1.5", "2", "3")))
over("dimension_sweep_counts", "half_normal", dimension_sweep((2, 3, 4), "0.5"), lambda w: oracles.dimension_sweep(w, (2, 3, 4), "0.5"))

STREAM_DIMS = ("dow", "k_bucket")


def _window_rows(cells: DataFrame) -> DataFrame:
    return cells.select(F.date_format("window_start", "yyyy-MM-dd HH:mm:ss").alias("window_start"), *STREAM_DIMS, "n", "pos")


def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Daily base cells of the event stream: what the watermark has closed, in append mode."""
    schema = load_table(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    rows = stream.select("ts", *event_dims()[1::2], (F.col("event_type") == "error").alias("hit"))
    cells = base_cells_by_window(rows, GroupSpec(STREAM_DIMS, target="hit"), F.window("ts", "1 day"))
    at = f"{shared_dir(spark)}/minorlens-stream-{uuid.uuid4().hex}"
    query = cells.writeStream.outputMode("append").format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return _window_rows(spark.read.schema(cells.schema).parquet(f"{at}/out"))


def windows_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The batch twin over sliding windows."""
    events = load_table(spark, sf_dir, "events")
    rows = events.select("ts", *event_dims()[1::2], (F.col("event_type") == "error").alias("hit"))
    return _window_rows(base_cells_by_window(rows, GroupSpec(STREAM_DIMS, target="hit"), F.window("ts", "2 days", "1 day")))


add("stream_tumbling", stream_tumbling, oracles.windows("1 day", "1 day", True))
add("windows_sliding", windows_sliding, oracles.windows("1 day", "2 days", False))
