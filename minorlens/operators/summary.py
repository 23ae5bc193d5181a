"""Succinct summaries of a class: base probable and most general probable cells."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from minorlens.functions.threshold import Bar, Threshold, prob
from minorlens.operators.cube import candidate_cells, lattice_cube, with_statistics
from minorlens.operators.general import keep_most_general
from minorlens.operators.model import Encoded, encode
from minorlens.operators.relations import bit, covers
from minorlens.plans import search
from minorlens.sources.staging import stage

METHODS = {
    "lookahead": search.lookahead_search, "dynamic": search.dynamic_search, "levelwise": search.levelwise_search,
    "local": lambda data, bar, **options: search.lookahead_search(data, bar, local_rows=200_000, **options),
}


def mined(base: DataFrame, dims: tuple[str, ...], threshold: Threshold, method: str = "dynamic", order: tuple[str, ...] | None = None, **options) -> search.SearchResult:
    """Encode base cells and run a search over them."""
    if method not in METHODS:
        raise ValueError("method: " + ", ".join(METHODS))
    data = encode(base, dims, order)
    if method == "levelwise":
        options.pop("keep", None)  # it visits no more than it has to keep
    return METHODS[method](data, threshold.resolve(data.n, data.pos), **options)


def most_general(base: DataFrame, dims: tuple[str, ...], threshold: Threshold, method: str = "dynamic", strategy: str = "submask", **options) -> DataFrame:
    """The most general probable cells, by any of the searches."""
    found = mined(base, dims, threshold, method, keep="probable", **options)
    return found.data.decode(found.encountered if method == "levelwise" else found.general(strategy))


def base_side(data: Encoded, bar: Bar) -> DataFrame:
    """Base probable cells as packed cells."""
    own = data.rows.where(bar.test(F.col("n"), F.col("pos")))
    return own.select(*[F.col(r).alias(w) for r, w in zip(data.layout.names("r"), data.layout.names())], "n", "pos")


def succinct_summary(base: DataFrame, dims: tuple[str, ...], threshold: Threshold, method: str = "dynamic", **options) -> DataFrame:
    """Base probable and most general cells, with kind base, general or both."""
    found = mined(base, dims, threshold, method, keep="probable", **options)
    general = found.encountered if method == "levelwise" else found.general()
    return found.data.decode(_tagged(found.data, found.bar, general), "kind")


def _tagged(data: Encoded, bar: Bar, general: DataFrame) -> DataFrame:
    names = data.layout.names()
    sides = base_side(data, bar).withColumn("s", F.lit(1)).union(general.select(*names, "n", "pos").withColumn("s", F.lit(2)))
    kind = F.element_at(F.array(F.lit("base"), F.lit("general"), F.lit("both")), F.sum("s").cast("int"))
    return sides.groupBy(*names, "n", "pos").agg(kind.alias("kind"))


def brute_force_most_general(base: DataFrame, dims: tuple[str, ...], threshold: Threshold) -> DataFrame:
    """The baseline: the complete cube, the cells that reach the bar, and a comparison of all pairs of those."""
    data = encode(base, dims)
    bar = threshold.resolve(data.n, data.pos)
    probable = stage(lattice_cube(data).where(bar.test(F.col("n"), F.col("pos"))), "probable")
    return data.decode(keep_most_general(probable, data.layout, "theta"))


def count_probable(data: Encoded, bar: Bar) -> int:
    """How many cells reach the bar: the look-ahead search without its stop at them, which keeps no cell of a branch.

    Cells of one base cell are not expanded: all below them have its counts.
    """
    found = search.lookahead_search(data, bar, local_rows=search.LOCAL_ROWS, prune=False, keep="count")
    found.unstage()
    return found.counters["probable_encountered"]


def report(base: DataFrame, dims: tuple[str, ...], threshold: Threshold, method: str = "dynamic", **options) -> DataFrame:
    """Counters of one run: (counter, value). A cell that is base and general counts once in the summary."""
    found = mined(base, dims, threshold, method, keep="probable", **options)
    names = found.data.layout.names()
    began = time.time()
    general = stage((found.encountered if method == "levelwise" else found.general()).select(*names), "general")
    n_general = general.count()
    found.seconds["postprocessing"] = time.time() - began
    base_n = base_side(found.data, found.bar).count()
    both = general.where(found.data.layout.star_mask() == 0).count()
    values = found.counters | {"base_probable": base_n, "most_general": n_general, "summary": base_n + n_general - both}
    return base.sparkSession.createDataFrame(sorted(values.items()), "counter string, value long")


def search_measures(base: DataFrame, dims: tuple[str, ...], threshold: Threshold) -> DataFrame:
    """One row for either search: its counters, the share of the cube that it searched, and what it saved against the look-ahead search."""
    data = encode(base, dims)
    bar = threshold.resolve(data.n, data.pos)
    cube_cells = lattice_cube(data).count()
    runs = {"lookahead": search.lookahead_search(data, bar), "dynamic": search.dynamic_search(data, bar)}
    first = runs["lookahead"].counters["cells_searched"]
    rows = []
    for name, run in runs.items():
        c = run.counters
        searched = c["cells_searched"]
        rows.append((name, cube_cells, c["cells_generated"], searched, c["probable_encountered"], run.general().count(), searched / cube_cells if cube_cells else None, 1 - searched / first if first else None))
    return base.sparkSession.createDataFrame(rows, "search string, cube_cells long, generated long, searched long, encountered long, most_general long, search_fraction double, saving double")


def summary_ratio(base: DataFrame, dims: tuple[str, ...], threshold: Threshold, method: str = "dynamic") -> DataFrame:
    """One row: sizes of cube parts and their shares of all probable cells."""
    found = mined(base, dims, threshold, method, keep="probable")
    data, bar = found.data, found.bar
    reached = bar.test(F.col("n"), F.col("pos"))
    probable = with_statistics(data, candidate_cells(data, bar)).where(reached).agg(F.count("*").alias("probable"))
    kinds = _tagged(data, bar, found.general() if method != "levelwise" else found.encountered)
    is_ = lambda *k: F.count(F.when(F.col("kind").isin(*k), 1))
    sizes = kinds.agg(is_("base", "both").alias("base_probable"), is_("general", "both").alias("most_general"), F.count("*").alias("summary"))
    share = lambda c: F.when(F.col("probable") > 0, F.col(c) / F.col("probable")).cast("double").alias(f"{c}_share")
    return probable.crossJoin(sizes).select("probable", "base_probable", "most_general", "summary", share("base_probable"), share("most_general"), share("summary"))


def classify_cells(cells: DataFrame, summary: DataFrame, dims: tuple[str, ...], base: DataFrame | None = None, bar: Bar | None = None) -> DataFrame:
    """What a summary says of cells (dims, star_mask): adds status.

    listed: in the summary. not_probable: above no base probable cell, or below no most
    general one. candidate: between both borders, where the summary cannot tell; with
    base and bar it is counted and becomes probable or not_probable.
    """
    names = (*dims, "star_mask")
    same = lambda x, y: reduce(lambda a, b: a & b, [F.col(f"{x}.{c}").eqNullSafe(F.col(f"{y}.{c}")) for c in names])
    asked = cells.select(*names).distinct().select(F.struct(*names).alias("cell"))
    top = summary.where("kind IN ('general', 'both')").select(F.struct(*names).alias("g"))
    low = summary.where("kind IN ('base', 'both')").select(*dims, F.lit(1).cast("long").alias("n"), F.lit(1).cast("long").alias("pos"))
    listed = summary.select(F.struct(*names).alias("s"))
    live = covers(cells, low, dims).select("cell").distinct()
    masks = sorted(r[0] for r in top.select("g.star_mask").distinct().collect())
    above = asked.withColumn("m", F.explode(F.array(*[F.lit(m).cast("long") for m in masks]))) if masks else asked.withColumn("m", F.lit(0).cast("long")).limit(0)
    above = above.where(F.col("m").bitwiseAND(F.col("cell.star_mask")) == F.col("cell.star_mask"))
    key = F.struct(*[F.when(F.col("m").bitwiseAND(F.lit(bit(dims, d))) == 0, F.col(f"cell.{d}")).alias(d) for d in dims], F.col("m").alias("star_mask"))
    above = above.withColumn("k", key).join(top, same("k", "g"), "left_semi").select("cell").distinct()
    mark = lambda df, left, flag: df.select(F.col(left).alias(flag))
    out = asked.join(mark(listed, "s", "l"), same("cell", "l"), "left").join(mark(live, "cell", "v"), same("cell", "v"), "left").join(mark(above, "cell", "u"), same("cell", "u"), "left")
    between = F.lit("candidate")
    if base is not None:
        sums = covers(cells, base, dims).groupBy("cell").agg(F.sum("n").alias("n"), F.sum("pos").alias("pos")).withColumnRenamed("cell", "c")
        out = out.join(sums, same("cell", "c"), "left")
        between = F.when(bar.test(F.col("n"), F.col("pos")), "probable").otherwise("not_probable")
    status = F.when(F.col("l").isNotNull(), "listed").when(F.col("v").isNull() | F.col("u").isNull(), "not_probable").otherwise(between)
    return out.select(*[F.col(f"cell.{c}").alias(c) for c in names], status.alias("status"))


def top_groups(cells: DataFrame, k: int, by: str = "prob") -> DataFrame:
    """The k first cells by prob or n, ties by the other and the group-by."""
    order = ["prob", "n"] if by == "prob" else ["n", "prob"]
    return cells.orderBy(*[F.desc(c) for c in order], "star_mask", *[c for c in cells.columns if c not in ("prob", "n", "pos", "star_mask")]).limit(k)


def compare_summaries(before: DataFrame, after: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Cells that came or went between two summaries: dims, star_mask, kind, change."""
    names = (*dims, "star_mask", "kind")
    gone = before.select(*names).exceptAll(after.select(*names)).withColumn("change", F.lit("gone"))
    return after.select(*names).exceptAll(before.select(*names)).withColumn("change", F.lit("new")).union(gone)


def pivot_cells(cells: DataFrame, rows: str, columns: str, dims: tuple[str, ...]) -> DataFrame:
    """Probabilities of the cells that fix exactly two dimensions, as a table of one by the other."""
    mask = (1 << len(dims)) - 1 - bit(dims, rows) - bit(dims, columns)
    return cells.where(F.col("star_mask") == mask).groupBy(rows).pivot(columns).agg(F.first(prob(F.col("n"), F.col("pos"))))


def items(cells: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """Cells unpivoted to the (dim, value) pairs that they fix."""
    pairs = F.array(*[F.when(F.col("star_mask").bitwiseAND(F.lit(bit(dims, d))) == 0, F.struct(F.lit(d).alias("dim"), F.col(d).cast("string").alias("value"))) for d in dims])
    rows = cells.select("star_mask", "n", "pos", prob(F.col("n"), F.col("pos")).alias("prob"), F.explode(F.filter(pairs, lambda p: p.isNotNull())).alias("p"))
    return rows.select("p.dim", "p.value", "star_mask", "n", "pos", "prob")
