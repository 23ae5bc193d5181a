"""Searches for the most general probable cells, level by level.

What a depth-first search decides at a cell depends on the cell, its path and its
right siblings alone, never on what other branches found. So all cells of one depth
are visited at once, as one aggregation over the base cells that they cover; the
visited set is the same, and there are at most n + 1 rounds.
"""

from __future__ import annotations

import itertools
import math
import time
from dataclasses import dataclass
from dataclasses import field as dc_field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from minorlens.functions.threshold import Bar
from minorlens.operators.cube import candidate_cells, expand, with_statistics
from minorlens.operators.general import _without_descendants, count_most_general, keep_most_general
from minorlens.operators.model import Encoded, Layout
from minorlens.plans.local_kernel import COUNTED, PROBABLE, finish_locally, opened
from minorlens.sources.staging import stage, unstage

#: Rows that levels may hold, as copies of base cells, before base cells are read again instead.
CARRY_ROWS = 200_000_000
#: Base cells of a branch that one task finishes.
LOCAL_ROWS = 400_000
#: Rows of branches that are dealt to tasks at once, where they come from the base cells directly.
PASS_ROWS = 1 << 22


def _passes(rows: int, lay: Layout) -> int:
    """In how many parts the branches of single dimensions are dealt, so that one part's copies of base cells lie on disk at a time."""
    return max(1, min(lay.n, -(-rows // PASS_ROWS)))


@dataclass
class SearchResult:
    """visited: w0.., n, pos, probable, live, level of every generated cell; counters by name."""

    data: Encoded
    bar: Bar
    visited: DataFrame
    counters: dict[str, int] = dc_field(default_factory=dict)
    seconds: dict[str, float] = dc_field(default_factory=dict)
    #: The staged tables that visited reads.
    tables: list[DataFrame] = dc_field(default_factory=list, repr=False)

    @property
    def encountered(self) -> DataFrame:
        return self.visited.where("probable").select(*self.data.layout.names(), "n", "pos")

    def general(self, strategy: str = "submask") -> DataFrame:
        """The most general probable cells, by the generality filter."""
        return keep_most_general(self.encountered, self.data.layout, strategy)

    def count_general(self) -> int:
        """How many cells general() has, without listing them."""
        return count_most_general(self.encountered, self.data.layout)

    def unstage(self) -> None:
        """Delete the visited cells from shared storage, when no plan reads them any more."""
        for t in self.tables:
            unstage(t)


def _tally(nodes: DataFrame, layout: Layout, counters: dict[str, int], expandable: Column, small: Column | None = None) -> tuple[int, int, int]:
    """Add a level's counts; how many of its cells are to be expanded, how many of those are small, and the rows of the small."""
    small = F.lit(False) if small is None else small
    base_level = layout.level() == layout.n
    r = nodes.agg(
        F.count("*").alias("all"), F.count(F.when(F.col("probable"), 1)).alias("probable"),
        F.count(F.when(~(base_level & ~F.col("probable")), 1)).alias("searched"), F.count(F.when(expandable, 1)).alias("expandable"),
        F.count(F.when(expandable & small, 1)).alias("small"), F.coalesce(F.sum(F.when(expandable & small, F.col("rows") if "rows" in nodes.columns else F.lit(0))), F.lit(0)).alias("rows"),
    ).first()
    for name, value in (("cells_generated", r["all"]), ("cells_searched", r["searched"]), ("probable_encountered", r["probable"]), ("levels", 1)):
        counters[name] = counters.get(name, 0) + value
    return r["expandable"], r["small"], r["rows"]


def _finished(done: DataFrame, layout: Layout, counters: dict[str, int]) -> DataFrame:
    """Add the counts of branches that were finished locally; their cells without the rows of counts."""
    at = lambda level, c: F.coalesce(F.sum(F.when(F.col("level") == level, F.col(c))), F.lit(0))
    r = done.agg(at(COUNTED, "n"), at(COUNTED, "pos"), at(PROBABLE, "n")).first()
    for name, value in zip(("cells_generated", "cells_searched", "probable_encountered"), r):
        counters[name] = counters.get(name, 0) + value
    return done.where("level >= 0").select(*layout.names(), "n", "pos", "probable", "live", "level")


def _supported_live(carry: DataFrame, names: list[str], bar: Bar, min_n: int) -> DataFrame:
    """Cells in which some min_n rows could reach the bar: the best base cells first, the last one in part.

    Base cells of equal counts are summed before they are ordered, so a cell brings as many rows
    to its task as it has different counts. The order is exact for counts below 3e9.
    """
    wide = lambda c: c.cast("decimal(38,0)")
    alike = carry.groupBy(*names, F.col("n").alias("n1"), F.col("pos").alias("pos1")).agg(F.sum("n").alias("n"), F.sum("pos").alias("pos"))
    ratio = F.col("pos1").cast("decimal(19,0)") / F.col("n1").cast("decimal(19,0)")
    order = Window.partitionBy(*names).orderBy(F.desc(ratio), "n1")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    rows = alike.select(*names, "n", "pos", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n0"), F.coalesce(F.sum("pos").over(before), F.lit(0)).alias("p0"))
    at = rows.where((F.col("n0") < min_n) & (F.col("n0") + F.col("n") >= min_n))
    best = wide(F.col("p0")) * F.col("n") + wide(F.col("pos")) * (F.lit(min_n) - F.col("n0"))
    return at.where(best * F.lit(bar.den) >= wide(F.col("n")) * F.lit(min_n * bar.num)).select(*names)


def lookahead_search(data: Encoded, bar: Bar, strategy: str = "carry", min_n: int = 0, local_rows: int = 0, prune: bool = True, keep: str = "all") -> SearchResult:
    """Bottom-up search in the fixed sequence of dimensions.

    A cell that reaches the bar is kept and ends its branch, as does a cell above no
    base cell that reaches it; the look ahead is one more maximum in the aggregation
    that counts the cell. strategy carry keeps each level's copies of base cells;
    rescan projects base cells anew to the group-bys of the cells to expand; auto
    changes from carry to rescan beyond CARRY_ROWS. local_rows: branches of at most so many
    rows are finished in one task each. min_n asks for that many rows in a
    probable cell too; base cells then no longer tell what is live, and a bound does.
    Without prune, cells that reach the bar are expanded too, so every probable cell is met once.
    keep probable or count: visited holds, of the branches finished locally, only the probable
    cells or none; the counters count all.
    """
    if strategy not in ("carry", "rescan", "auto") or keep not in ("all", "probable", "count"):
        raise ValueError(f"strategy {strategy}: carry, rescan or auto; keep {keep}: all, probable or count")
    if min_n and (local_rows or not prune):
        raise ValueError("local branches and complete searches do not support min_n")
    began = time.time()
    lay = data.layout
    names = lay.names()
    reached = bar.test(F.col("n"), F.col("pos"))
    rows = data.rows.withColumn("bp", reached)
    carry = rows.withColumns({w: F.lit(0).cast("long") for w in names} | {"last": F.lit(-1)})
    counters: dict[str, int] = {}
    levels, tables, rescan = [], [], strategy == "rescan"
    for level in range(lay.n + 1):
        sums = [F.sum("n").alias("n"), F.sum("pos").alias("pos"), F.max("bp").alias("live"), F.count("*").alias("rows")]
        nodes = carry.groupBy(*names, "last").agg(*sums)
        if min_n:
            possible = _supported_live(carry, names, bar, min_n).withColumn("can", F.lit(True))
            nodes = nodes.join(possible, names, "left").withColumn("live", F.coalesce("can", F.lit(False))).drop("can")
        nodes = stage(nodes.withColumn("probable", reached & (F.col("n") >= min_n)), "level")
        go_on = F.col("live") & (F.col("last") < lay.n - 1)
        go_on = ~F.col("probable") & go_on if prune else go_on
        tables.append(nodes)
        levels.append(nodes.select(*names, "n", "pos", "probable", "live", F.lit(level).alias("level")))
        small = F.col("rows") <= local_rows if local_rows and level else F.lit(False)
        expandable, n_small, small_rows = _tally(nodes, lay, counters, go_on, small)
        if not expandable:
            break
        grow = nodes.where(go_on)
        held = carry if not rescan else _rescanned(rows, grow, lay)
        if n_small:
            open_ = F.lit((1 << lay.n) - 1).cast("long").bitwiseAND(F.call_function("shiftleft", F.lit(-1).cast("long"), F.col("last") + 1))
            passes = _passes(small_rows, lay) if level == 1 else 1
            for k in range(passes):
                here = F.col("last") % passes == k
                branches = held.where(here).join(grow.where(small & here).select(*names), names, "left_semi")
                done = stage(finish_locally(branches.withColumn("items", open_), -(-small_rows // passes), data, bar, None, not prune, prune, keep), "local")
                tables.append(done)
                levels.append(_finished(done, lay, counters))
            grow = grow.where(~small)
            if n_small == expandable:
                break
        old, carry = carry, expand(held.join(grow.select(*names), names, "left_semi"), lay)
        if not rescan and (level or not local_rows):  # the first copies are made again rather than kept, where branches are finished next
            carry = stage(carry, "carry")
            unstage(old)
            counters["rows_carried"] = counters.get("rows_carried", 0) + carry.count()
            rescan = strategy == "auto" and counters["rows_carried"] > CARRY_ROWS
    unstage(carry)
    visited = reduce(DataFrame.union, levels)
    return SearchResult(data, bar, visited, counters, {"search": time.time() - began}, tables)


def _rescanned(rows: DataFrame, nodes: DataFrame, lay: Layout) -> DataFrame:
    """The base cells that the nodes cover, projected anew from all base cells."""
    names = lay.names()
    shapes = nodes.select(lay.star_mask().alias("sm"), "last").distinct().collect()
    if not shapes:
        return rows.withColumns({w: F.lit(0).cast("long") for w in names} | {"last": F.lit(-1)}).limit(0)
    masks = F.array(*[F.struct(F.lit(s["last"]).alias("last"), *[F.lit(k).cast("long").alias(f"m{i}") for i, k in enumerate(lay.keep(s["sm"]))]) for s in sorted(shapes)])
    out = rows.withColumn("m", F.explode(masks)).select(*rows.columns, *lay.projected("m", "r"), F.col("m.last").alias("last"))
    return out.join(nodes.select(*names), names, "left_semi")


#: How siblings compare, the greater first; equal ones go by dimension, then value.
ORDERS = {
    "probability": lambda n, pos: pos / n, "probability_asc": lambda n, pos: -(pos / n),
    "support": lambda n, pos: n.cast("double"), "fixed": lambda n, pos: F.lit(0.0),
}


def dynamic_search(data: Encoded, bar: Bar, order_by: str = "probability", generate: str = "live", min_n: int = 0, prune: bool = True, local_rows: int = LOCAL_ROWS, keep: str = "all") -> SearchResult:
    """Search that generates and orders children anew at each cell.

    Siblings are ranked by order_by (ties: dimension, value). A cell's children join it
    with its right siblings in other dimensions; generate live makes only those
    that hold some base cell reaching the bar, all makes every one that covers rows. The
    best-first rank puts every probable cell left of its improbable siblings, so nothing
    is generated below what is found already. min_n asks for that many rows in a probable cell too.
    Without prune every cell is expanded, which with generate all visits each cell of the cube once.

    What is carried from level to level is a row for each base cell and cell to expand,
    with the dimensions of those right siblings that cover the base cell too. Two siblings
    meet in a base cell's own row, so only their counts are compared, and no list of a
    cell's siblings is ever formed. Base cells of dead children end there.
    Branches of at most local_rows rows, unless min_n is given, are finished in one task each;
    keep is as in the look-ahead search.
    """
    if order_by not in ORDERS or generate not in ("live", "all") or keep not in ("all", "probable", "count"):
        raise ValueError("order_by: " + ", ".join(ORDERS) + "; generate: live or all; keep: all, probable or count")
    local_rows = 0 if min_n else local_rows
    began = time.time()
    lay = data.layout
    names, own, parents = lay.names(), lay.names("r"), lay.names("p")
    base = [*own, "n", "pos", "bp"]
    reached = bar.test(F.col("n"), F.col("pos"))
    good = reached & (F.col("n") >= min_n)
    go_on = ~F.col("probable") & F.col("live") if prune else F.lit(True)
    sums = [F.sum("n").alias("n"), F.sum("pos").alias("pos"), F.max("bp").alias("live"), F.count("*").alias("rows")]
    small = F.col("rows") <= local_rows
    counters: dict[str, int] = {"rows_carried": 0}
    levels, tables = [], []

    def visited(made: DataFrame, kids: DataFrame, level: int, more: list[str]) -> tuple[DataFrame, int, int, int]:
        """The level's cells, how many are to be expanded, how many of those are small, and the rows of the small."""
        if min_n:
            possible = _supported_live(kids, names, bar, min_n).withColumn("can", F.lit(True))
            made = made.join(possible, names, "left").withColumn("live", F.coalesce("can", F.lit(False))).drop("can")
        if generate == "live" and level:
            made = made.where("live")
        nodes = stage(made.withColumn("probable", good).select(*names, *more, "n", "pos", "probable", "live", "rows"), "level")
        tables.append(nodes)
        levels.append(nodes.select(*names, "n", "pos", "probable", "live", F.lit(level).alias("level")))
        return nodes, *_tally(nodes, lay, counters, go_on, small)

    zero = F.lit(0).cast("long")
    rows = data.rows.withColumn("bp", reached).withColumns({w: zero for w in names})
    nodes, expandable, n_small, small_rows = visited(rows.groupBy(*names).agg(*sums), rows, 0, [])
    bit = lambda j: F.call_function("shiftleft", F.lit(1).cast("long"), j)
    held = rows.withColumn("items", F.lit((1 << lay.n) - 1).cast("long"))
    for level in range(1, lay.n + 1):
        if not expandable:
            break
        # children: the cell with one more dimension of the row
        open_ = F.filter(F.sequence(F.lit(0), F.lit(lay.n - 1)), lambda j: F.col("items").bitwiseAND(bit(j)) != 0)
        kids = held.select(*base, *[F.col(w).alias(p) for w, p in zip(names, parents)], F.explode(open_).alias("dim"))
        child = [F.col(p).bitwiseOR(F.col(r).bitwiseAND(m)).alias(w) for w, r, p, m in zip(names, own, parents, lay.single(F.col("dim")))]
        kids = kids.select(*base, *parents, *child, "dim")
        nodes, expandable, n_small, small_rows = visited(kids.groupBy(*names).agg(*sums, F.first("dim").alias("dim")), kids, level, ["dim"])
        if not expandable or level == lay.n:
            break
        rank = ORDERS[order_by](F.col("cn"), F.col("cpos")).cast("double")
        known = nodes.select(*names, F.col("n").alias("cn"), F.col("pos").alias("cpos"), go_on.alias("go"), small.alias("small"), *(["dim"] if level == 1 else []))
        slots = [F.col(f"k{j}") for j in range(lay.n)]
        if level == 1:  # each row has one cell a dimension, looked up by its value
            met = rows.select(*base, *[F.col(w).alias(p) for w, p in zip(names, parents)])
            for j, f in enumerate(lay.fields):
                one = known.where(F.col("dim") == j).select(F.col(f"w{f.word}").alias("__v"), rank.alias(f"k{j}"), F.col("go").alias(f"g{j}"), F.col("small").alias(f"s{j}"))
                met = met.join(one, F.col(f"r{f.word}").bitwiseAND(F.lit(f.mask)) == F.col("__v"), "left").drop("__v")
            bits = lambda c: reduce(lambda a, b: a.bitwiseOR(b), [F.when(c(j), F.lit(1 << j).cast("long")).otherwise(zero) for j in range(lay.n)])
            met = met.select(*base, *parents, *slots, bits(lambda j: F.col(f"g{j}")).alias("goes"), bits(lambda j: F.col(f"g{j}") & F.col(f"s{j}")).alias("few"))
        else:  # each dimension's sibling in a slot of its own, so that siblings of one row meet by hash aggregation
            met = kids.join(known, names).select(*base, *parents, "dim", rank.alias("k"), "go", "small")
            marks = lambda c: F.bit_or(F.when(c, bit(F.col("dim"))).otherwise(zero))
            best = [F.max(F.when(F.col("dim") == j, F.col("k"))).alias(f"k{j}") for j in range(lay.n)]
            met = met.groupBy(*base, *parents).agg(*best, marks(F.col("go")).alias("goes"), marks(F.col("go") & F.col("small")).alias("few"))
        met = stage(met.select(*base, *parents, "goes", "few", *[f"k{j}" for j in range(lay.n)]), "met")

        def below(which: Column) -> DataFrame:
            """Rows of the children marked by which, with the dimensions that are open to them."""
            return opened(met.where(which != 0).withColumn("which", which), lay)

        if n_small:
            passes = _passes(small_rows, lay) if level == 1 else 1
            for k in range(passes):
                here = F.col("few").bitwiseAND(F.lit(sum(1 << j for j in range(k, lay.n, passes))).cast("long"))
                done = stage(finish_locally(below(here), -(-small_rows // passes), data, bar, order_by, generate == "live", prune, keep), "local")
                tables.append(done)
                levels.append(_finished(done, lay, counters))
            if n_small == expandable:
                unstage(met)
                break
        new = stage(below(F.col("goes").bitwiseAND(F.bitwise_not(F.col("few")))), "carry")
        unstage(held)
        unstage(met)
        held = new
        counters["rows_carried"] += held.count()
    visited_cells = reduce(DataFrame.union, levels)
    if held is not rows:
        unstage(held)
    return SearchResult(data, bar, visited_cells, counters, {"search": time.time() - began}, tables)


def enumerate_lattice(data: Encoded, bar: Bar, order_by: str = "probability") -> SearchResult:
    """Every cell of the cube once, in the dynamic search's own tree with nothing pruned."""
    return dynamic_search(data, bar, order_by, "all", prune=False)


#: Group-bys that one level may list.
MOST_MASKS = 1 << 20


def levelwise_search(data: Encoded, bar: Bar, min_n: int = 0) -> SearchResult:
    """Candidates of k fixed dimensions, for k from 0: what some base cell reaching the bar has as an ancestor.

    Candidates below a found cell are dropped first, so each probable candidate is most
    general at once and no filter follows. min_n asks for that many rows in a probable cell too.
    """
    began = time.time()
    lay = data.layout
    names = lay.names()
    good = bar.test(F.col("n"), F.col("pos")) & (F.col("n") >= min_n)
    counters: dict[str, int] = {}
    levels: list[DataFrame] = []
    tables: list[DataFrame] = []
    found: DataFrame | None = None
    whole = (1 << lay.n) - 1
    for level in range(lay.n + 1):
        if math.comb(lay.n, level) > MOST_MASKS:
            raise ValueError(f"{lay.n} dimensions have too many group-bys of {level}: use the look-ahead or the dynamic search")
        masks = [whole - sum(bits) for bits in itertools.combinations([1 << i for i in range(lay.n)], level)]
        wanted = candidate_cells(data, bar, masks)
        if found is not None:
            wanted = _without_descendants(wanted, found, lay)
        nodes = with_statistics(data, wanted).withColumns({"probable": good, "live": F.lit(True), "level": F.lit(level)})
        nodes = stage(nodes, "level")
        tables.append(nodes)
        levels.append(nodes.select(*names, "n", "pos", "probable", "live", "level"))
        if not _tally(nodes, lay, counters, F.lit(True)):
            break
        new = nodes.where("probable").select(*names)
        found = stage(new if found is None else found.union(new), "general")
    visited = reduce(DataFrame.union, levels)
    return SearchResult(data, bar, visited, counters, {"search": time.time() - began}, tables)
