"""Functions for SQL users."""

from __future__ import annotations

import itertools
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from minorlens.functions.threshold import Threshold
from minorlens.operators.model import GroupSpec, base_cells
from minorlens.operators.summary import succinct_summary


def register_functions(spark: SparkSession) -> None:
    """prob(n, pos), lift(n, pos, total_n, total_pos) and the table functions class_groups and probable_summary."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION prob(n BIGINT, pos BIGINT) RETURNS DOUBLE RETURN pos / n")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION lift(n BIGINT, pos BIGINT, total_n BIGINT, total_pos BIGINT) RETURNS DOUBLE"
        " RETURN (CAST(pos AS DOUBLE) * total_n) / (CAST(n AS DOUBLE) * total_pos)"
    )
    spark.udtf.register("class_groups", ClassGroups)
    spark.udtf.register("probable_summary", ProbableSummary)


@udtf(returnType="dim string, value string, n bigint, pos bigint")
class ClassGroups:
    """One-dimensional cells of a partition: class_groups(TABLE(...) PARTITION BY ..., target).

    Rows of a partition are counted by dimension and value; target names a boolean
    column. State is one counter a value, not the rows.
    """

    def __init__(self):
        self.counts = {}

    def eval(self, row, target: str):
        values = row.asDict()
        hit = int(bool(values.pop(target)))
        for dim, value in values.items():
            n, pos = self.counts.get((dim, value), (0, 0))
            self.counts[dim, value] = (n + 1, pos + hit)

    def terminate(self):
        for (dim, value), (n, pos) in sorted(self.counts.items(), key=lambda x: (x[0][0], str(x[0][1]))):
            yield dim, None if value is None else str(value), n, pos


@udtf(returnType="cell map<string,string>, n bigint, pos bigint, prob double, kind string")
class ProbableSummary:
    """Succinct summary of a partition: probable_summary(TABLE(...) PARTITION BY ..., target, bar).

    target names a boolean column, the other columns are dimensions; bar is an absolute probability as text.
    State is the partition's base cells, for partitions whose base cells fit a task;
    larger ones are for succinct_summary. A cell shows the dimensions it fixes.
    """

    def __init__(self):
        self.base, self.dims, self.bar = {}, (), Fraction(2)

    def eval(self, row, target: str, bar: str):
        values = row.asDict()
        hit = int(bool(values.pop(target)))
        self.dims, self.bar = tuple(values), Fraction(bar)
        key = tuple(values.values())
        n, pos = self.base.get(key, (0, 0))
        self.base[key] = (n + 1, pos + hit)

    def terminate(self):
        reached = lambda n, pos: pos * self.bar.denominator >= n * self.bar.numerator
        finest = {k for k, (n, pos) in self.base.items() if reached(n, pos)}
        general: list[tuple[tuple[int, ...], tuple]] = []
        full = tuple(range(len(self.dims)))
        for size in range(len(self.dims) + 1):
            found = []
            for fixed in itertools.combinations(full, size):
                known = {(f, tuple(k[i] for i in f)) for f, k in general if set(f) <= set(fixed)}
                wanted = {tuple(k[i] for i in fixed) for k in finest}
                sums = {}
                for k, (n, pos) in self.base.items():
                    at = tuple(k[i] for i in fixed)
                    if at in wanted:
                        a, b = sums.get(at, (0, 0))
                        sums[at] = (a + n, b + pos)
                for at, (n, pos) in sums.items():
                    place = dict(zip(fixed, at))
                    if reached(n, pos) and not any(all(place[i] == v for i, v in zip(f, values)) for f, values in known):
                        found.append((fixed, at, n, pos))
            for fixed, at, n, pos in found:
                whole = [None] * len(self.dims)
                for i, v in zip(fixed, at):
                    whole[i] = v
                general.append((fixed, tuple(whole)))
                yield self._shown(fixed, at), n, pos, pos / n, "both" if fixed == full else "general"
        top = {k for f, k in general if f == full}
        for k in finest - top:
            n, pos = self.base[k]
            yield self._shown(full, k), n, pos, pos / n, "base"

    def _shown(self, fixed, values):
        return {self.dims[i]: None if v is None else str(v) for i, v in zip(fixed, values)}


def summary_of_query(spark: SparkSession, query: str, dims: tuple[str, ...], target: str, threshold: Threshold, **args) -> DataFrame:
    """Succinct summary of a SQL query's rows; args fill the query's parameter markers."""
    return succinct_summary(base_cells(spark.sql(query, args=args or None), GroupSpec(dims, target=target)), dims, threshold)
