"""What a search or the filter deals out in passes is what it deals out at once; staged tables leave no shuffle files."""

import time

import pytest
from pyspark.sql import functions as F

from minorlens.functions.threshold import Threshold
from minorlens.operators import general
from minorlens.operators.model import GroupSpec, base_cells, encode
from minorlens.plans import search
from minorlens.sources.staging import CLEANUP, stage

DIMS = ("a", "b", "c", "d")


@pytest.fixture(scope="module")
def data(spark):
    cols = [F.pmod(F.xxhash64("id", F.lit(i)), F.lit(4 + i)).alias(d) for i, d in enumerate(DIMS)]
    rows = spark.range(3000).select(*cols, (F.pmod(F.xxhash64("id", F.lit(9)), F.lit(5)) == 0).alias("hit"))
    return encode(base_cells(rows, GroupSpec(DIMS, target="hit")), DIMS)


@pytest.mark.parametrize("method", ["dynamic", "lookahead"])
@pytest.mark.parametrize("keep", ["all", "probable"])
def test_passes_change_nothing(data, monkeypatch, method, keep):
    bar = Threshold.lift("1.3").resolve(data.n, data.pos)
    run = {"dynamic": search.dynamic_search, "lookahead": search.lookahead_search}[method]
    cells = lambda df: sorted(tuple(r) for r in df.collect())
    results = []
    for rows, keys in ((search.PASS_ROWS, general.PASS_KEYS), (1, 1)):
        monkeypatch.setattr(search, "PASS_ROWS", rows)
        monkeypatch.setattr(general, "PASS_KEYS", keys)
        monkeypatch.setattr(general, "MOST_SENT", 1 << 16 if rows > 1 else 3)
        found = run(data, bar, local_rows=search.LOCAL_ROWS, keep=keep)
        results.append((len(found.tables), found.counters["cells_generated"], found.counters["probable_encountered"], cells(found.visited), cells(found.general())))
    assert results[0][1:] == results[1][1:] and len(results[0][4]) > 20
    assert results[1][0] >= results[0][0] + 3
    assert results[1][4] == cells(found.general("theta"))


def test_filter_passes_hold_every_group_by_once():
    own = {sm: 10 * sm + 1 for sm in range(16)}
    parts = general._passes(list(own), own)
    assert parts == [list(range(1, 16))]  # nothing lies above what has no star
    general_keys = general.PASS_KEYS
    try:
        general.PASS_KEYS = 1
        parts = general._passes(list(own), own)
    finally:
        general.PASS_KEYS = general_keys
    assert len(parts) > 1 and [m for p in parts for m in p] == list(range(1, 16))


def test_staged_tables_leave_no_shuffle_files(spark):
    disk = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    files = lambda: disk.getAllFiles().mkString(" ").count("/shuffle_")
    spark.sparkContext._jvm.System.gc()
    before, setting = files(), spark.conf.get(CLEANUP, None)
    out = stage(spark.range(1000).repartition(3, "id").groupBy((F.col("id") % 7).alias("k")).count(), "t")
    for _ in range(50):
        if files() <= before:
            break
        time.sleep(0.1)
    assert files() <= before and out.count() == 7 and spark.conf.get(CLEANUP, None) == setting
