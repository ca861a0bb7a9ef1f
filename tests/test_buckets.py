"""Buckets follow the number of edges, and jobs over them don't plan anew."""

import pytest

from foresweep.functions import programs as P
from foresweep.operators import engine, layout, partition
from foresweep.sources.tables import in_buckets

NAMES = ("spark.sql.adaptive.enabled", "spark.sql.shuffle.partitions")


@pytest.fixture(scope="module")
def grid(spark):
    edges = spark.createDataFrame([(i, (i * k + 1) % 7, float(k)) for i in range(7) for k in (1, 3) if i != (i * k + 1) % 7], "src long, dst long, w double")
    return layout.build(edges, partition.assign(partition.degrees(edges), "range", 2), 2, "bsp")


def test_buckets_follow_edges(spark, grid):
    assert grid.buckets == 1
    assert [layout.bucket_count(spark, n) for n in (0, layout.BUCKET, layout.BUCKET + 1, 100 * layout.BUCKET)] == [1, 1, 2, int(spark.conf.get(NAMES[1]))]


def test_settings_return(spark, grid):
    before = [spark.conf.get(k) for k in NAMES]
    with in_buckets(spark, 3):
        assert [spark.conf.get(k) for k in NAMES] == ["false", "3"]
    with pytest.raises(engine.NotStable):
        engine.run_async(grid, P.shortest(0), max_sweeps=1)
    assert [spark.conf.get(k) for k in NAMES] == before


def test_buckets_are_no_more_than_cores_and_size_ask_for(spark):
    with in_buckets(spark, 200):  # a session of 4 cores
        assert [layout.bucket_count(spark, n) for n in (5 * layout.BUCKET, 8 * layout.FULL, 8 * layout.FULL + 1, 1000 * layout.FULL)] == [5, 8, 9, 200]
