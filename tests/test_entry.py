import sys
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))


def test_names_and_sql():
    import __spark_entry__ as e

    q, s = e.queries(), e.oracle_sql()
    assert set(s) <= set(q)
    assert len(q) > 100


def test_entry(spark):
    import __spark_entry__ as e

    if __import__("os").path.isdir("/root/testdata/sf0.001"):
        assert e.entry(spark).columns == ["id", "x"]
