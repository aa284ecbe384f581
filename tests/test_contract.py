"""The driver's contract."""

import __spark_entry__ as entry
from conftest import SMALL


def test_entry_has_rows(spark):
    df = entry.entry(spark)
    assert df.columns == ["u0", "u1", "u2", "u3"] and df.count() == 2997


def test_oracles_belong_to_queries():
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_queries_take_a_session_and_a_folder(spark):
    assert entry.queries()["plan_nuclei"](spark, SMALL).count() > 0
