from datetime import datetime

import pytest

from plantrace import catalog
from tests.oracle import SF, same, views


def put(spark, folder, name, rows, schema):
    spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{folder}/new-{name}")
    next(folder.glob(f"new-{name}/*.parquet")).rename(folder / f"{name}.parquet")


def test_plans_of_moved_dates_and_nulls(spark, tmp_path):
    """28 and 29 February become one day when moved; what has no trace or no date is attached to nothing."""
    day = lambda *x: datetime(*x)
    orders = [(2, 1, day(1996, 2, 28)), (1, 1, day(1996, 2, 29)), (3, None, day(1996, 1, 1)), (4, 2, None), (5, 3, day(1996, 2, 29)), (6, 3, day(1996, 2, 29))]
    events = [(1, day(2023, 3, 1), 1), (2, day(2023, 2, 28), 1), (3, day(2023, 2, 27), 1), (4, day(2023, 3, 1), None), (5, day(2023, 3, 1), 2), (6, None, 1), (7, day(2023, 3, 1), 3)]
    put(spark, tmp_path, "orders", orders, "o_orderkey long, o_custkey long, o_orderdate timestamp_ntz")
    put(spark, tmp_path, "events", events, "event_id long, ts timestamp_ntz, user_id long")
    got = catalog.QUERIES["step_asof_plan"](spark, str(tmp_path))
    assert same(got, catalog.ORACLES["step_asof_plan"], views(tmp_path)) == 7
    assert {r.event_id: r.in_plan for r in got.collect()} == {1: 1, 2: 1, 3: None, 4: None, 5: None, 6: None, 7: 6}


@pytest.mark.parametrize("name", ["independent_kinds", "influence_max"])
def test_influence_is_that_of_the_table(spark, name):
    got = catalog.QUERIES[name](spark, SF)
    assert got.inputFiles() and same(got, catalog.ORACLES[name], views()) > 0


def test_influence_by_hand(spark, tmp_path):
    """Customer 1: rule A changes AF by 2 and NO, rule B changes RF only."""
    day = lambda n: datetime(1996, 1, n)
    put(spark, tmp_path, "orders", [(1, 1, day(1), "A"), (2, 1, day(2), "A"), (3, 1, day(3), "B"), (4, None, day(1), None)], "o_orderkey long, o_custkey long, o_orderdate timestamp_ntz, o_orderpriority string")
    lines = [(2, 1, "A", "F"), (2, 2, "A", "F"), (2, 3, "N", "O"), (3, 1, "A", "F"), (3, 2, "A", "F"), (3, 3, "N", "O"), (3, 4, "R", "F")]
    put(spark, tmp_path, "lineitem", [(*x, 1.0, 1) for x in lines], "l_orderkey long, l_linenumber int, l_returnflag string, l_linestatus string, l_quantity double, l_partkey long")
    rows = lambda name: {tuple(r) for r in catalog.QUERIES[name](spark, str(tmp_path)).collect()}
    assert rows("influence_max") == {(1, "AF", 2), (1, "NO", 1), (1, "RF", 1)}
    assert rows("independent_kinds") == {(1, "AF", "RF"), (1, "NO", "RF")}
