from plantrace.plans.ir import encode
from plantrace.workloads import worked
from tests.oracle import views

SF = "/root/testdata/sf0.001"


def test_linked_pairs_ask_about_the_table(spark):
    got = worked.linked_pairs(spark, SF)
    assert got.inputFiles()
    parts = views(SF).execute("SELECT p_type, p_size, l_extendedprice FROM lineitem JOIN part ON l_partkey = p_partkey QUALIFY row_number() OVER (PARTITION BY l_returnflag ORDER BY l_extendedprice DESC, l_partkey DESC) = 1").fetchall()
    want = {tuple(map(encode, worked.pair_about(k, *x))) for x in parts for k in worked.LINKED}
    assert {(r.from_plan, r.to_plan) for r in got.collect()} == want and len(want) > len(worked.LINKED)
    assert all(worked.pair_about(k, "PROMO", 1, 1.0) == worked.PAIRS[k] for k in worked.LINKED)
