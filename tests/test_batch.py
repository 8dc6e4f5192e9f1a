from plantrace.plans import batch, search
from plantrace.plans.ir import decode
from plantrace.workloads import star


def test_batch_equals_local_and_frontier(spark, tmp_path):
    spark.sparkContext.setCheckpointDir(str(tmp_path))
    small = {k: star.PLANS[k] for k in ("issue_prune_loop", "issue_union_prune", "ok_hint", "issue_self_anti")}
    pairs = [(p, q) for _, _, p, q in batch.walked_pairs(small, 3, 3)]
    rows = batch.explain_pairs(batch.pair_rows(spark, pairs + pairs[:2]), seconds=30).collect()
    assert len(rows) == len({(r.from_sig, r.to_sig) for r in rows}) == len(set(pairs))
    by = {(r.from_sig, r.to_sig): r for r in rows}
    for p, q in pairs:
        r = by[batch.signature(p), batch.signature(q)]
        f = search.explain(p, q)
        assert (r.status, r.length) == ("FOUND", len(f.steps)) and decode(r.plans[-1]) == q and search.replays(p, f, q)
    for p, q in pairs[2:9:3]:
        far = batch.explain_frontier(spark, p, q)
        assert far.status == "FOUND" and len(far.steps) == by[batch.signature(p), batch.signature(q)].length and search.replays(p, far, q)


def test_known_pairs_are_skipped(spark):
    p = star.PLANS["ok_hint"]
    rows = batch.pair_rows(spark, [(p, q) for *_, q in batch.CORE.neighbours(p)])
    assert batch.missing(rows, rows.limit(1)).count() == rows.dropDuplicates(["from_sig", "to_sig"]).count() - 1


def test_walked_lengths_bound_the_distance():
    for _, n, p, q in batch.walked_pairs(star.ISSUES, 2, 4):
        f = search.explain(p, q, seconds=20)
        assert f.status == "FOUND" and len(f.steps) <= n
