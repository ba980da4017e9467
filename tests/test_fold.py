"""Hand cases of the fold, random batches against recomputing, and what must be refused."""

from __future__ import annotations

import random

import pytest

from pyspark.sql import functions as F

from tallykeep.functions.augment import Maintainable, maintainability, plug, present, stored
from tallykeep.operators import baselines, changes, fold
from tallykeep.operators import delta as deltas
from tallykeep.plans.cost import same_rows, scans
from tallykeep.spec import AggView, ChangeBatch, Measure, NotMaintainable, StarSchema

STAR = StarSchema()
ALL = (Measure("count_star", None, "n"), Measure("count", "e", "c"), Measure("sum", "e", "s"), Measure("min", "e", "lo"), Measure("max", "e", "hi"))
VIEW = AggView("v", ("g",), ALL)
NOKEY = AggView("v", (), ALL)
SCHEMA = "g string, e long"


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def folded(spark, view, base, ins, dele, weak=False, **how):
    base, ins, dele = (frame(spark, x) for x in (base, ins, dele))
    batch = ChangeBatch(ins, dele, weakly_minimal=weak)
    old = baselines.materialize(view, base, STAR)
    delta = deltas.derive_delta(view, batch, STAR)
    out = fold.apply_delta(view, old, delta, fold.Base(changes.apply_bag(base, ins, dele), STAR), weakly_minimal=weak, **how)
    status = [r.status for r in fold.folded(view, old, delta, weakly_minimal=weak, **how).collect()]
    return sorted(map(tuple, present(view, out).collect())), status


def g(*values):
    return [("g", v) for v in values]


CASES = [
    ((5, 7), (6,), (), [("g", 3, 3, 18, 5, 7)], "update"),
    ((5, 7), (), (5,), [("g", 1, 1, 7, 7, 7)], "repair"),
    ((5, 5, 7), (), (5,), [("g", 2, 2, 12, 5, 7)], "repair"),
    ((5, 6, 7), (), (6,), [("g", 2, 2, 12, 5, 7)], "update"),
    ((5, 7), (), (5, 7), [], "delete"),
    ((5, None), (), (5,), [("g", 1, 0, None, None, None)], "update"),
    ((None,), (5,), (), [("g", 2, 1, 5, 5, 5)], "update"),
    ((5,), (None,), (), [("g", 2, 1, 5, 5, 5)], "update"),
    ((), (3,), (3,), [], "skip"),
    ((), (5, 3), (3,), [("g", 1, 1, 5, 5, 5)], "repair"),
    ((None,), (5, 3), (3,), [("g", 2, 1, 5, 5, 5)], "repair"),
    ((5,), (3,), (3,), [("g", 1, 1, 5, 5, 5)], "repair"),
    ((5, 7), (9,), (), [("g", 3, 3, 21, 5, 9)], "repair"),
    ((5, 5), (), (5,), [("g", 1, 1, 5, 5, 5)], "repair"),
]


@pytest.mark.parametrize("base,ins,dele,rows,status", CASES)
def test_hand_cases(spark, base, ins, dele, rows, status):
    got, said = folded(spark, VIEW, g(*base), g(*ins), g(*dele))
    assert got == rows
    assert said == [status]


def test_a_new_extreme_needs_no_repair_in_other_modes(spark):
    assert folded(spark, VIEW, g(5, 7), g(9), [], insert_only=True) == ([("g", 3, 3, 21, 5, 9)], ["update"])
    assert folded(spark, VIEW, g(5, 7), g(9), [], weak=True, test="equal") == ([("g", 3, 3, 21, 5, 9)], ["update"])
    assert folded(spark, VIEW, g(5, 7), g(9), [], test="tight") == ([("g", 3, 3, 21, 5, 9)], ["update"])


def test_without_keys_the_row_stays(spark):
    assert folded(spark, NOKEY, [("g", 5)], [], [("g", 5)])[0] == [(0, 0, None, None, None)]
    assert folded(spark, NOKEY, [], [("g", 5)], [])[0] == [(1, 1, 5, 5, 5)]
    assert folded(spark, NOKEY, [("g", 5), ("g", 7)], [], [("g", 5)])[0] == [(1, 1, 7, 7, 7)]


def test_null_keys_match(spark):
    got, status = folded(spark, VIEW, [(None, 5)], [(None, 6)], [])
    assert got == [(None, 2, 2, 11, 5, 6)] and status == ["repair"]


def test_too_many_deletions_fail_by_default(spark):
    base, dele = frame(spark, [*g(5), ("h", 1)]), frame(spark, g(5, 5))
    old, delta = baselines.materialize(VIEW, base, STAR), deltas.derive_delta(VIEW, ChangeBatch(None, dele), STAR)
    for how in ({}, {"split": True}):
        with pytest.raises(Exception, match="more rows deleted"):
            fold.apply_delta(VIEW, old, delta, fold.Base(base, STAR), **how).collect()
    with pytest.raises(Exception, match="more rows deleted"):
        fold.fold(VIEW, old, delta, ChangeBatch(None, dele), fold.Base(base, STAR)).collect()
    kept = fold.apply_delta(VIEW, old, delta, fold.Base(base, STAR), on_negative="quarantine")
    assert [r.g for r in kept.collect()] == ["h"]
    assert [tuple(r) for r in fold.negative_groups(VIEW, old, delta).collect()] == [("g", -1)]


def test_functions_of_pairs_and_flags_skip_nulls(spark):
    view = AggView("v", ("g",), (Measure("covar_pop", "e", "cov", second="f"), Measure("any", "e > 2", "some"), Measure("every", "e > 2", "all")))
    rows = [("a", 1, 2), ("a", 3, None), ("a", None, 9), ("a", 5, 4), ("b", None, 1), ("c", 4, 4)]
    fact = spark.createDataFrame(rows, "g string, e long, f long")
    got = present(view, baselines.materialize(view, fact, STAR))
    want = fact.selectExpr("*").groupBy("g").agg(F.expr("CAST(floor(covar_pop(e, f) * 10000) AS BIGINT)").alias("cov"), F.expr("bool_or(e > 2)").alias("some"), F.expr("bool_and(e > 2)").alias("all"))
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_a_function_can_be_plugged_in(spark):
    plug("sum_of_squares", Maintainable(lambda m: [("sum", f"({m.expr}) * ({m.expr})")], lambda s: s))
    view = AggView("v", ("g",), (Measure("sum_of_squares", "e", "squares"),))
    base, ins, dele = frame(spark, g(1, 2, None)), frame(spark, g(5)), frame(spark, g(2))
    delta = deltas.derive_delta(view, ChangeBatch(ins, dele), STAR)
    out = fold.apply_delta(view, baselines.materialize(view, base, STAR), delta)
    assert [tuple(r) for r in present(view, out).collect()] == [("g", 26)]


def test_the_test_for_equality_wants_a_weakly_minimal_batch(spark):
    with pytest.raises(ValueError):
        folded(spark, VIEW, g(5), g(3), g(3), test="equal")
    batch = changes.minimized(ChangeBatch(frame(spark, g(3, 4)), frame(spark, g(3))))
    assert [tuple(r) for r in batch.ins.collect()] == [("g", 4)] and batch.dele.isEmpty()


@pytest.mark.parametrize("seed", range(4))
def test_random_batches(spark, seed, tmp_path):
    """Many groups at once, proper and not, in all modes, from either base."""
    rng = random.Random(seed)
    value = lambda: rng.choice([None, 1, 2, 3, 4])
    groups = [f"g{i}" for i in range(120)] + [None]
    base = [(k, value()) for k in groups for _ in range(rng.randint(0, 4))]
    ins = [(k, value()) for k in groups for _ in range(rng.randint(0, 3))]
    pool = base + ins if seed % 2 else base
    dele = rng.sample(pool, len(pool) // 3)
    old_fact, i, d = (frame(spark, x) for x in (base, ins, dele))
    batch = ChangeBatch(i, d)
    new = changes.apply_bag(old_fact, i, d)
    want = baselines.materialize(VIEW, new, STAR).cache()
    old = baselines.materialize(VIEW, old_fact, STAR)
    delta = deltas.derive_delta(VIEW, batch, STAR).cache()
    for base_rows in (fold.Base(new, STAR), fold.Base(old_fact, STAR, batch)):
        for test in ("general", "tight"):
            assert same_rows(fold.apply_delta(VIEW, old, delta, base_rows, test=test), want)
        assert same_rows(fold.apply_delta(VIEW, old, delta, base_rows, split=True, scratch=str(tmp_path)), want)
    least = changes.minimized(batch)
    assert same_rows(fold.apply_delta(VIEW, old, deltas.derive_delta(VIEW, least, STAR), fold.Base(new, STAR), test="equal", weakly_minimal=True), want)
    assert same_rows(baselines.regroup_touched(VIEW, old, batch, new, STAR), want)
    first, second = deltas.derive_delta(VIEW, ChangeBatch(i), STAR), deltas.derive_delta(VIEW, ChangeBatch(None, d), STAR)
    assert same_rows(deltas.compose(first, second, VIEW), delta)
    assert deltas.single_touch(delta, VIEW)


def test_few_repairs_do_not_shuffle_the_base(spark, sf_dir, tmp_path):
    """With the repaired keys and the delta in files, neither the base nor the view is exchanged; the view is scanned, not sorted."""
    from tallykeep.plans.cost import plan_text
    from tallykeep.sources import tables, workloads

    fact, schema = tables.sale(spark, sf_dir), tables.star(spark, sf_dir)
    view = AggView("s", ("l_suppkey",), (Measure("count_star", None, "n"), Measure("min", "ship_day", "lo", nullable=False)))
    batch = workloads.updating(fact)

    def saved(df, name):
        df.write.parquet(f"{tmp_path}/{name}")
        return spark.read.parquet(f"{tmp_path}/{name}")

    old = saved(baselines.materialize(view, workloads.plain(fact), schema), "old")
    delta = saved(deltas.derive_delta(view, batch, schema), "delta")
    new = saved(workloads.after(fact, batch), "new")
    out = fold.fold(view, old, delta, batch, fold.Base(new, schema), scratch=f"{tmp_path}/scratch")
    text = plan_text(out)
    assert "SortMergeJoin" not in text and "BroadcastHashJoin" in text
    assert same_rows(out, baselines.materialize(view, new, schema))


def test_what_cannot_be_maintained():
    for m in (Measure("median", "e", "m"), Measure("count", "e", "m", distinct=True)):
        with pytest.raises(NotMaintainable):
            stored(AggView("v", ("g",), (m,)))


def test_companions():
    assert [c.name for c in stored(AggView("v", ("g",), (Measure("sum", "e", "s"),)))] == ["n_rows", "count_0", "sum_0"]
    assert [c.name for c in stored(AggView("v", ("g",), (Measure("sum", "e", "s", nullable=False),)))] == ["n_rows", "sum_0"]
    got = maintainability(VIEW)
    assert got["lo"][0] is False and maintainability(VIEW, "insertions")["lo"][0] is True
    assert got["s"] == (True, ["COUNT(*)", "COUNT(e)"])


def test_phase_one_reads_no_fact(spark, sf_dir):
    from tallykeep.sources import tables, workloads

    fact = tables.sale(spark, sf_dir)
    old = baselines.materialize(workloads.V1, workloads.plain(fact), STAR)
    batch = ChangeBatch(spark.createDataFrame(workloads.inserting(fact).ins.limit(5).collect(), workloads.inserting(fact).ins.schema), None, new_keys=("ship_day",))
    delta = deltas.derive_delta(workloads.V1, batch, STAR)
    assert scans(delta, "lineitem") == 0
    assert scans(fold.fold(workloads.V1, old, delta, batch), "lineitem") == 1
    assert "ArrowEvalPython" not in delta._jdf.queryExecution().toString()
