"""Every query with SQL gives what recomputing in DuckDB gives."""

from __future__ import annotations

import pytest
from compare import bag, views
from conftest import SF

from tallykeep.operators import fold
from tallykeep.queries import QUERIES, SQL

#: One of each kind; python compare.py runs all.
CHOSEN = ["view_supp_tax", "view_brand_value", "cube_lattice", "delta_supp_brand_preagg", "delta_supp_brand_reuse", "delta_region_from_nation_level_map", "delta_two_dims_and_fact", "fold_upd_supp_brand", "fold_ins_supp_part_day", "fold_weakly_minimal", "fold_tight_repair", "fold_repair_old_base", "fold_nulls_tax", "fold_grand_total", "fold_stddev_qty", "fold_group_vanish", "fold_not_proper_batch", "fold_not_proper_tight", "fold_extreme_of_a_key", "fold_optimistic", "fold_append_disjoint", "fold_dim_rebrand", "fold_two_dims", "fold_compose_two_batches", "minimize_batch", "maintain_all_collected_batches", "maintain_all_pushed_down", "fold_repair_from_parent", "fold_covar_nulls", "cost_table_observed", "sweep_fact_inserting", "edge_statistics", "pushed_down_edges", "hierarchy_product_edges", "events_sessions", "maintain_pushed_down_nation_day", "regroup_touched_supp_brand", "replace_tuples_supp_brand", "scalar_update_total", "cost_table_model", "repairs_by_test", "derives_matrix", "parent_choice", "partial_lattice_edges", "friendly_views", "pushed_down_views", "answer_year_brand_from_supp_part_day", "deltas_in_one_scan", "rollup_chain", "report_ranks", "dimension_as_of_day", "documents_fold", "embeddings_vector_sum_fold", "fold_avg_customer", "orders_segment_fold"]


@pytest.mark.parametrize("name", CHOSEN)
def test_same_as_recomputed(spark, name):
    df = QUERIES[name](spark, SF)
    got = views(SF).execute(SQL[name])
    columns = [d[0] for d in got.description]
    assert sorted(df.columns) == sorted(columns)
    assert bag(df.columns, [tuple(r) for r in df.collect()]) == bag(columns, got.fetchall())


def test_names_are_the_same():
    assert set(SQL) <= set(QUERIES)


@pytest.mark.parametrize("name, mixes", [("sweep_fact_inserting", 4), ("sweep_fact_updating", 4)])
def test_outcomes_are_planned_view_by_view(spark, monkeypatch, name, mixes):
    """One plan of all views and steps of a sweep fills the driver's memory."""
    planned, mix = [], fold.outcome_mix
    monkeypatch.setattr(fold, "outcome_mix", lambda view, *a, **b: planned.append(view.name) or mix(view, *a, **b))
    df = QUERIES[name](spark, SF)
    assert len(planned) == len(set(planned)) == mixes
    assert "Join" not in df._jdf.queryExecution().optimizedPlan().toString()
    got = views(SF).execute(SQL[name])
    assert bag(df.columns, [tuple(r) for r in df.collect()]) == bag([d[0] for d in got.description], got.fetchall())


@pytest.mark.parametrize("name", ["sweep_fact_inserting", "sweep_fact_updating"])
def test_sweep_reads_the_fact_for_one_view(spark, monkeypatch, name):
    """The other views come from what is saved of it, which keeps the plans of the driver small."""
    plans, mix = {}, fold.outcome_mix
    monkeypatch.setattr(fold, "outcome_mix", lambda view, *a, **b: plans.setdefault(view.name, mix(view, *a, **b)))
    df = QUERIES[name](spark, SF)
    texts = {v: x._jdf.queryExecution().optimizedPlan().toString() for v, x in plans.items()}
    assert len(texts) == 4 and not any("Generate" in x or "l_orderkey" in x for x in texts.values())
    got = views(SF).execute(SQL[name])
    assert bag(df.columns, [tuple(r) for r in df.collect()]) == bag([d[0] for d in got.description], got.fetchall())
