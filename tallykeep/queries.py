"""A query for each method, variant, baseline, measure and workload, with SQL that recomputes its result."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterable
from dataclasses import replace
from itertools import chain

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tallykeep.functions.augment import present
from tallykeep.operators import baselines, changes
from tallykeep.operators import delta as deltas
from tallykeep.operators import fold as folds
from tallykeep.operators import report as reports
from tallykeep.plans import cost, lattice, planner
from tallykeep.session import scratch_dir
from tallykeep.sources import oracle, tables, workloads
from tallykeep.sources.store import ViewStore
from tallykeep.sources.workloads import COUNT, FOUR, SUM_QTY, V1, V2, V2R, V3, V4, V5, V6, V7
from tallykeep.spec import AggView, ChangeBatch, Measure, StarSchema
from tallykeep.streaming import feed

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def facts(spark: SparkSession, sf_dir: str, dense: bool) -> DataFrame:
    return tables.sale_dense(spark, sf_dir) if dense else tables.sale(spark, sf_dir)


def batch_of(kind: str, fact: DataFrame, k: int | Column = 10) -> ChangeBatch:
    return {"upd": workloads.updating, "new": workloads.inserting, "improper": workloads.improper}[kind](fact, k)


def state(spark: SparkSession, sf_dir: str, kind: str, dense: bool = False, where: str = "true", k: int = 10) -> tuple[DataFrame, ChangeBatch, DataFrame, StarSchema]:
    """(fact before, batch, fact after, star)."""
    fact = facts(spark, sf_dir, dense).filter(where)
    batch = batch_of(kind, fact, k)
    new = changes.apply_bag(workloads.plain(fact), batch.ins, batch.dele) if kind == "improper" else workloads.after(fact, batch, k)
    return workloads.plain(fact), batch, new, tables.star(spark, sf_dir)


def show_delta(view: AggView, delta: DataFrame) -> DataFrame:
    names = oracle.delta_names(view)
    shown = {f"d_{n}": f"d_{a}" for n, a in names.items()} | {f"d_del_{n}": f"d_del_{a}" for n, a in names.items()}
    return delta.select(*view.keys, *[F.col(c).alias(shown.get(c, c)) for c in delta.columns if c.startswith("d_")])


# views
for v in (V1, V2, V3, V4, V5, V6, V7):
    add(f"view_{v.name}", lambda s, d, v=v: present(v, baselines.materialize(v, workloads.plain(tables.sale(s, d)), tables.star(s, d))), oracle.prelude() + oracle.view_sql(v))


def cube_spd(spark: SparkSession, sf_dir: str) -> DataFrame:
    keys = ["l_suppkey", "l_partkey", "ship_day"]
    return tables.sale(spark, sf_dir).cube(*keys).agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("cnt"), F.sum("qty").alias("sum_qty"))


add("cube_spd", cube_spd, oracle.prelude() + "SELECT l_suppkey, l_partkey, ship_day, CAST(GROUPING(l_suppkey, l_partkey, ship_day) AS BIGINT) AS level, count(*) AS cnt, CAST(sum(qty) AS BIGINT) AS sum_qty FROM post GROUP BY CUBE (l_suppkey, l_partkey, ship_day)")


def node_totals(stored: dict[str, DataFrame], names: list[str]) -> DataFrame:
    one = lambda n: stored[n].agg(F.lit(n).alias("node"), F.count(F.lit(1)).alias("groups"), F.sum("n_rows").alias("n"), F.sum("sum_0").alias("qty"))
    out = one(names[0])
    for n in names[1:]:
        out = out.unionByName(one(n))
    return out


def cube_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    views = lattice.cube_views(("l_suppkey", "l_partkey", "ship_day"), (COUNT, SUM_QTY))
    graph = lattice.ViewGraph.build(views, tables.star(spark, sf_dir))
    return node_totals(planner.rematerialize(graph, workloads.plain(tables.sale(spark, sf_dir)), path=scratch_dir(spark)), [v.name for v in views])


def node_sql(names: dict[str, tuple[str, ...]], joins: str = "") -> str:
    one = lambda n, ks: f"SELECT '{n}' AS node, count(*) AS groups, CAST(sum(c) AS BIGINT) AS n, CAST(sum(q) AS BIGINT) AS qty FROM (SELECT count(*) AS c, sum(qty) AS q FROM w{' GROUP BY ' + ', '.join(ks) if ks else ''})"
    return oracle.prelude() + f", w AS (SELECT * FROM post {joins}) " + " UNION ALL ".join(one(n, ks) for n, ks in names.items())


add("cube_lattice", cube_lattice, node_sql({v.name: v.keys for v in lattice.cube_views(("l_suppkey", "l_partkey", "ship_day"), (COUNT, SUM_QTY))}))
#: Store 4, item 3 and day 2 levels, none among them.
AXES = [lattice.Axis.of(tables.STORE_LEVELS, "store"), lattice.Axis.of(tables.ITEM_LEVELS, "item", ("l_partkey", "p_brand")), lattice.Axis.of(tables.DAY_LEVELS)]


def product_lattice_24(spark: SparkSession, sf_dir: str) -> DataFrame:
    views = lattice.product_views(AXES, (COUNT, SUM_QTY))
    graph = lattice.ViewGraph.build(views, tables.star(spark, sf_dir))
    return node_totals(planner.rematerialize(graph, workloads.plain(tables.sale(spark, sf_dir)), path=scratch_dir(spark)), [v.name for v in views])


add("product_lattice_24", product_lattice_24, node_sql({v.name: v.keys for v in lattice.product_views(AXES, (COUNT, SUM_QTY))}, "JOIN store USING (l_suppkey) JOIN item USING (l_partkey)"))


# phase 1
def delta_query(view: AggView, kind: str, dense: bool = False, **how) -> Query:
    return lambda s, d: show_delta(view, deltas.derive_delta(view, batch_of(kind, facts(s, d, dense)), tables.star(s, d), **how))


def delta_along(child: AggView, path: tuple[AggView, ...], kind: str) -> Query:
    """Along edges, from the first view of the path."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema = tables.star(spark, sf_dir)
        out = deltas.derive_delta(path[0], batch_of(kind, tables.sale(spark, sf_dir)), schema)
        for parent, at in zip(path, (*path[1:], child)):
            out = lattice.roll(out, lattice.derives(at, parent, schema), parent, at, schema, delta=True)
        return show_delta(child, out)

    return query


def delta_sql(view: AggView, kind: str, dense: bool = False) -> str:
    return oracle.prelude(kind, dense=dense) + oracle.delta_sql(view)


def signed_changes_supp_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = changes.sign_changes(workloads.updating(tables.sale(spark, sf_dir)), V3, tables.star(spark, sf_dir))
    return rows.select("l_suppkey", "p_brand", F.col("c_n_rows").alias("c_cnt"), F.col("c_min_0").alias("c_min_day"), F.col("c_sum_0").alias("c_sum_qty"), "c_dels")


add("signed_changes_supp_brand", signed_changes_supp_brand, oracle.prelude("upd") + "SELECT l_suppkey, p_brand, sg AS c_cnt, ship_day AS c_min_day, sg * qty AS c_sum_qty, CAST(CASE WHEN sg < 0 THEN 1 ELSE 0 END AS BIGINT) AS c_dels FROM signed JOIN item USING (l_partkey)")
add("delta_supp_part_day", delta_query(V1, "upd"), delta_sql(V1, "upd"))
add("delta_nation_day_direct", delta_query(V2, "upd"), delta_sql(V2, "upd"))
add("delta_nation_day_reuse", delta_along(V2, (V1,), "upd"), delta_sql(V2, "upd"))
add("delta_supp_brand_direct", delta_query(V3, "upd"), delta_sql(V3, "upd"))
add("delta_supp_brand_preagg", delta_query(V3, "upd", preagg=True), delta_sql(V3, "upd"))
add("delta_supp_brand_preagg_auto_dense", delta_query(V3, "upd", True, preagg="auto"), delta_sql(V3, "upd", True))
add("delta_supp_brand_reuse", delta_along(V3, (V1,), "upd"), delta_sql(V3, "upd"))
add("delta_region_from_nation_day", delta_along(V4, (V1, V2R), "upd"), delta_sql(V4, "upd"))
add("delta_region_from_nation_level_map", delta_along(V4, (V2,), "upd"), delta_sql(V4, "upd"))
add("delta_region_from_supp_brand", delta_along(V4, (V3,), "upd"), delta_sql(V4, "upd"))
add("delta_insertions_nation_day", delta_query(V2, "new"), delta_sql(V2, "new"))
WHERE = replace(V3, name="supp_brand_large", where="qty >= 25")
add("delta_where_filtered", delta_query(WHERE, "upd"), delta_sql(WHERE, "upd"))
add("delta_expr_product", delta_query(V7.with_measures(*V7.measures[:2]), "upd"), delta_sql(V7.with_measures(*V7.measures[:2]), "upd"))
add("delta_nulls_tax", delta_query(V6, "upd"), delta_sql(V6, "upd"))


def dim_delta(view: AggView, with_batch: bool, *which: Callable) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, new, schema = state(spark, sf_dir, "upd")
        rows = changes.sign_all(view, batch if with_batch else None, [w(schema) for w in which], old, new if with_batch else old, schema)
        return show_delta(view, deltas.aggregate_signed(rows, view))

    return query


def net_sql(view: AggView, kind: str, **new_dims: str) -> str:
    """Counts and sums of the view after less those before, for groups in which rows changed."""
    after, before = oracle.view_sql(view, "post", **new_dims), oracle.view_sql(view, "(SELECT * EXCLUDE (h) FROM fact)")
    keys = ", ".join(view.keys)
    net = lambda c: f"CAST(coalesce(a.{c}, 0) - coalesce(b.{c}, 0) AS BIGINT) AS d_{c}"
    return oracle.prelude(kind) + f"SELECT {keys}, {net('cnt')}, {net('sum_qty')} FROM ({after}) a FULL JOIN ({before}) b USING ({keys}) WHERE coalesce(a.cnt, 0) <> coalesce(b.cnt, 0) OR coalesce(a.sum_qty, 0) <> coalesce(b.sum_qty, 0)"


def net_only(query: Query) -> Query:
    return lambda s, d: (lambda df: df.filter("d_cnt <> 0 OR d_sum_qty <> 0").select(*[c for c in df.columns if not c.startswith("d_")], "d_cnt", "d_sum_qty"))(query(s, d))


add("delta_dim_rebrand", net_only(dim_delta(V3, False, workloads.rebrand)), net_sql(V3, "none", item="item2"))
add("delta_dim_and_fact", net_only(dim_delta(V3, True, workloads.rebrand)), net_sql(V3, "upd", item="item2"))
BRAND_REGION = AggView("brand_region", ("p_brand", "r_name"), (COUNT, SUM_QTY), ("store", "item"))
add("delta_two_dims_and_fact", net_only(dim_delta(BRAND_REGION, True, workloads.relocate, workloads.rebrand)), net_sql(BRAND_REGION, "upd", item="item2", store="store2"))


# phase 2
def fold_query(view: AggView, kind: str, dense: bool = False, old_base: bool = False, **how) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, new, schema = state(spark, sf_dir, kind, dense)
        if how.get("weakly_minimal"):
            batch = changes.minimized(batch)
        base = folds.Base(old, schema, batch) if old_base else folds.Base(new, schema)
        stored = baselines.materialize(view, old, schema)
        return present(view, folds.apply_delta(view, stored, deltas.derive_delta(view, batch, schema), base, **how))

    return query


def view_sql(view: AggView, kind: str, dense: bool = False, **dims: str) -> str:
    return oracle.prelude(kind, dense=dense) + oracle.view_sql(view, **dims)


for v in FOUR:
    add(f"fold_upd_{v.name}", fold_query(v, "upd", True), view_sql(v, "upd", True))
    add(f"fold_ins_{v.name}", fold_query(v, "new", True, insert_only=True), view_sql(v, "new", True))
add("fold_upd_supp_brand_plain", fold_query(V3, "upd"), view_sql(V3, "upd"))
add("fold_weakly_minimal", fold_query(V3, "upd", test="equal", weakly_minimal=True), view_sql(V3, "upd"))
add("fold_tight_repair", fold_query(V3, "upd", test="tight"), view_sql(V3, "upd"))
add("fold_insert_only", fold_query(V3, "new", insert_only=True), view_sql(V3, "new"))
add("fold_repair_new_base", fold_query(V3, "upd", True, test="tight"), view_sql(V3, "upd", True))
add("fold_repair_old_base", fold_query(V3, "upd", old_base=True), view_sql(V3, "upd"))
MAX_PRICE = AggView("part_max", ("l_partkey",), (COUNT, Measure("max", "cents", "max_cents", nullable=False), Measure("min", "qty", "min_qty", nullable=False)))
add("fold_max_price", fold_query(MAX_PRICE, "upd"), view_sql(MAX_PRICE, "upd"))
add("fold_nulls_tax", fold_query(V6, "upd"), view_sql(V6, "upd"))
add("fold_grand_total", fold_query(V5, "upd"), view_sql(V5, "upd"))
add("fold_brand_value", fold_query(V7, "upd"), view_sql(V7, "upd"))
SPREAD = AggView("brand_spread", ("p_brand",), (Measure("avg", "qty", "avg_qty", nullable=False), Measure("var_pop", "qty", "var_qty", nullable=False), Measure("covar_pop", "qty", "covar_qty_discount", False, second="l_linenumber"), Measure("bit_xor", "l_orderkey", "xor_orders", nullable=False), Measure("count_if", "qty > 25", "n_large", nullable=False)), ("item",))
add("fold_stddev_qty", fold_query(SPREAD, "upd"), view_sql(SPREAD, "upd"))
PAIRS = AggView("supp_pairs", ("l_suppkey",), (COUNT, Measure("covar_pop", "tax_bp", "covar_tax_qty", second="qty"), Measure("any", "tax_bp > 700", "any_high"), Measure("every", "tax_bp > 100", "every_low")))
add("fold_covar_nulls", fold_query(PAIRS, "upd"), view_sql(PAIRS, "upd"))
add("fold_group_vanish", fold_query(V1, "upd"), view_sql(V1, "upd"))
add("fold_not_proper_batch", fold_query(V3, "improper"), view_sql(V3, "improper"))
add("fold_not_proper_tight", fold_query(V3, "improper", test="tight"), view_sql(V3, "improper"))
KEYED_MIN = replace(V2, name="nation_day_min", measures=(COUNT, SUM_QTY, workloads.MIN_DAY))
add("fold_extreme_of_a_key", fold_query(KEYED_MIN, "upd"), view_sql(KEYED_MIN, "upd"))
add("fold_where_filtered", fold_query(WHERE, "upd"), view_sql(WHERE, "upd"))


def fold_append_disjoint(view: AggView) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, _, schema = state(spark, sf_dir, "new")
        return present(view, folds.fold(view, baselines.materialize(view, old, schema), deltas.derive_delta(view, batch, schema), batch))

    return query


add("fold_append_disjoint", fold_append_disjoint(V1), view_sql(V1, "new"))
add("fold_append_disjoint_nation_day", fold_append_disjoint(V2), view_sql(V2, "new"))


def fold_optimistic(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, batch, _, schema = state(spark, sf_dir, "new")
    return present(V3, folds.optimistic(V3, baselines.materialize(V3, old, schema), deltas.derive_delta(V3, batch, schema)))


add("fold_optimistic", fold_optimistic, view_sql(V3, "new"))


def fold_dim(view: AggView, *which: Callable) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, new, schema = state(spark, sf_dir, "upd")
        dims = [w(schema) for w in which]
        delta = deltas.aggregate_signed(changes.sign_all(view, batch, dims, old, new, schema), view)
        after = schema
        for c in dims:
            after = after.with_dim(c.dim, changes.apply_bag(schema.dims[c.dim].df, c.ins, c.dele))
        return present(view, folds.apply_delta(view, baselines.materialize(view, old, schema), delta, folds.Base(new, after), test="tight"))

    return query


add("fold_dim_rebrand", fold_dim(V3, workloads.rebrand), view_sql(V3, "upd", item="item2"))
add("fold_two_dims", fold_dim(BRAND_REGION, workloads.relocate, workloads.rebrand), view_sql(BRAND_REGION, "upd", item="item2", store="store2"))


def fold_compose_two_batches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two halves of the updating batch are collected and folded once."""
    fact = tables.sale(spark, sf_dir)
    old, _, new, schema = state(spark, sf_dir, "upd")
    first, second = (deltas.derive_delta(V3, b, schema) for b in workloads.slices(fact, 2))
    both = deltas.compose(first, second, V3)
    return present(V3, folds.apply_delta(V3, baselines.materialize(V3, old, schema), both, folds.Base(new, schema)))


add("fold_compose_two_batches", fold_compose_two_batches, view_sql(V3, "upd"))


def minimize_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = changes.minimized(workloads.improper(tables.sale(spark, sf_dir)))
    count = lambda df, n: df.agg(F.lit(n).alias("side"), F.count(F.lit(1)).alias("n"), F.sum("qty").alias("qty"))
    return count(got.ins, "ins").unionByName(count(got.dele, "dele"))


add("minimize_batch", minimize_batch, oracle.prelude("upd") + "SELECT 'ins' AS side, count(*) AS n, CAST(sum(qty) AS BIGINT) AS qty FROM ins UNION ALL SELECT 'dele', count(*), CAST(sum(qty) AS BIGINT) FROM dele")


def diff_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, _, new, schema = state(spark, sf_dir, "upd")
    return show_delta(V3, deltas.derive_delta(V3, changes.diff_snapshots(old, new), schema))


add("diff_snapshots_supp_brand", diff_snapshots, delta_sql(V3, "upd"))


# all views of a graph
def graph_query(name: str, kind: str, reuse: bool, friendly: bool = False) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, new, schema = state(spark, sf_dir, kind)
        views = [V1, V2R, V3, V4] if not friendly else lattice.push_down(list(FOUR), schema)
        graph = lattice.ViewGraph.build(views, schema)
        path = scratch_dir(spark) if reuse else None
        stored = planner.rematerialize(graph, old, reuse=reuse, path=path)
        found = planner.propagate_all(graph, batch, reuse=reuse, path=path)
        view = next(v for v in FOUR if v.name == name)
        out = folds.fold(graph.views[name], stored[name], found[name], batch, folds.Base(new, schema))
        return present(graph.views[name], out).select(*view.keys, *[m.alias for m in view.measures])

    return query


for v in FOUR:
    add(f"maintain_reuse_{v.name}", graph_query(v.name, "upd", True), view_sql(v, "upd"))
    add(f"maintain_no_reuse_{v.name}", graph_query(v.name, "upd", False), view_sql(v, "upd"))
    add(f"maintain_pushed_down_{v.name}", graph_query(v.name, "new", True, True), view_sql(v, "new"))


def maintain_all(kind: str, reuse: bool = True, friendly: bool = False, parts: int = 1) -> Query:
    """All four views in a store: loaded, their deltas propagated, folded as one version. parts: so many batches are collected before."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, new, schema = state(spark, sf_dir, kind, True)
        graph = lattice.ViewGraph.build([V1, V2R, V3, V4] if not friendly else lattice.push_down(list(FOUR), schema), schema)
        keeper = planner.Maintainer(graph, ViewStore(spark, f"{scratch_dir(spark)}/store-{uuid.uuid4().hex}"), reuse)
        keeper.load(old)
        for one in [batch] if parts == 1 else workloads.slices(tables.sale_dense(spark, sf_dir), parts):
            keeper.collect(one)
        keeper.refresh_waiting(folds.Base(new, schema))
        out = None
        for v in FOUR:
            rows = keeper.view(v.name)
            day = F.min("min_day") if "min_day" in rows.columns else F.min("ship_day") if "ship_day" in rows.columns else F.lit(None).cast("date")
            one = rows.agg(F.lit(v.name).alias("view"), F.count(F.lit(1)).alias("groups"), F.sum("cnt").alias("n"), F.sum("sum_qty").alias("qty"), F.sum(F.col("cnt") * F.col("cnt")).alias("squares"), day.alias("first_day"))
            out = one if out is None else out.unionByName(one)
        return out

    return query


def all_sql(kind: str) -> str:
    def one(v: AggView) -> str:
        day = "min(min_day)" if v is V3 else "min(ship_day)" if "ship_day" in v.keys else "CAST(NULL AS DATE)"
        return f"SELECT '{v.name}' AS view, count(*) AS groups, CAST(sum(cnt) AS BIGINT) AS n, CAST(sum(sum_qty) AS BIGINT) AS qty, CAST(sum(cnt * cnt) AS BIGINT) AS squares, {day} AS first_day FROM ({oracle.view_sql(v)})"

    return oracle.prelude(kind, dense=True) + " UNION ALL ".join(map(one, FOUR))


add("maintain_all_reuse", maintain_all("upd"), all_sql("upd"))
add("maintain_all_no_reuse", maintain_all("upd", reuse=False), all_sql("upd"))
add("maintain_all_pushed_down", maintain_all("new", friendly=True), all_sql("new"))
add("maintain_all_collected_batches", maintain_all("upd", parts=2), all_sql("upd"))


def repair_from_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The view with a MIN, whose lost groups are recomputed from the refreshed finest view; the fact isn't read for them."""
    old, batch, new, schema = state(spark, sf_dir, "upd", True)
    graph = lattice.ViewGraph.build([V1, V3], schema)
    stored = {v.name: baselines.materialize(v, old, schema) for v in (V1, V3)}
    found = {v.name: deltas.derive_delta(v, batch, schema) for v in (V1, V3)}
    return present(V3, planner.refresh_all(graph, stored, found, batch, folds.Base(new, schema))["supp_brand"])


add("fold_repair_from_parent", repair_from_parent, view_sql(V3, "upd", True))


# baselines
def remat_query(name: str, reuse: bool) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        _, _, new, schema = state(spark, sf_dir, "upd", True)
        graph = lattice.ViewGraph.build([V1, V2R, V3, V4], schema)
        view = next(v for v in FOUR if v.name == name)
        return present(graph.views[name], planner.rematerialize(graph, new, reuse=reuse, path=scratch_dir(spark) if reuse else None)[name]).select(*view.keys, *[m.alias for m in view.measures])

    return query


def regroup_query(view: AggView, kind: str) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, new, schema = state(spark, sf_dir, kind, True)
        return present(view, baselines.regroup_touched(view, baselines.materialize(view, old, schema), batch, new, schema))

    return query


for v in FOUR:
    add(f"remat_lattice_{v.name}", remat_query(v.name, True), view_sql(v, "upd", True))
    add(f"remat_direct_{v.name}", remat_query(v.name, False), view_sql(v, "upd", True))
    add(f"regroup_touched_{v.name}", regroup_query(v, "upd"), view_sql(v, "upd", True))
    add(f"regroup_touched_ins_{v.name}", regroup_query(v, "new"), view_sql(v, "new", True))


def replace_tuples_supp_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, batch, new, schema = state(spark, sf_dir, "upd")
    stored = baselines.materialize(V3, old, schema)
    gone, come = baselines.replace_tuples(V3, stored, deltas.derive_delta(V3, batch, schema), folds.Base(new, schema))
    return present(V3, stored.exceptAll(gone).unionByName(come))


def scalar_update_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    old, batch, _, schema = state(spark, sf_dir, "upd")
    view = V5.with_measures(COUNT, SUM_QTY)
    return present(view, baselines.scalar_update(view, baselines.materialize(view, old, schema), batch, schema))


def immediate_five_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    fact = tables.sale(spark, sf_dir)
    schema = tables.star(spark, sf_dir)
    old = workloads.plain(fact)
    view = V3.with_measures(COUNT, SUM_QTY)
    return present(view, baselines.maintain_immediately(view, baselines.materialize(view, old, schema), workloads.slices(fact), old, schema))


add("replace_tuples_supp_brand", replace_tuples_supp_brand, view_sql(V3, "upd"))
add("scalar_update_total", scalar_update_total, view_sql(V5.with_measures(COUNT, SUM_QTY), "upd"))
add("immediate_five_steps", immediate_five_steps, view_sql(V3.with_measures(COUNT, SUM_QTY), "upd"))


# measures
def values(rows: list[tuple], names: tuple[str, ...]) -> str:
    quoted = lambda x: "NULL" if x is None else f"'{x}'" if isinstance(x, str) else f"CAST({x} AS BIGINT)"
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(quoted, r)) + ')' for r in rows)}) t({', '.join(names)})"


#: Published accesses by view and in total.
PUBLISHED = {"recompute": (1_100_000, 110_000, 102_000, 2_010, 1_314_010), "individual": (11_000, 10_100, 11_000, 10_010, 42_110), "reuse": (11_000, 1_100, 2_000, 110, 14_210), "regroup": (22_000, 20_200, 512_000, 1_010_020, 1_564_220)}
add(
    "cost_table_model",
    lambda s, d: s.createDataFrame(cost.cost_rows(cost.EXAMPLE), "strategy string, view string, accesses bigint"),
    values([(k, v, n) for k, row in PUBLISHED.items() for v, n in zip(("V1", "V2", "V3", "V4", "total"), row)], ("strategy", "view", "accesses")),
)


#: What a delta, and a view, is computed from along the lattice; the first from the changes, or the fact.
DELTA_PARENT = {"nation_day": "supp_part_day", "supp_brand": "supp_part_day", "region": "nation_day"}
VIEW_PARENT = DELTA_PARENT | {"region": "supp_brand"}


def cost_table_observed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accesses for the four views, from the sizes that the workload really has (dense fact, updating batch)."""
    old, batch, new, schema = state(spark, sf_dir, "upd", True)
    rows = None
    for v in FOUR:
        wide_new, wide_batch = changes.widen(new, v, schema), changes.widen(changes.tagged(batch), v, schema)
        touched = wide_batch.select(*v.keys).distinct()
        one = (
            wide_new.select(*v.keys).groupBy(*v.keys).agg(F.count(F.lit(1)).alias("n")).agg(F.count(F.lit(1)).alias("groups"), F.sum("n").alias("fact"))
            .crossJoin(touched.agg(F.count(F.lit(1)).alias("touched")))
            .crossJoin(wide_batch.agg(F.count(F.lit(1)).alias("changes")))
            .crossJoin(folds.semi(wide_new.select(*v.keys), touched, v.keys).agg(F.count(F.lit(1)).alias("touched_rows")))
        )
        one = one.select(F.lit(v.name).alias("view"), F.lit(DELTA_PARENT.get(v.name)).alias("delta_parent"), F.lit(VIEW_PARENT.get(v.name)).alias("view_parent"), "*")
        rows = one if rows is None else rows.unionByName(one)
    rows = planner.saved(scratch_dir(spark))("cost-sizes", rows)  # a row for each view
    sizes = rows.select(F.col("view").alias("of"), F.col("groups").alias("parent_groups"), F.col("touched").alias("parent_touched"))
    rows = rows.join(sizes.select(F.col("of").alias("delta_parent"), "parent_touched"), "delta_parent", "left").join(sizes.select(F.col("of").alias("view_parent"), "parent_groups"), "view_parent", "left")
    return rows.select(
        "view", "groups", "touched", (F.col("changes") + F.col("touched")).alias("individual"),
        (F.coalesce("parent_touched", "changes") + F.col("touched")).alias("reuse"),
        (F.col("fact") + F.col("groups")).alias("recompute_direct"),
        (F.coalesce("parent_groups", "fact") + F.col("groups")).alias("recompute_lattice"),
        (F.col("changes") + 2 * F.col("touched") + F.col("touched_rows")).alias("regroup"),
    )


def observed_sql() -> str:
    name = lambda x: f"'{x}'" if x else "CAST(NULL AS VARCHAR)"
    one = lambda v: f"SELECT '{v.name}' AS view, {name(DELTA_PARENT.get(v.name))} AS dp, {name(VIEW_PARENT.get(v.name))} AS vp, (SELECT count(*) FROM (SELECT DISTINCT {', '.join(v.keys)} {oracle.source(v, 'post')})) AS groups, (SELECT count(*) FROM (SELECT DISTINCT {', '.join(v.keys)} {oracle.source(v, 'signed')})) AS touched, (SELECT count(*) FROM post) AS f, (SELECT count(*) FROM signed) AS c, (SELECT count(*) FROM (SELECT {', '.join(v.keys)} {oracle.source(v, 'post')}) SEMI JOIN (SELECT DISTINCT {', '.join(v.keys)} {oracle.source(v, 'signed')}) USING ({', '.join(v.keys)})) AS r"
    return oracle.prelude("upd", dense=True) + f", sizes AS ({' UNION ALL '.join(map(one, FOUR))}) SELECT s.view, s.groups, s.touched, s.c + s.touched AS individual, coalesce(d.touched, s.c) + s.touched AS reuse, s.f + s.groups AS recompute_direct, coalesce(p.groups, s.f) + s.groups AS recompute_lattice, s.c + 2 * s.touched + s.r AS regroup FROM sizes s LEFT JOIN sizes d ON s.dp = d.view LEFT JOIN sizes p ON s.vp = p.view"


add("cost_table_observed", cost_table_observed, observed_sql())


def counted(spark: SparkSession, columns: str, mixes: Iterable[tuple[AggView, DataFrame]]) -> DataFrame:
    """The mixes with the names of their views. One is counted after the other, as a plan of all fills the driver; each has a few rows."""
    return spark.createDataFrame([(view.name, *r) for view, mix in mixes for r in mix.collect()], f"view string, {columns}")


def fold_outcome_mix(kind: str, dense: bool) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, batch, _, schema = state(spark, sf_dir, kind, dense)
        out = None
        for v in (V1, V2, V4):
            one = folds.outcome_mix(v, baselines.materialize(v, old, schema), deltas.derive_delta(v, batch, schema)).select(F.lit(v.name).alias("view"), "status", "groups")
            out = one if out is None else out.unionByName(one)
        return out

    return query


def mix_sql(kind: str, dense: bool) -> str:
    def one(v: AggView) -> str:
        keys = ", ".join(v.keys)
        counts = lambda rows: f"(SELECT {keys}, count(*) AS n {oracle.source(v, rows)} GROUP BY ALL)"
        hit = f"(SELECT {keys}, count(*) AS n {oracle.source(v, 'signed')} GROUP BY ALL)"
        status = "CASE WHEN t.n IS NULL THEN 'keep' WHEN a.n IS NULL AND b.n IS NULL THEN 'skip' WHEN b.n IS NULL THEN 'insert' WHEN a.n IS NULL THEN 'delete' ELSE 'update' END"
        return f"SELECT '{v.name}' AS view, {status} AS status, count(*) AS groups FROM {counts('(SELECT * EXCLUDE (h) FROM fact)')} b FULL JOIN {counts('post')} a USING ({keys}) FULL JOIN {hit} t USING ({keys}) GROUP BY ALL"

    return oracle.prelude(kind, dense=dense) + " UNION ALL ".join(map(one, (V1, V2, V4)))


add("fold_outcome_mix", fold_outcome_mix("upd", True), mix_sql("upd", True))
add("fold_outcome_mix_plain", fold_outcome_mix("upd", False), mix_sql("upd", False))
add("fold_outcome_mix_insertions", fold_outcome_mix("new", True), mix_sql("new", True))


def repairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Groups of the view with MIN(day) that each test sends to the base."""
    old, batch, _, schema = state(spark, sf_dir, "upd", True)
    stored, delta = baselines.materialize(V3, old, schema), deltas.derive_delta(V3, batch, schema)
    out = None
    for test in folds.TESTS:
        one = folds.folded(V3, stored, delta, test=test, weakly_minimal=True).agg(F.lit(test).alias("test"), F.count_if(F.col("status") == "repair").alias("repairs"))
        out = one if out is None else out.unionByName(one)
    return out


add(
    "repairs_by_test", repairs,
    oracle.prelude("upd", dense=True) + f""", o AS ({oracle.view_sql(V3, '(SELECT * EXCLUDE (h) FROM fact)')}), d AS ({oracle.delta_sql(V3)}),
m AS (SELECT * FROM o JOIN d USING (l_suppkey, p_brand) WHERE cnt + d_cnt > 0)
SELECT 'general' AS test, count(*) FILTER (d_min_day <= min_day) AS repairs FROM m UNION ALL SELECT 'equal', count(*) FILTER (d_min_day = min_day) FROM m UNION ALL SELECT 'tight', count(*) FILTER (d_del_min_day <= min_day) FROM m""",
)


def delta_compaction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of the batch and of each delta, with those that it is computed from along the lattice."""
    fact = tables.sale_dense(spark, sf_dir)
    schema, batch = tables.star(spark, sf_dir), workloads.updating(fact)
    out = changes.tagged(batch).agg(F.lit("changes").alias("what"), F.lit(None).cast("string").alias("source"), F.count(F.lit(1)).alias("n"))
    for v in FOUR:
        out = out.unionByName(deltas.derive_delta(v, batch, schema).agg(F.lit(v.name).alias("what"), F.lit(DELTA_PARENT.get(v.name, "changes")).alias("source"), F.count(F.lit(1)).alias("n")))
    out = planner.saved(scratch_dir(spark))("compaction", out)  # five rows
    return out.join(out.select(F.col("what").alias("source"), F.col("n").alias("n_source")), "source", "left")


add("delta_compaction", delta_compaction, oracle.prelude("upd", dense=True) + ", n AS (SELECT 'changes' AS what, CAST(NULL AS VARCHAR) AS source, count(*) AS n FROM signed UNION ALL " + " UNION ALL ".join(f"SELECT '{v.name}', '{DELTA_PARENT.get(v.name, 'changes')}', count(*) FROM ({oracle.delta_sql(v)})" for v in FOUR) + ") SELECT a.source, a.what, a.n, b.n AS n_source FROM n a LEFT JOIN n b ON a.source = b.what")


def edge_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What goes into the join of each edge of the graph: rows and columns of the parent, and the number of joins."""
    schema, fact = tables.star(spark, sf_dir), workloads.plain(tables.sale(spark, sf_dir))
    graph = lattice.ViewGraph.build([V1, V2R, V3, V4], schema)
    sizes = {n: baselines.materialize(graph.views[n], fact, schema).count() for n in {e.parent for e in graph.edges.values()}}
    return spark.createDataFrame(planner.edge_stats(graph, sizes), "parent string, child string, n_rows bigint, joins int, columns int")


EDGE_COLUMNS = [("supp_part_day", "nation_day", 1, 5), ("supp_part_day", "supp_brand", 1, 5), ("supp_part_day", "region", 1, 5), ("nation_day", "region", 0, 5), ("supp_brand", "region", 1, 5)]
add("edge_statistics", edge_statistics, oracle.prelude() + "SELECT e.*, n_rows FROM (VALUES " + ", ".join(f"('{p}', '{c}', CAST({j} AS INTEGER), CAST({k} AS INTEGER))" for p, c, j, k in EDGE_COLUMNS) + ") e(parent, child, joins, columns) JOIN (" + " UNION ALL ".join(f"SELECT '{v.name}' AS parent, count(*) AS n_rows FROM ({oracle.view_sql(v)})" for v in (V1, V2R, V3)) + ") USING (parent)")
SWEEP = (1, 2, 4, 6, 8, 10)


def sweep_changes(kind: str) -> Query:
    """Rows of the batch and of the deltas as the batch grows."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        fact, schema, out = tables.sale_dense(spark, sf_dir), tables.star(spark, sf_dir), None
        for k in SWEEP:
            for v in FOUR:
                one = deltas.derive_delta(v, batch_of(kind, fact, k), schema).agg(F.lit(k).cast("long").alias("k"), F.lit(v.name).alias("view"), F.count(F.lit(1)).alias("groups"), F.sum("d_n_rows").alias("net_rows"), F.sum("d_dels").alias("deleted"))
                out = one if out is None else out.unionByName(one)
        return out

    return query


def sweep_sql(kind: str) -> str:
    out = []
    for k in SWEEP:
        ins, dele = oracle.parts(kind, k)
        for v in FOUR:
            signed = f"(SELECT CAST(1 AS BIGINT) AS sg, * FROM ({ins}) UNION ALL SELECT CAST(-1 AS BIGINT) AS sg, * FROM ({dele}))"
            out.append(f"SELECT CAST({k} AS BIGINT) AS k, '{v.name}' AS view, count(*) AS groups, CAST(sum(d_cnt) AS BIGINT) AS net_rows, CAST(sum(d_dels) AS BIGINT) AS deleted FROM ({oracle.delta_sql(v, signed)})")
    return oracle.prelude(kind, dense=True) + " UNION ALL ".join(out)


add("sweep_changes_updating", sweep_changes("upd"), sweep_sql("upd"))
add("sweep_changes_inserting", sweep_changes("new"), sweep_sql("new"))


#: The four views without the extreme, whose repairs other queries count.
PLAIN_FOUR = (V1, V2, V3.with_measures(COUNT, SUM_QTY), V4)


def sweep_fact(kind: str) -> Query:
    """What happens to the groups of the views as the fact grows and the batch keeps its size."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        schema = tables.star(spark, sf_dir)
        fact = tables.sale_dense(spark, sf_dir).withColumn("m", F.explode(F.array(*[F.lit(m).cast("long") for m in SWEEP]))).filter("rep < m")
        old, batch = workloads.plain(fact), batch_of(kind, fact, F.expr("100 DIV m"))
        # m is one more key: a plan for each view instead of one for each view and m
        top, *rest = [replace(v, keys=("m", *v.keys)) for v in PLAIN_FOUR]
        # the others come from the first, which is saved: plans are small, and fact and batch are read for it only
        save = planner.saved(scratch_dir(spark))
        before, delta = save("sweep", baselines.materialize(top, old, schema)), save("sweep-delta", deltas.derive_delta(top, batch, schema))

        def mix(v: AggView) -> DataFrame:
            edge = lattice.derives(v, top, schema)
            return folds.outcome_mix(v, lattice.roll(before, edge, top, v, schema), lattice.roll(delta, edge, top, v, schema, delta=True), ("m",))

        mixes = chain([(top, folds.outcome_mix(top, before, delta, ("m",)))], ((v, mix(v)) for v in rest))
        return counted(spark, "m bigint, status string, groups bigint", mixes).select("m", "view", "status", "groups")

    return query


def sweep_fact_sql(kind: str) -> str:
    out = []
    for m in SWEEP:
        k = 100 // m
        ins, dele = (f"(SELECT * FROM ({x}) WHERE rep < {m})" for x in oracle.parts(kind, k))
        for v in PLAIN_FOUR:
            keys = ", ".join(v.keys)
            counted = lambda rows: f"(SELECT {keys}, count(*) AS n {oracle.source(v, rows)} GROUP BY ALL)"  # noqa: B023, E731
            status = "CASE WHEN i.n IS NULL AND d.n IS NULL THEN 'keep' WHEN b.n IS NULL THEN 'insert' WHEN b.n + coalesce(i.n, 0) - coalesce(d.n, 0) = 0 THEN 'delete' ELSE 'update' END"
            before = counted(f"(SELECT * EXCLUDE (h) FROM fact WHERE rep < {m})")
            out.append(f"SELECT CAST({m} AS BIGINT) AS m, '{v.name}' AS view, {status} AS status, count(*) AS groups FROM {before} b FULL JOIN {counted(ins)} i USING ({keys}) FULL JOIN {counted(dele)} d USING ({keys}) GROUP BY ALL")
    return oracle.prelude(dense=True) + " UNION ALL ".join(out)


add("sweep_fact_updating", sweep_fact("upd"), sweep_fact_sql("upd"))
add("sweep_fact_inserting", sweep_fact("new"), sweep_fact_sql("new"))


# the graph
def derives_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph = lattice.ViewGraph.build([V1, V2R, V3, V4], tables.star(spark, sf_dir))
    return spark.createDataFrame([(e.child, e.parent, e.label) for e in graph.edges.values()], "child string, parent string, dims string")


EDGES = [("nation_day", "supp_part_day", "store"), ("supp_brand", "supp_part_day", "item"), ("region", "supp_part_day", "store"), ("region", "nation_day", ""), ("region", "supp_brand", "store")]
add("derives_matrix", derives_matrix, values(EDGES, ("child", "parent", "dims")))


def parent_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parents by estimated rows of deltas: bounds from the finest delta and its numbers of values."""
    schema = tables.star(spark, sf_dir)
    batch = workloads.updating(tables.sale_dense(spark, sf_dir))
    graph = lattice.ViewGraph.build([V1, V2R, V3, V4], schema)
    sizes, dim_rows = planner.sized(graph, {"supp_part_day": planner.distinct_counts(deltas.derive_delta(V1, batch, schema), list(V1.keys))})
    chosen = planner.choose_parents(graph, sizes, changes.tagged(batch).count(), dim_rows)
    return spark.createDataFrame([(n, e.parent if e else "changes") for n, e in chosen.items()], "view string, parent string")


add("parent_choice", parent_choice, values([("supp_part_day", "changes"), ("nation_day", "supp_part_day"), ("supp_brand", "supp_part_day"), ("region", "supp_brand")], ("view", "parent")))


def partial_lattice_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph = lattice.ViewGraph.build([V1, V2R, V3, V4], tables.star(spark, sf_dir)).drop("supp_part_day")
    return spark.createDataFrame([(e.child, e.parent) for e in graph.edges.values()] + [(t, None) for t in graph.tops()], "child string, parent string")


add("partial_lattice_edges", partial_lattice_edges, values([("region", "nation_day"), ("region", "supp_brand"), ("nation_day", None), ("supp_brand", None)], ("child", "parent")))


def view_columns(make: Callable) -> Query:
    return lambda s, d: s.createDataFrame([(v.name, ",".join(sorted(v.keys)), len(v.measures)) for v in make(list(FOUR), tables.star(s, d))], "view string, key_columns string, n_measures bigint")


add("friendly_views", view_columns(lattice.make_friendly), values([("supp_part_day", "l_partkey,l_suppkey,n_name,p_brand,p_size,p_type,r_name,ship_day", 3), ("nation_day", "n_name,r_name,ship_day", 3), ("supp_brand", "l_suppkey,n_name,p_brand,r_name", 3), ("region", "r_name", 3)], ("view", "key_columns", "n_measures")))
add("pushed_down_views", view_columns(lattice.push_down), values([("supp_part_day", "l_partkey,l_suppkey,ship_day", 2), ("nation_day", "n_name,r_name,ship_day", 2), ("supp_brand", "l_suppkey,p_brand", 3), ("region", "r_name", 2)], ("view", "key_columns", "n_measures")))


def pushed_down_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Direct edges after joins are pushed down, with the dimensions joined along them."""
    schema = tables.star(spark, sf_dir)
    graph = lattice.ViewGraph.build(lattice.push_down(list(FOUR), schema), schema)
    return spark.createDataFrame([(e.parent, e.child, e.label) for e in graph.direct()], "parent string, child string, dims string")


add("pushed_down_edges", pushed_down_edges, values([("supp_part_day", "nation_day", "store"), ("supp_part_day", "supp_brand", "item"), ("nation_day", "region", ""), ("supp_brand", "region", "store")], ("parent", "child", "dims")))
TWO_LEVELS = [lattice.Axis.of(tables.ITEM_LEVELS, "item", ("l_partkey", "p_brand", "p_type")), lattice.Axis.of(tables.DAY_LEVELS)]
STEPS = {"l_partkey": ("p_brand", "p_type"), "p_brand": ("none",), "p_type": ("none",)}
add(
    "hierarchy_product_edges",
    lambda s, d: s.createDataFrame(lattice.product_edges(TWO_LEVELS), "parent string, child string"),
    values([(f"{a}/{day}", f"{b}/{day}") for a, bs in STEPS.items() for b in bs for day in ("ship_day", "none")] + [(f"{a}/ship_day", f"{a}/none") for a in (*STEPS, "none")], ("parent", "child")),
)
YEAR_BRAND = AggView("year_brand", ("p_brand", "year"), (COUNT, SUM_QTY, Measure("max", "ship_day", "last_day", nullable=False)), ("item",), derived={"year": "CAST(year(ship_day) AS BIGINT)"})


def answer_from(view: AggView) -> Query:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        old, schema = workloads.plain(tables.sale(spark, sf_dir)), tables.star(spark, sf_dir)
        graph = lattice.ViewGraph.build([V1, V2], schema)
        return planner.answer(view, graph, {v.name: baselines.materialize(v, old, schema) for v in (V1, V2)})

    return query


add("answer_year_brand_from_supp_part_day", answer_from(YEAR_BRAND), oracle.prelude() + oracle.view_sql(YEAR_BRAND))
QUARTER = AggView("nation_quarter", ("n_name", "quarter"), (COUNT, SUM_QTY), ("store",), derived={"quarter": "CAST(year(ship_day) * 10 + quarter(ship_day) AS BIGINT)"})
add("answer_nation_quarter_from_nation_day", answer_from(QUARTER), oracle.prelude() + oracle.view_sql(QUARTER))
add("view_nation_quarter", lambda s, d: present(QUARTER, baselines.materialize(QUARTER, workloads.plain(tables.sale(s, d)), tables.star(s, d))), SQL["answer_nation_quarter_from_nation_day"])


def one_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Deltas of all views of a cube but the finest, in one scan of the finest delta."""
    views = lattice.cube_views(("l_suppkey", "l_partkey", "ship_day"), (COUNT, SUM_QTY))
    top = deltas.derive_delta(views[0], workloads.updating(tables.sale(spark, sf_dir)), tables.star(spark, sf_dir))
    out = None
    for name, df in planner.together(top, views[1:], delta=True).items():
        one = df.agg(F.lit(name).alias("node"), F.count(F.lit(1)).alias("groups"), F.sum("d_n_rows").alias("n"), F.sum("d_sum_0").alias("qty"), F.sum("d_dels").alias("dels"))
        out = one if out is None else out.unionByName(one)
    return out


def one_scan_sql() -> str:
    views = lattice.cube_views(("l_suppkey", "l_partkey", "ship_day"), (COUNT, SUM_QTY))[1:]
    return oracle.prelude("upd") + " UNION ALL ".join(f"SELECT '{v.name}' AS node, count(*) AS groups, CAST(sum(d_cnt) AS BIGINT) AS n, CAST(sum(d_sum_qty) AS BIGINT) AS qty, CAST(sum(d_dels) AS BIGINT) AS dels FROM ({oracle.delta_sql(v)})" for v in views)


add("deltas_in_one_scan", one_scan, one_scan_sql())


def rollup_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = tables.star(spark, sf_dir)
    rows = baselines.materialize(V2R, workloads.plain(tables.sale(spark, sf_dir)), schema)
    from tallykeep.functions.augment import stored

    return planner.chain(rows, ["r_name", "n_name", "ship_day"], stored(V2R)).select("r_name", "n_name", "ship_day", "level", F.col("n_rows").alias("cnt"), F.col("sum_0").alias("sum_qty"))


add("rollup_chain", rollup_chain, oracle.prelude() + "SELECT r_name, n_name, ship_day, CAST(GROUPING(r_name, n_name, ship_day) AS BIGINT) AS level, count(*) AS cnt, CAST(sum(qty) AS BIGINT) AS sum_qty FROM post JOIN store USING (l_suppkey) GROUP BY ROLLUP (r_name, n_name, ship_day)")


# reports over views
def over_view(view: AggView, report: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda s, d: report(QUERIES[f"view_{view.name}"](s, d))


def report_sql(view: AggView, select: str) -> str:
    return oracle.prelude() + f", v AS ({oracle.view_sql(view)}) {select}"


add("report_top_groups", over_view(V3, lambda v: reports.top_groups(v, "sum_qty", 10, ["l_suppkey", "p_brand"])), report_sql(V3, "SELECT * FROM v ORDER BY sum_qty DESC, l_suppkey, p_brand LIMIT 10"))
add("report_running_total", over_view(V2, lambda v: reports.running_total(v, "sum_qty", "ship_day", ["n_name"])), report_sql(V2, "SELECT *, CAST(sum(sum_qty) OVER (PARTITION BY n_name ORDER BY ship_day ROWS UNBOUNDED PRECEDING) AS BIGINT) AS total_sum_qty FROM v"))
add("report_trend", over_view(V2, lambda v: reports.trend(v, "cnt", "ship_day", ["n_name"])), report_sql(V2, "SELECT *, cnt - lag(cnt) OVER (PARTITION BY n_name ORDER BY ship_day) AS change_cnt FROM v"))
add("report_ranks", over_view(V3, lambda v: reports.ranked(v, "cnt", ["l_suppkey"])), report_sql(V3, "SELECT *, CAST(rank() OVER w AS INTEGER) AS place, CAST(dense_rank() OVER w AS INTEGER) AS dense_place FROM v WINDOW w AS (PARTITION BY l_suppkey ORDER BY cnt DESC)"))
add("events_sessions", lambda s, d: feed.session_delta(tables.read(s, d, "events").select("ts", "user_id"), "ts", "6 hours", ("user_id",)).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), F.col("d_n_rows").alias("n")), "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
add("feed_latest_versions", lambda s, d: reports.latest(tables.conversations(s, d).drop("h"), ["conv_id"], [F.desc("turn"), F.asc("role")]).select("conv_id", "turn"), "SELECT conv_id, max(turn) AS turn FROM conversations GROUP BY conv_id")


def as_of_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands as they were on the day of a sale: some parts change theirs at the start of 1998."""
    item = tables.star(spark, sf_dir).dims["item"].df
    moves = F.col("l_partkey") % 97 == 0
    change = F.lit("1998-01-01").cast("date")
    first = item.select("l_partkey", "p_brand", F.lit("1900-01-01").cast("date").alias("valid_from"), F.when(moves, change).alias("valid_to"))
    second = item.filter(moves).select("l_partkey", F.lit("Brand#X").alias("p_brand"), change.alias("valid_from"), F.lit(None).cast("date").alias("valid_to"))
    return reports.as_of(workloads.plain(tables.sale(spark, sf_dir)), first.unionByName(second), "l_partkey", "ship_day").groupBy("p_brand").agg(F.count(F.lit(1)).alias("cnt"), F.sum("qty").alias("sum_qty"))


add("dimension_as_of_day", as_of_brands, oracle.prelude() + "SELECT CASE WHEN l_partkey % 97 = 0 AND ship_day >= DATE '1998-01-01' THEN 'Brand#X' ELSE p_brand END AS p_brand, count(*) AS cnt, CAST(sum(qty) AS BIGINT) AS sum_qty FROM post JOIN item USING (l_partkey) GROUP BY ALL")


def suggested(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views of the product to store in half the fact's rows, by exact numbers of groups."""
    sizes = {r["node"]: r["groups"] for r in product_lattice_24(spark, sf_dir).collect()}  # a row for each of 24 views
    graph = lattice.ViewGraph.build(lattice.product_views(AXES, (COUNT, SUM_QTY)), tables.star(spark, sf_dir))
    n = tables.sale(spark, sf_dir).count()
    names = planner.suggest_views(graph, sizes, n // 2, n)
    return spark.createDataFrame([(i, x) for i, x in enumerate(names)], "place bigint, view string")


#: At sf0.01, computed from exact counts by a program of its own.
SUGGESTED = ["none/none/none", "r_name/none/none", "none/p_brand/none", "n_name/none/none", "l_suppkey/none/none", "r_name/p_brand/none", "n_name/p_brand/none", "none/l_partkey/none", "none/none/ship_day", "l_suppkey/p_brand/none", "r_name/l_partkey/none"]
add("suggest_views", suggested, values(list(enumerate(SUGGESTED)), ("place", "view")))


# other tables
def simple(view: AggView, load: Callable, star: Callable | None = None, **how) -> Query:
    """Fold a batch that deletes rows with h below 100 and inserts those from 500 to 599 a second time."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        fact = load(spark, sf_dir)
        schema = star(spark, sf_dir) if star else StarSchema()
        batch = ChangeBatch(fact.filter("h >= 500 AND h < 600").drop("h"), fact.filter("h < 100").drop("h"))
        new = fact.filter("h >= 100").drop("h").unionByName(batch.ins)
        stored = baselines.materialize(view, fact.drop("h"), schema)
        return present(view, folds.apply_delta(view, stored, deltas.derive_delta(view, batch, schema), folds.Base(new, schema), **how))

    return query


def simple_sql(view: AggView, fact: str, join: str = "") -> str:
    return f"WITH fact AS ({fact}), post AS (SELECT * FROM fact WHERE h >= 100 UNION ALL SELECT * FROM fact WHERE h >= 500 AND h < 600) SELECT {', '.join([*view.keys, *map(oracle.measure, view.measures)])} FROM post {join}{' GROUP BY ALL' if view.keys else ''}"


D1 = AggView("orders_segment", ("c_mktsegment", "o_orderpriority"), (COUNT, Measure("sum", "cents", "sum_cents", False), Measure("min", "order_day", "first_day", False), Measure("max", "order_day", "last_day", False)), ("customer",))
D2 = AggView("events_day", ("event_type", "day"), (COUNT, Measure("sum", "cents", "sum_cents", False), Measure("max", "ts", "last_ts", False)))
D3 = AggView("events_bucket", ("bucket",), (COUNT, Measure("sum", "cents", "sum_cents", False)))
D4 = AggView("documents_source", ("lang", "source"), (COUNT, Measure("count", "quality", "n_quality"), Measure("sum", "quality", "sum_quality"), Measure("sum", "n_chars", "sum_chars", False), Measure("min", "n_chars", "min_chars", False), Measure("max", "n_chars", "max_chars", False)))
D5 = AggView("conversations_role", ("role",), (COUNT, Measure("sum", "chars", "sum_chars", False), Measure("max", "turn", "last_turn", False)))
D6 = AggView("pages_host", ("host",), (COUNT, Measure("sum", "chars", "sum_chars", False)))
D7 = AggView("embeddings_sum", ("label", "position"), (COUNT, Measure("sum", "micros", "sum_micros", False), Measure("avg", "micros", "avg_micros", False)))
D8 = AggView("benchmark_length", ("bucket",), (COUNT,))
D9 = AggView("customers_nation", ("c_nationkey", "c_mktsegment"), (COUNT, Measure("avg", "cents", "avg_cents", False)))
EVENTS_SQL = "SELECT event_type, CAST(ts AS DATE) AS day, ts, CAST(round(value * 100) AS BIGINT) AS cents, CAST(json_extract_string(props, '$.k') AS BIGINT) % 10 AS bucket, event_id * 7 % 1000 AS h FROM events"
add("orders_segment_fold", simple(D1, lambda s, d: tables.orders_star(s, d)[0], lambda s, d: tables.orders_star(s, d)[1]), simple_sql(D1, "SELECT o_custkey, o_orderpriority, CAST(round(o_totalprice * 100) AS BIGINT) AS cents, CAST(o_orderdate AS DATE) AS order_day, o_orderkey * 31 % 1000 AS h FROM orders", "JOIN customer ON o_custkey = c_custkey"))
add("events_day_fold", simple(D2, tables.events), simple_sql(D2, EVENTS_SQL))
add("events_json_fold", simple(D3, tables.events), simple_sql(D3, EVENTS_SQL))
add("documents_fold", simple(D4, tables.documents), simple_sql(D4, "SELECT lang, source, CAST(quality AS BIGINT) AS quality, n_chars, documents.doc_id * 13 % 1000 AS h FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id"))
add("fold_docs_labels_nulls", simple(D4, tables.documents, test="tight"), SQL["documents_fold"])
add("conversations_fold", simple(D5, tables.conversations), simple_sql(D5, "SELECT role, turn, CAST(length(text) AS BIGINT) AS chars, (conv_id * 17 + turn * 3) % 1000 AS h FROM conversations"))
add("pages_host_fold", simple(D6, tables.pages), simple_sql(D6, "SELECT lower(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1)) AS host, CAST(length(html) AS BIGINT) AS chars, page_id * 37 % 1000 AS h FROM pages"))
add("embeddings_vector_sum_fold", simple(D7, tables.embeddings), simple_sql(D7, "SELECT label, CAST(i AS INTEGER) AS position, CAST(round(CAST(embedding[i + 1] AS DOUBLE) * 1000000) AS BIGINT) AS micros, vec_id * 41 % 1000 AS h FROM (SELECT *, UNNEST(range(len(embedding))) AS i FROM embeddings)"))
add("benchmark_fold", simple(D8, tables.benchmark), simple_sql(D8, "SELECT CAST(floor(length(text) / 50.0) AS BIGINT) AS bucket, item_id * 29 % 1000 AS h FROM benchmark"))
add("fold_avg_customer", simple(D9, tables.customers), simple_sql(D9, "SELECT c_nationkey, c_mktsegment, CAST(round(c_acctbal * 100) AS BIGINT) AS cents, c_custkey * 19 % 1000 AS h FROM customer"))


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["fold_upd_supp_brand"](spark, sf_dir)
