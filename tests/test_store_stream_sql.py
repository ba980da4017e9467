"""Storage, the two phases, streams and SQL declarations."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

from tallykeep.functions.augment import present
from tallykeep.operators import baselines, changes, fold
from tallykeep.operators import delta as deltas
from tallykeep.plans import lattice, planner
from tallykeep.plans.cost import EXAMPLE, Timing, same_rows, tuple_cost, views_in_window
from tallykeep.queries import AXES, PUBLISHED
from tallykeep.sources import tables, workloads
from tallykeep.sources.store import ViewStore
from tallykeep.spec import ChangeBatch, Measure, NotMaintainable
from tallykeep.sqlfront import view_from_sql
from tallykeep.streaming import feed as feeds

FOUR = [workloads.V1, workloads.V2R, workloads.V3, workloads.V4]


def test_two_phases_and_versions(spark, sf_dir, tmp_path):
    fact, schema = tables.sale(spark, sf_dir), tables.star(spark, sf_dir)
    old = workloads.plain(fact)
    graph = lattice.ViewGraph.build(FOUR, schema)
    keeper = planner.Maintainer(graph, ViewStore(spark, str(tmp_path), 4))
    keeper.load(old)
    before = {v.name: keeper.view(v.name).collect() for v in FOUR}
    batch = workloads.updating(fact)
    new = workloads.after(fact, batch)
    found = keeper.propagate(batch)
    held = keeper.store.read("region", 1)
    assert keeper.refresh(found, fold.Base(new, schema)) == 2
    assert sorted(present(workloads.V4, held).collect()) == sorted(before["region"])  # an old version stays readable
    assert keeper.refresh(found, fold.Base(new, schema)) == 2  # the same batch again changes nothing
    for v in FOUR:
        assert same_rows(keeper.view(v.name), present(v, baselines.materialize(v, new, schema)))
    more = workloads.inserting(fact)
    assert keeper.refresh(keeper.propagate(more), fold.Base(new.unionByName(more.ins), schema)) == 3
    assert len(keeper.store.manifest()["views"]["supp_part_day"]["directories"]) == 2  # appended, nothing rewritten
    for v in FOUR:
        assert same_rows(keeper.view(v.name), present(v, baselines.materialize(v, new.unionByName(more.ins), schema)))
    assert keeper.store.vacuum(1) > 0
    assert keeper.view("region").count() == 5


def test_batches_wait_and_added_files_are_merged(spark, sf_dir, tmp_path, monkeypatch):
    """Two batches are folded at once; directories of added files are merged beyond their number; half a manifest doesn't count."""
    monkeypatch.setattr("tallykeep.sources.store.MOST_ADDED", 1)
    fact, schema = tables.sale(spark, sf_dir), tables.star(spark, sf_dir)
    graph = lattice.ViewGraph.build([workloads.V1, workloads.V3], schema)
    keeper = planner.Maintainer(graph, ViewStore(spark, str(tmp_path), 2))
    keeper.load(workloads.plain(fact))
    for b in workloads.slices(fact, 2):
        keeper.collect(b)
    new = workloads.after(fact, workloads.updating(fact))
    assert keeper.refresh_waiting(fold.Base(new, schema)) == 2 and not keeper.waiting
    assert keeper.store.manifest()["batches"] == ["load", "slice0", "slice1"]
    for i in range(2):
        more = workloads.inserting(fact)
        more = ChangeBatch(more.ins.withColumn("ship_day", F.date_add("ship_day", 3000 * i)), None, f"more{i}", True, ("ship_day",))
        new = new.unionByName(more.ins)
        keeper.refresh(keeper.propagate(more), fold.Base(new, schema))
    assert len(keeper.store.manifest()["views"]["supp_part_day"]["directories"]) == 2
    for v in (workloads.V1, workloads.V3):
        assert same_rows(keeper.view(v.name), present(v, baselines.materialize(v, new, schema)))
    (tmp_path / "manifests" / "9.json").write_text('{"version": 9')
    assert keeper.store.manifest()["version"] == 4


def test_every_delta_is_computed_once(spark, sf_dir, tmp_path):
    """The batch is read for the finest delta only; the others come from deltas that are saved; so do repairs from a refreshed view."""
    fact, schema = tables.sale(spark, sf_dir), tables.star(spark, sf_dir)
    usual = workloads.updating(fact)
    for name, rows in (("ins", usual.ins), ("dele", usual.dele)):
        rows.write.parquet(f"{tmp_path}/batch/{name}.parquet")
    batch = ChangeBatch(*(spark.read.parquet(f"{tmp_path}/batch/{n}.parquet") for n in ("ins", "dele")))
    graph = lattice.ViewGraph.build(FOUR, schema)
    reads = lambda df, part: any(part in f for f in df.inputFiles())
    found = planner.propagate_all(graph, batch, path=str(tmp_path))
    written = [p.name.rsplit("-", 5)[0] for p in (tmp_path / "deltas").iterdir()]
    assert len(written) == len(set(written)) and "supp_part_day" in written
    for name, delta in found.items():
        assert not reads(delta, "/batch/"), name
    direct = planner.propagate_all(graph, batch, reuse=False)
    assert all(reads(d, "/batch/") for d in direct.values())
    for name in found:
        assert same_rows(found[name], direct[name])
    old = planner.rematerialize(graph, workloads.plain(fact), path=str(tmp_path))
    edges = planner.repair_edges(graph, batch)
    assert {n: e and e.parent for n, e in edges.items()} == {"supp_part_day": None, "nation_day": None, "supp_brand": "supp_part_day", "region": None}
    assert not any(planner.repair_edges(graph, ChangeBatch(batch.ins, None)).values())
    base = planner.base_of(graph, old, edges["supp_brand"], fold.Base(workloads.plain(fact), schema))
    groups = old["supp_brand"].select("l_suppkey", "p_brand").limit(7)
    again = fold.repair(workloads.V3, groups, base)
    assert not reads(again, "lineitem") and again.count() == 7


def test_two_writers_cannot_publish_one_version(spark, tmp_path):
    store = ViewStore(spark, str(tmp_path))
    store.write_text("{}", "manifests", "1.json")
    with pytest.raises(FileExistsError):
        store.write_text("{}", "manifests", "1.json")


def test_edges_hold_for_views_and_deltas(spark, sf_dir):
    fact, schema = tables.sale(spark, sf_dir), tables.star(spark, sf_dir)
    batch = workloads.updating(fact)
    graph = lattice.ViewGraph.build(FOUR, schema)
    assert {(e.parent, e.child) for e in graph.direct()} == {("supp_part_day", "nation_day"), ("supp_part_day", "supp_brand"), ("nation_day", "region"), ("supp_brand", "region")}
    for e in graph.edges.values():
        p, c = graph.views[e.parent], graph.views[e.child]
        assert same_rows(lattice.roll(baselines.materialize(p, workloads.plain(fact), schema), e, p, c, schema), baselines.materialize(c, workloads.plain(fact), schema))
        assert same_rows(lattice.roll(deltas.derive_delta(p, batch, schema), e, p, c, schema, delta=True), deltas.derive_delta(c, batch, schema))
    assert lattice.derives(workloads.V3, workloads.V2, schema) is None
    assert len(lattice.product_edges(AXES)) == 46
    for d in schema.dims.values():
        d.validate()
    schema.validate_fk(fact)


def test_costs():
    for strategy, want in PUBLISHED.items():
        got = tuple_cost(strategy, EXAMPLE)
        assert (*got.values(), sum(got.values())) == want
    t = Timing()
    with t.phase("refresh"):
        pass
    assert t.window_s == t.refresh_s > 0
    assert views_in_window(10, [4, 3, 5]) == 2


def test_stream_of_changes(spark, sf_dir, tmp_path):
    schema = tables.star(spark, sf_dir)
    slices = workloads.slices(tables.sale(spark, sf_dir), 2)
    for i, b in enumerate(slices):
        rows = b.ins.withColumn("_op", F.lit("I")).unionByName(b.dele.withColumn("_op", F.lit("D")))
        rows.coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    source = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(f"{tmp_path}/in")
    feeds.delta_stream(source, workloads.V3, schema, f"{tmp_path}/out", f"{tmp_path}/check").awaitTermination()
    want = feeds.replayed(slices, workloads.V3, schema)
    written = spark.read.option("basePath", f"{tmp_path}/out").parquet(f"{tmp_path}/out").drop("batch")
    assert same_rows(feeds.pending(written, workloads.V3), want)


def test_windows_of_a_stream(spark, sf_dir, tmp_path):
    rows = tables.events(spark, sf_dir).withColumn("_op", F.lit("I")).withColumn("ts", F.col("ts").cast("timestamp"))
    rows.coalesce(1).write.parquet(f"{tmp_path}/in")
    source = spark.readStream.schema(rows.schema).parquet(f"{tmp_path}/in")
    query = feeds.windowed_delta(source, "ts", "1 day", ("event_type",), "cents").writeStream.format("memory").queryName("windows").outputMode("complete").trigger(availableNow=True).start()
    query.awaitTermination()
    assert spark.table("windows").agg(F.sum("d_n_rows")).first()[0] == rows.count()


def test_immediate_stream(spark, tmp_path):
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    spark.createDataFrame([("a", 5, "I"), ("a", 7, "I"), ("b", 1, "I"), ("a", 5, "D")], "key string, value long, _op string").coalesce(1).write.parquet(f"{tmp_path}/in")
    source = spark.readStream.schema("key string, value long, _op string").parquet(f"{tmp_path}/in")
    try:
        query = feeds.immediate_stream(source).writeStream.format("memory").queryName("groups").option("checkpointLocation", f"{tmp_path}/check").outputMode("update").trigger(availableNow=True).start()
        query.awaitTermination()
        assert sorted(map(tuple, spark.table("groups").collect())) == [("a", 1, 7, 7, 7), ("b", 1, 1, 1, 1)]
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")


def test_views_in_sql(spark, sf_dir):
    fact, schema = workloads.plain(tables.sale(spark, sf_dir)), tables.star(spark, sf_dir)
    text = "SELECT l_suppkey, p_brand, COUNT(*) AS cnt, MIN(ship_day) AS min_day, SUM(qty) AS sum_qty FROM sale JOIN item USING (l_partkey) WHERE qty >= 25 GROUP BY l_suppkey, p_brand"
    view = view_from_sql("v", text, schema, fact)
    assert same_rows(present(view, baselines.materialize(view, fact, schema)), spark.sql(text))
    monthly = view_from_sql("m", "SELECT date_trunc('month', ship_day) AS month, SUM(qty * cents) AS total FROM sale GROUP BY month", schema)
    assert monthly.derived == {"month": "date_trunc('month', ship_day)"} and monthly.measures == (Measure("sum", "qty * cents", "total"),)
    for bad in ("SELECT l_suppkey, MEDIAN(qty) AS m FROM sale GROUP BY l_suppkey", "SELECT l_suppkey, COUNT(DISTINCT qty) AS m FROM sale GROUP BY l_suppkey", "SELECT l_suppkey, SUM(qty) AS q FROM sale GROUP BY l_suppkey HAVING SUM(qty) > 3", "SELECT a, SUM(b) AS c FROM sale LEFT JOIN item USING (l_partkey) GROUP BY a", "SELECT l_suppkey, SUM(qty) AS q FROM sale JOIN item USING (p_brand) GROUP BY l_suppkey"):
        with pytest.raises(NotMaintainable):
            view_from_sql("bad", bad, schema)


def test_feeds_and_snapshots(spark):
    feed = spark.createDataFrame([("a", 1, "I"), ("b", 2, "D")], "g string, e long, _op string")
    batch = changes.split_feed(feed)
    assert batch.ins.collect()[0].g == "a" and batch.dele.collect()[0].g == "b"
    one, two = feed.select("g", "e"), feed.select("g", "e").filter("e = 1")
    got = changes.diff_snapshots(one, two)
    assert got.ins.isEmpty() and got.dele.count() == 1 and isinstance(got, ChangeBatch) and got.weakly_minimal


def test_planning_helpers(spark, sf_dir):
    fact, schema = tables.sale(spark, sf_dir), tables.star(spark, sf_dir)
    old = baselines.materialize(workloads.V1, workloads.plain(fact), schema)
    fresh, usual = (deltas.derive_delta(workloads.V1, b, schema) for b in (workloads.inserting(fact), workloads.updating(fact)))
    assert fold.disjoint(old, fresh, "ship_day") and not fold.disjoint(old, usual, "ship_day")
    assert fold.choose_mode(workloads.V1, workloads.inserting(fact))["mode"] == "append"
    assert fold.choose_mode(workloads.V3, workloads.inserting(fact)) == {"mode": "fold", "insert_only": True}
    assert deltas.delayed_dims(workloads.V3, schema) == ("item",)
    assert deltas.should_preaggregate(workloads.V3, ChangeBatch(workloads.plain(tables.sale_dense(spark, sf_dir))), schema) and not deltas.should_preaggregate(workloads.V3, workloads.updating(fact), schema)
    graph = lattice.ViewGraph.build(FOUR, schema)
    stats = planner.edge_stats(graph, {"supp_part_day": 100, "nation_day": 50, "supp_brand": 20, "region": 5})
    assert ("nation_day", "region", 50, 0, 5) in stats and ("supp_brand", "region", 20, 1, 5) in stats
    sizes = {"supp_part_day": 100, "nation_day": 50, "supp_brand": 20, "region": 5}
    assert planner.suggest_views(graph, sizes, 30, 1000) == ["region", "supp_brand"]
    chosen = planner.choose_parents(graph, sizes, 1000)
    assert {n: e and e.parent for n, e in chosen.items()} == {"supp_part_day": None, "nation_day": "supp_part_day", "supp_brand": "supp_part_day", "region": "supp_brand"}
    assert deltas.pruned(usual, workloads.V1).count() <= usual.count()
