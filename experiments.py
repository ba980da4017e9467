"""The timing experiments: python experiments.py [SF_DIR] prints tables in Markdown.

Both phases over the dense fact: the batch grows with a fixed fact, the fact grows with a fixed batch, for updating and
inserting batches; with and without the lattice, against recomputing and regrouping, in every fold mode. A time is that
of writing all four results to files, several at once where none waits for another; views, facts and the batch are in files.
"""

from __future__ import annotations

import statistics
import sys
import tempfile
import time

from tallykeep.operators import baselines, changes, fold
from tallykeep.plans import lattice, planner
from tallykeep.session import local_session
from tallykeep.sources import tables, workloads
from tallykeep.sources.workloads import V1, V2R, V3, V4

VIEWS = [V1, V2R, V3, V4]
REPEATS = 3


def seconds(do, repeats: int | None = None) -> float:
    def once() -> float:
        began = time.perf_counter()
        do()
        return time.perf_counter() - began

    return statistics.median(once() for _ in range(repeats or REPEATS))


class Run:
    def __init__(self, spark, sf_dir: str):
        self.spark, self.path, self.n = spark, tempfile.mkdtemp(prefix="experiments-"), 0
        self.schema = tables.star(spark, sf_dir)
        self.fact = self.saved(tables.sale_dense(spark, sf_dir))

    def saved(self, df):
        self.n += 1
        df.write.parquet(f"{self.path}/{self.n}")
        return self.spark.read.parquet(f"{self.path}/{self.n}")

    def measured(self, kind: str, k: int, m: int) -> dict[str, float]:
        fact = self.fact.filter(f"rep < {m}")
        made = workloads.updating(fact, k) if kind == "updating" else workloads.inserting(fact, k)
        batch = changes.ChangeBatch(self.saved(made.ins), None if made.dele is None else self.saved(made.dele), made.batch_id, made.weakly_minimal, made.new_keys)
        new = self.saved(workloads.after(fact, batch, k))
        graph = lattice.ViewGraph.build(VIEWS, self.schema)
        old = {n: self.saved(df) for n, df in planner.rematerialize(graph, workloads.plain(fact), path=f"{self.path}/kept").items()}
        deltas = {n: self.saved(df) for n, df in planner.propagate_all(graph, batch, path=f"{self.path}/kept").items()}
        base = fold.Base(new, self.schema)
        save, scratch = planner.saved(f"{self.path}/kept"), f"{self.path}/scratch"
        written = lambda make: seconds(lambda: planner.each_saved({v.name: make(v) for v in VIEWS}, save))
        folded = lambda v, **how: fold.apply_delta(v, old[v.name], deltas[v.name], base, **how)
        out = {
            "propagate, lattice": seconds(lambda: planner.propagate_all(graph, batch, save=save)),
            "propagate, no lattice": seconds(lambda: planner.propagate_all(graph, batch, reuse=False, save=save)),
            "refresh, general": written(folded),
        }
        if kind == "updating":
            out["refresh, deleted extreme"] = written(lambda v: folded(v, test="tight"))
            out["refresh, from finer views"] = seconds(lambda: planner.refresh_all(graph, old, deltas, batch, base, save, scratch))
        else:
            out["refresh, insert-only"] = written(lambda v: folded(v, insert_only=True))
            # what is written where groups are appended: the new rows alone
            out["refresh, appended where new"] = written(lambda v: fold.as_rows(v, deltas[v.name]) if "ship_day" in v.keys else folded(v, insert_only=True))
        out["recompute, lattice"] = seconds(lambda: planner.rematerialize(graph, new, save=save))
        out["recompute, direct"] = seconds(lambda: planner.rematerialize(graph, new, reuse=False, save=save))
        out["regroup touched"] = written(lambda v: baselines.regroup_touched(v, old[v.name], batch, new, self.schema))
        return out


def table(title: str, label: str, rows: list[tuple[object, dict[str, float]]]) -> str:
    names = list(rows[0][1])
    lines = [f"### {title}", "", f"| {label} | {' | '.join(names)} |", f"|{'---|' * (len(names) + 1)}"]
    return "\n".join(lines + [f"| {at} | {' | '.join(f'{took[n]:.2f}' for n in names)} |" for at, took in rows]) + "\n"


def main(sf_dir: str = "/root/testdata/sf0.01") -> None:
    run = Run(local_session(), sf_dir)
    run.measured("updating", 1, 1)  # warm-up
    for kind in ("updating", "inserting"):
        print(table(f"{kind} batches of growing size, fact fixed, seconds", "k", [(k, run.measured(kind, k, 10)) for k in (1, 4, 10)]), flush=True)
    for kind in ("updating", "inserting"):
        print(table(f"{kind} batches, fact growing, seconds", "replicas", [(m, run.measured(kind, 100 // m, m)) for m in (1, 4, 10)]), flush=True)


if __name__ == "__main__":
    main(*sys.argv[1:2])
