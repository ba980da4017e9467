"""Versioned storage of views: hash buckets of parquet files and a manifest for each version.

A version is a manifest file that lists, for each view, its directories: a directory of files partitioned by bucket,
and directories of files that were added without touching others, which are merged when they become many. Writing
never changes files that a manifest lists. A manifest is created only where none of its number is, without a rename,
and counts once its last line is there, so readers see one version of all views, and a failed refresh none.
Files are handled by Spark and Hadoop's file system, so any store that Spark reads will do.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tallykeep.operators.fold import fold
from tallykeep.spec import AggView, ChangeBatch

BUCKET = "_bucket"
#: Directories of added files that a view may have before they are merged.
MOST_ADDED = 16
#: The last line of a whole manifest.
END = "\n"


class ViewStore:
    def __init__(self, spark: SparkSession, root: str, buckets: int = 8):
        self.spark, self.root, self.buckets = spark, root.rstrip("/"), buckets
        self.fs = spark._jvm.org.apache.hadoop.fs.Path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())

    def path(self, *names: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path("/".join([self.root, *names]))

    def versions(self) -> list[int]:
        at = self.path("manifests")
        if not self.fs.exists(at):
            return []
        return sorted(int(s.getPath().getName().removesuffix(".json")) for s in self.fs.listStatus(at) if s.getPath().getName().endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        """The newest that is whole by default."""
        for v in reversed(self.versions()) if version is None else [version]:
            source = self.fs.open(self.path("manifests", f"{v}.json"))
            try:
                text = bytes(self.spark._jvm.org.apache.commons.io.IOUtils.toByteArray(source)).decode()
            finally:
                source.close()
            if text.endswith(END):
                return json.loads(text.removesuffix(END))
        if version is not None:
            raise ValueError(f"version {version} isn't whole")
        return {"version": 0, "views": {}, "batches": []}

    def write_text(self, text: str, *names: str) -> None:
        """FileExistsError if the file is there already."""
        target = self.path(*names)
        self.fs.mkdirs(target.getParent())
        try:
            out = self.fs.create(target, False)
        except Exception as e:
            raise FileExistsError(str(target)) from e
        out.write(bytearray((text + END).encode()))
        out.close()

    def bucket_of(self, keys: tuple[str, ...]) -> F.Column:
        return F.pmod(F.xxhash64(*keys) if keys else F.lit(0).cast("long"), F.lit(self.buckets)).cast("int")

    def read(self, view: str, version: int | None = None, buckets: list[int] | None = None) -> DataFrame:
        return self.rows_of(self.manifest(version)["views"][view], buckets)

    def rows_of(self, about: dict, buckets: list[int] | None = None) -> DataFrame:
        """The rows of a view as a manifest describes it."""
        schema = T.StructType.fromJson(about["schema"])
        wide = T.StructType([*schema.fields, T.StructField(BUCKET, T.IntegerType())])
        out = None
        for directory in about["directories"]:
            kept = directory["buckets"] if buckets is None else sorted(set(directory["buckets"]) & set(buckets))
            if not kept:
                continue
            rows = self.spark.read.schema(wide).parquet(f"{self.root}/{directory['path']}")
            # runs of buckets: a condition for each run and not for each bucket
            runs, condition = [], F.lit(False)
            for b in kept:
                if runs and runs[-1][1] == b - 1:
                    runs[-1][1] = b
                else:
                    runs.append([b, b])
            for low, high in runs:
                condition = condition | F.col(BUCKET).between(low, high)
            rows = rows.filter(condition).drop(BUCKET)
            out = rows if out is None else out.unionByName(rows)
        return out if out is not None else self.spark.createDataFrame([], schema)

    def write(self, view: str, rows: DataFrame, keys: tuple[str, ...]) -> dict:
        path = f"views/{view}/{uuid.uuid4().hex}"
        rows.withColumn(BUCKET, self.bucket_of(keys)).repartition(self.buckets, BUCKET).sortWithinPartitions(BUCKET, *keys).write.partitionBy(BUCKET).parquet(f"{self.root}/{path}")
        found = [s.getPath().getName() for s in self.fs.listStatus(self.path(*path.split("/")))]
        return {"path": path, "buckets": sorted(int(n.split("=")[1]) for n in found if n.startswith(BUCKET))}

    def whole(self, view: str, rows: DataFrame, keys: tuple[str, ...]) -> dict:
        """Writes all rows of a view; what a manifest says of it."""
        return {"schema": rows.schema.jsonValue(), "directories": [self.write(view, rows, keys)]}

    def added(self, view: str, rows: DataFrame, keys: tuple[str, ...], manifest: dict | None = None) -> dict:
        """Writes rows of groups that the view doesn't have. Directories that were added before are merged when there are over MOST_ADDED."""
        about = (manifest or self.manifest())["views"][view]
        made = {"schema": about["schema"], "directories": [*about["directories"], self.write(view, rows, keys)]}
        return self.merged(view, made, keys) if len(made["directories"]) > MOST_ADDED + 1 else made

    def merged(self, view: str, about: dict, keys: tuple[str, ...]) -> dict:
        """All directories but the first, the largest as a rule, written as one."""
        rest = self.rows_of({**about, "directories": about["directories"][1:]})
        return {**about, "directories": [about["directories"][0], self.write(view, rest, keys)]}

    def publish(self, views: dict[str, tuple[DataFrame, tuple[str, ...]] | dict], batch_ids: str | list[str], added: dict[str, tuple[DataFrame, tuple[str, ...]]] | None = None) -> int:
        """One new version of all these views; batches that are there already change nothing.

        views: rows and keys of a whole view, or what whole(), added() or fold_touched() gives. added: rows of groups that the view doesn't have.
        """
        ids = [batch_ids] if isinstance(batch_ids, str) else list(batch_ids)
        old = self.manifest()
        if set(ids) <= set(old["batches"]):
            return old["version"]
        if set(ids) & set(old["batches"]):
            raise ValueError(f"some of {ids} are folded already, others aren't")
        new = dict(old["views"])
        for name, what in views.items():
            new[name] = what if isinstance(what, dict) else self.whole(name, *what)
        for name, (rows, keys) in (added or {}).items():
            new[name] = self.added(name, rows, keys, old)
        version = max([0, *self.versions()]) + 1
        self.write_text(json.dumps({"version": version, "views": new, "batches": [*old["batches"], *ids]}), "manifests", f"{version}.json")
        return version

    def clear_scratch(self) -> None:
        self.fs.delete(self.path("scratch"), True)

    def save_delta(self, view: str, batch_id: str, delta: DataFrame) -> DataFrame:
        """The delta, written; written again for the same batch it replaces the first."""
        path = f"{self.root}/deltas/{view}/batch={batch_id}"
        delta.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(delta.schema).parquet(path)

    def fold_touched(self, view: AggView, delta: DataFrame, batch: ChangeBatch, base, manifest: dict | None = None) -> dict:
        """The view after the batch, for publish: only buckets that the delta touches are read and written.

        Numbers of buckets, at most self.buckets, are all that comes to the driver.
        """
        about = (manifest or self.manifest())["views"][view.name]
        touched = sorted(r[0] for r in delta.select(self.bucket_of(view.keys).alias("b")).distinct().collect())
        rows = fold(view, self.rows_of(about, touched), delta, batch, base, f"{self.root}/scratch")
        made = self.write(view.name, rows, view.keys)
        left = [{"path": d["path"], "buckets": [b for b in d["buckets"] if b not in touched]} for d in about["directories"]]
        return {"schema": about["schema"], "directories": [*[d for d in left if d["buckets"]], made]}

    def vacuum(self, keep: int = 2) -> int:
        """Deletes old manifests but the newest, and directories of views that none of those left lists; returns how many of these."""
        versions = [v for v in self.versions() if v <= self.manifest()["version"]]
        for v in versions[:-keep]:
            self.fs.delete(self.path("manifests", f"{v}.json"), False)
        listed = {d["path"] for v in versions[-keep:] for x in self.manifest(v)["views"].values() for d in x["directories"]}
        gone = 0
        if self.fs.exists(self.path("views")):
            for view in self.fs.listStatus(self.path("views")):
                for s in self.fs.listStatus(view.getPath()):
                    if f"views/{view.getPath().getName()}/{s.getPath().getName()}" not in listed:
                        self.fs.delete(s.getPath(), True)
                        gone += 1
        return gone
