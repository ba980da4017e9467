"""The change feed as a stream: phase 1 for each micro-batch, views folded when asked for."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from tallykeep.functions.augment import stored
from tallykeep.operators.changes import split_feed
from tallykeep.operators.delta import derive_delta, merges
from tallykeep.spec import AggView, ChangeBatch, StarSchema


def delta_stream(feed: DataFrame, view: AggView, schema: StarSchema, path: str, checkpoint: str, op: str = "_op") -> StreamingQuery:
    """Writes each micro-batch's net delta under path/batch=<id>. A batch that is run again replaces its own delta."""

    def propagate(rows: DataFrame, batch_id: int) -> None:
        derive_delta(view, split_feed(rows, op, str(batch_id)), schema).write.mode("overwrite").parquet(f"{path}/batch={batch_id}")

    return feed.writeStream.foreachBatch(propagate).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def pending(deltas: DataFrame, view: AggView) -> DataFrame:
    """One delta of all those collected."""
    return deltas.groupBy(*view.keys).agg(*merges(stored(view), "d_", "d_"))


def windowed_delta(feed: DataFrame, time: str, width: str, keys: tuple[str, ...], value: str, late: str = "1 day", op: str = "_op", slide: str | None = None) -> DataFrame:
    """Net changes by window of event time, for append output: a window comes out once it is older than the watermark, when it can only be new."""
    sign = F.when(F.col(op) == "D", -1).otherwise(1)
    return feed.withWatermark(time, late).groupBy(F.window(time, width, slide), *keys).agg(F.sum(sign).alias("d_n_rows"), F.sum(sign * F.col(value)).alias(f"d_sum_{value}"))


def session_delta(feed: DataFrame, time: str, gap: str, keys: tuple[str, ...], late: str = "1 day") -> DataFrame:
    return feed.withWatermark(time, late).groupBy(F.session_window(time, gap), *keys).agg(F.count(F.lit(1)).alias("d_n_rows"))


class GroupState(StatefulProcessor):
    """Immediate maintenance of COUNT, SUM, MIN and MAX by group: values with their numbers are kept, so that no base is needed."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.values = handle.getMapState("values", "v long", "n long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timer_values) -> Iterator[pd.DataFrame]:
        for part in rows:
            for v, n in part.assign(n=part["op"].map({"I": 1, "D": -1})).groupby("value")["n"].sum().items():
                at = (int(v),)
                now = int(n) + (self.values.getValue(at)[0] if self.values.containsKey(at) else 0)
                if now:
                    self.values.updateValue(at, (now,))
                elif self.values.containsKey(at):
                    self.values.removeKey(at)
        held = [(k[0], n[0]) for k, n in self.values.iterator()]
        count = sum(n for _, n in held)
        yield pd.DataFrame({"key": [key[0]], "cnt": [count], "total": [sum(v * n for v, n in held)], "least": [min((v for v, _ in held), default=None)], "most": [max((v for v, _ in held), default=None)]})

    def close(self) -> None:
        pass


def immediate_stream(feed: DataFrame) -> DataFrame:
    """feed(key string, value long, _op) to (key, cnt, total, least, most) of each group that a micro-batch touches."""
    return feed.select("key", "value", F.col("_op").alias("op")).groupBy("key").transformWithStateInPandas(GroupState(), "key string, cnt long, total long, least long, most long", "Update", "None")


def replayed(batches: list[ChangeBatch], view: AggView, schema: StarSchema) -> DataFrame:
    """What delta_stream and pending give for these batches, without a stream."""
    out = None
    for b in batches:
        d = derive_delta(view, b, schema)
        out = d if out is None else out.unionByName(d)
    return pending(out, view)
