"""Keeping cells and runs up to date from a stream of observations.

OR is commutative, associative and idempotent: late and repeated reports merge
into the same bits, so at-least-once delivery is enough.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.bits import union_exprs
from ..operators.cells import cell_sketches, lifespans
from ..shared import cut, delete, filesystem, folder, new_path
from ..spec import SketchSpec


def observation_stream(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", **options) -> DataFrame:
    return spark.readStream.format(fmt).schema(schema).options(**options).load(path)


def rate_observations(spark: SparkSession, rows_per_second: int = 1000, regions: int = 100, objects: int = 10_000) -> DataFrame:
    """A load generator: ``ts, t, region_id, object_id, w``."""
    r = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    h = F.xxhash64("value")
    return r.select(F.col("timestamp").alias("ts"), F.floor(F.unix_seconds("timestamp") / 60).cast("int").alias("t"), F.pmod(h, F.lit(regions)).alias("region_id"), F.pmod(F.xxhash64(h), F.lit(objects)).alias("object_id"), F.lit(1).alias("w"))


class CellStore:
    """The current cells, in a folder for each step; a batch replaces those of its own steps by their union with the new ones.

    ``path`` holds numbered lists of the steps' folders. A batch writes its
    folders and then a new list, so a batch that fails and comes again finds the
    old state, and a store that is opened again goes on with the last list.
    Folders that the list before the last no longer names are deleted.
    """

    def __init__(self, spark: SparkSession, spec: SketchSpec, path: str | None = None) -> None:
        self.spark, self.spec = spark, spec
        self.path = (path or new_path(spark, "stream-cells")).rstrip("/")

    def lists(self) -> list[int]:
        """The numbers of the finished lists, in order."""
        fs, at = filesystem(self.spark, self.path)
        if not fs.exists(at):
            return []
        names = [f.getPath().getName() for f in fs.listStatus(at)]
        done = lambda n: fs.exists(filesystem(self.spark, f"{self.path}/{n}/_SUCCESS")[1])
        return sorted(int(n.removeprefix("list-")) for n in names if n.startswith("list-") and done(n))

    def folders(self, number: int | None = None) -> dict[int, str]:
        """The folder of each step; as many as there are steps."""
        known = self.lists()
        if not known:
            return {}
        rows = self.spark.read.schema("t int, folder string").parquet(f"{self.path}/list-{known[-1] if number is None else number}").collect()
        return {r.t: r.folder for r in rows}

    def read(self, folders: list[str]) -> DataFrame:
        words = ", ".join(f"{w} long" for w in self.spec.words)
        schema = f"region_id long, t int, {words}"
        return self.spark.read.schema(schema).parquet(*folders) if folders else self.spark.createDataFrame([], schema)

    def cells(self) -> DataFrame:
        return self.read(sorted(self.folders().values()))

    def merge_batch(self, obs: DataFrame, _epoch: int | None = None) -> None:
        new = cut(cell_sketches(obs, self.spec), "batch-cells")
        steps = sorted(r.t for r in new.select("t").distinct().collect())
        if not steps:
            return
        known = self.lists()
        now = self.folders()
        merged = self.read([now[t] for t in steps if t in now]).unionByName(new).groupBy("region_id", "t").agg(*union_exprs(self.spec))
        at = f"{self.path}/batch-{uuid.uuid4().hex}"
        merged.withColumn("step", F.col("t")).repartition("step").write.partitionBy("step").parquet(at)
        listed = [(t, f"{at}/step={t}" if t in set(steps) else now[t]) for t in sorted({*now, *steps})]
        number = known[-1] + 1 if known else 0
        self.spark.createDataFrame(listed, "t int, folder string").coalesce(1).write.mode("overwrite").parquet(f"{self.path}/list-{number}")
        for old in known[:-1]:
            for gone in set(self.folders(old).values()) - set(now.values()) - {f for _, f in listed}:
                delete(self.spark, gone)
            delete(self.spark, f"{self.path}/list-{old}")
        if (written := folder(new)) is not None:
            delete(self.spark, written)


def stream_cells(stream: DataFrame, spec: SketchSpec, to_observations: Callable[[DataFrame], DataFrame] = lambda d: d, path: str | None = None) -> DataFrame:
    """Runs the stream until its present input is read and returns the cells.

    With a ``path`` both the cells and the stream's offsets stay there, and a
    later run goes on from them.
    """
    store = CellStore(stream.sparkSession, spec, path)
    q = stream.writeStream.foreachBatch(lambda df, epoch: store.merge_batch(to_observations(df), epoch))
    q = q.option("checkpointLocation", f"{store.path}/offsets").trigger(availableNow=True).start()
    q.awaitTermination()
    return store.cells()


def windowed_cells(stream: DataFrame, spec: SketchSpec, step: str = "1 day", slide: str | None = None, late: str = "1 day", ts: str = "ts") -> DataFrame:
    """A streaming table ``region_id, window, words``: tumbling steps, or sliding ones as ORs of panes.

    ``ts`` is cast to TIMESTAMP: watermarks need it.
    """
    from ..functions.hashing import id_hash
    from ..operators.sketches import place

    h = id_hash(F.col("object_id"), spec.scheme)
    word, bit = place(h, spec)
    rows = stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late).filter("object_id IS NOT NULL AND region_id IS NOT NULL")
    rows = rows.select(ts, "region_id", word.alias("__word"), F.call_function("shiftleft", F.lit(1).cast("long"), bit.cast("int")).alias("__bit"))
    span = F.window(ts, step, slide) if slide else F.window(ts, step)
    zero = F.lit(0).cast("long")
    words = [F.bit_or(F.when(F.col("__word") == i, F.col("__bit")).otherwise(zero)).alias(w) for i, w in enumerate(spec.words)]
    return rows.groupBy("region_id", span.alias("window")).agg(*words)


def visits(stream: DataFrame, gap: str = "2 hours", late: str = "1 day", ts: str = "ts") -> DataFrame:
    """A streaming table of sessions: an object's stays in a region."""
    rows = stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    return rows.groupBy("region_id", "object_id", F.session_window(ts, gap).alias("stay")).agg(F.count(F.lit(1)).alias("reports"))


def distinct_reports(stream: DataFrame, late: str = "1 day", ts: str = "ts") -> DataFrame:
    """Reports without repeats that arrive within the watermark."""
    rows = stream.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, late)
    return rows.dropDuplicatesWithinWatermark(["region_id", "object_id", "t"])


def stream_lifespans(cells: DataFrame, spec: SketchSpec) -> DataFrame:
    """A streaming table of closed runs ``region_id, t_from, t_to, words`` from cells in order of time.

    State: the open run of each region. A cell whose words differ closes it; a
    gap closes it and yields a run of zeros. A region's last run stays open, and a
    cell of a step already passed changes nothing here: ``settled_lifespans``
    gives both from the stored cells.
    """
    words = spec.words
    shape = "region_id long, t_from int, t_to int, " + ", ".join(f"{w} long" for w in words)
    held = "t_from int, t_last int, " + ", ".join(f"{w} long" for w in words)

    def run(key, frames, state: GroupState):  # noqa: ANN001, ANN202
        rows = pd.concat(list(frames)).sort_values("t")
        now = list(state.get) if state.exists else None
        out = []
        for r in rows.itertuples(index=False):
            value = [int(getattr(r, w)) for w in words]
            if now is None:
                now = [int(r.t), int(r.t), *value]
                continue
            if r.t <= now[1]:
                continue
            if r.t > now[1] + 1 and any(now[2:]):
                out.append([key[0], now[0], now[1], *now[2:]])
                now = [now[1] + 1, int(r.t) - 1, *[0] * len(words)]
            if now[2:] != value:
                out.append([key[0], now[0], int(r.t) - 1, *now[2:]])
                now = [int(r.t), int(r.t), *value]
            now[1] = int(r.t)
        if now is not None:
            state.update(tuple(now))
        yield pd.DataFrame(out, columns=["region_id", "t_from", "t_to", *words])

    return cells.groupBy("region_id").applyInPandasWithState(run, shape, held, "append", GroupStateTimeout.NoTimeout)


def settled_lifespans(store: CellStore, t_min: int, t_max: int) -> DataFrame:
    """All runs of the stored cells, late ones and the last of each region included."""
    return lifespans(store.cells(), store.spec, t_min, t_max)
