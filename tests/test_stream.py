"""Streams give what batches give."""

import shutil

from pyspark.sql import functions as F

from stsketch.operators import cells as C
from stsketch.sources import carriers
from stsketch.spec import SketchSpec
from stsketch.streaming import stream

SPEC = SketchSpec(m=8)
EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


def test_files_in_any_order_and_twice(spark, sf001, tmp_path):
    e = carriers.table(spark, sf001, "events")
    src = tmp_path / "in"
    for k in (4, 0, 3, 1, 2):
        e.filter(F.pmod("event_id", F.lit(5)) == k).coalesce(1).write.mode("append").parquet(str(src))
    for f in list(src.glob("part-*"))[:1]:
        shutil.copy(f, src / "again.parquet")
    got = stream.stream_cells(stream.observation_stream(spark, str(src), EVENTS, maxFilesPerTrigger=1), SPEC, carriers.click_rows)
    want = C.cell_sketches(carriers.click(spark, sf001), SPEC)
    assert rows(got, "region_id", "t", *SPEC.words) == rows(want, "region_id", "t", *SPEC.words)


def test_a_store_goes_on_after_a_restart(spark, sf001, tmp_path):
    e = carriers.table(spark, sf001, "events")
    src, at = tmp_path / "in", str(tmp_path / "store")
    read = lambda: stream.stream_cells(stream.observation_stream(spark, str(src), EVENTS), SPEC, carriers.click_rows, at)
    e.filter("event_id % 3 = 0").coalesce(1).write.parquet(str(src))
    first = read().count()
    days = F.datediff("ts", F.lit("2024-01-01"))
    e.filter((F.col("event_id") % 3 != 0) & (days < 4)).coalesce(1).write.mode("append").parquet(str(src))
    store = stream.CellStore(spark, SPEC, at)
    before = store.folders()
    assert first == store.cells().count() and read().count() >= first
    after = store.folders()
    # steps without a new report stay where they are
    assert {t for t in after if after[t] != before.get(t)} <= {0, 1, 2, 3} and len(after) > 4
    e.filter((F.col("event_id") % 3 != 0) & (days >= 4)).coalesce(1).write.mode("append").parquet(str(src))
    got, want = read(), C.cell_sketches(carriers.click(spark, sf001), SPEC)
    assert rows(got, "region_id", "t", *SPEC.words) == rows(want, "region_id", "t", *SPEC.words)
    runs = stream.settled_lifespans(store, 0, 29)
    assert rows(runs, "region_id", "t_from", "t_to") == rows(C.lifespans(want, SPEC, 0, 29), "region_id", "t_from", "t_to")
    assert len(store.lists()) <= 2


def run(df, tmp_path, mode):
    q = df.writeStream.outputMode(mode).format("memory").queryName("out").option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table("out")


def source(spark, sf001, tmp_path):
    obs = carriers.click_rows(carriers.table(spark, sf001, "events").orderBy("ts"))
    e = carriers.table(spark, sf001, "events")
    carriers.click_rows(e).withColumn("ts", F.lit("2024-01-01").cast("timestamp_ntz") + F.make_dt_interval(F.col("t"))).coalesce(1).write.parquet(str(tmp_path / "o"))
    return obs, spark.readStream.schema("t int, region_id long, object_id long, w int, ts timestamp_ntz").parquet(str(tmp_path / "o"))


def test_tumbling_windows(spark, sf001, tmp_path):
    obs, s = source(spark, sf001, tmp_path)
    got = run(stream.windowed_cells(s, SPEC), tmp_path, "complete")
    got = got.withColumn("t", F.datediff(F.col("window.start"), F.lit("2024-01-01").cast("date")))
    assert rows(got, "region_id", "t", *SPEC.words) == rows(C.cell_sketches(obs, SPEC), "region_id", "t", *SPEC.words)


def test_sliding_windows(spark, sf001, tmp_path):
    obs, s = source(spark, sf001, tmp_path)
    got = run(stream.windowed_cells(s, SPEC, "3 days", "1 day"), tmp_path, "complete")
    one = got.filter(F.col("window.start") == F.lit("2024-01-05").cast("timestamp"))
    want = C.cell_sketches(obs.filter("t BETWEEN 4 AND 6"), SPEC).groupBy("region_id").agg(*[F.bit_or(w).alias(w) for w in SPEC.words])
    assert rows(one, "region_id", *SPEC.words) == rows(want, "region_id", *SPEC.words)


def test_visits_and_repeats(spark, sf001, tmp_path):
    obs, s = source(spark, sf001, tmp_path)
    got = run(stream.visits(s, "26 hours"), tmp_path, "complete")
    assert got.agg(F.sum("reports")).first()[0] == obs.count()
    got = run(stream.distinct_reports(s), tmp_path / "b", "append")
    assert rows(got, "region_id", "object_id", "t") == rows(obs.select("region_id", "object_id", "t").distinct(), "region_id", "object_id", "t")


def test_open_runs(spark, sf001, tmp_path):
    cells = C.cell_sketches(carriers.click(spark, sf001), SPEC)
    cells.coalesce(1).write.parquet(str(tmp_path / "o"))
    s = spark.readStream.schema(cells.schema).parquet(str(tmp_path / "o"))
    got = run(stream.stream_lifespans(s, SPEC), tmp_path, "append")
    want = C.lifespans(cells, SPEC, 0, 29)
    # closed runs are all runs but the open last, and but the zeros before a region's first report
    firsts = cells.groupBy("region_id").agg(F.min("t").alias("f"), F.max("t").alias("l"))
    want = want.join(firsts, "region_id").filter("t_from >= f AND t_to < l")
    assert rows(got, "region_id", "t_from", "t_to", *SPEC.words) == rows(want, "region_id", "t_from", "t_to", *SPEC.words)


def test_rate_source(spark):
    assert stream.rate_observations(spark).isStreaming
