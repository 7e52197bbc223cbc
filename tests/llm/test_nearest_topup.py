"""A query whose first leaves hold too few vectors goes on to further leaves."""

import numpy as np
from pyspark.sql import functions as F

from stsketch.llm import ann


def test_small_leaves_still_give_k(spark):
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(60, 6)) * 10
    rows = [(i, (centres[i % 60] + rng.normal(size=6) * 0.01).tolist()) for i in range(300)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    out = ann.search(df, F.col("vec_id") % 10 == 0, k=20, recall=0.05, leaf_rows=4)
    assert {r["count"] for r in out.groupBy("query_id").count().collect()} == {20} and out.select("query_id").distinct().count() == 30
