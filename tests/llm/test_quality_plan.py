"""The compiled score of many rules: the same numbers, and a plan that stays small."""

import numpy as np
from pyspark.sql import functions as F

from stsketch.llm import quality


def many_rules(n):
    rng = np.random.default_rng(5)
    rules = []
    for _ in range(n):
        tests = tuple((int(k), bool(rng.integers(2)), float(rng.integers(-3, 4)) / 2) for k in rng.integers(0, len(quality.FEATURES), rng.integers(1, 4)))
        rules.append((tests, float(rng.normal() * 10.0 ** -rng.integers(0, 8))))
    return rules, -0.25


def nodes(expression):
    children = expression.children()
    return 1 + sum(nodes(children.apply(i)) for i in range(children.size()))


def test_score_of_many_rules(spark):
    rules, b = model = many_rules(400)
    x = np.random.default_rng(6).integers(-4, 5, (50, len(quality.FEATURES))) / 2  # many statistics lie on a bound
    df = spark.createDataFrame([(k, [float(v) for v in row]) for k, row in enumerate(x)], "k int, f array<double>").repartition(2)
    got = [r[0] for r in df.select("k", quality.compiled(model, F.col("f")).alias("s")).orderBy("k").select("s").collect()]
    z = np.full(len(x), b)
    for rule, w in rules:  # in the model's order
        z = z + np.where(quality.holds(rule, x), w, 0.0)
    assert np.allclose(got, 1 / (1 + np.exp(-z)), rtol=1e-14, atol=0)


def test_plan_does_not_grow_with_the_rules(spark):
    df = spark.createDataFrame([([0.0] * len(quality.FEATURES),)], "f array<double>").repartition(2)
    sizes = []
    for n in (20, 100):
        plan = df.filter(quality.compiled(many_rules(n), F.col("f")) >= 0.3)._jdf.queryExecution().optimizedPlan()
        while "Filter" not in plan.nodeName():
            plan = plan.children().apply(0)
        sizes.append(nodes(plan.expressions().apply(0)))
    assert sizes[0] == sizes[1] < 60
