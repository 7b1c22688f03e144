"""Worked values, computed apart from any engine code."""

import math

import pytest
from pyspark.sql import functions as F

from tessella.functions.numerics import t_two_sided, welch
from tessella.operators.exchange import confidence, majority_right
from tessella.plans.entity_queries import published_quality


@pytest.mark.parametrize(
    ("ratings", "answers", "want"),
    [([0.9], [True], 0.9), ([0.9, 0.6, 0.6], [True, False, False], 0.8), ([0.7, 0.7], [True, True], 0.844828), ([0.7, 0.7], [True, False], 0.5), ([0.9, 0.8, 0.55], [True, True, False], 0.967164), ([0.6] * 5, [True, True, True, False, False], 0.6)],
)
def test_posterior_of_votes(spark, ratings, answers, want):
    r = spark.createDataFrame([(1, a, p) for a, p in zip(answers, ratings, strict=True)], "task_id int, answer boolean, rating double")
    assert confidence(r).first()["confidence"] == pytest.approx(want, abs=1e-6)


@pytest.mark.parametrize(("t", "nu", "want"), [(2.0, 1.0, 0.2951672), (100.0, 1.0, 0.006366), (2.776445, 4.0, 0.05), (0.0, 5.0, 1.0)])
def test_student_tail(spark, t, nu, want):
    got = spark.range(1).select(t_two_sided(F.lit(t), F.lit(nu)).alias("p")).first()["p"]
    assert got == pytest.approx(want, abs=1e-6)


def test_welch_by_hand(spark):
    t, nu = welch(*(F.lit(float(x)) for x in (10, 4, 10, 8, 9, 20)))
    r = spark.range(1).select(t.alias("t"), nu.alias("nu")).first()
    assert r["t"] == pytest.approx(2 / math.sqrt(0.85))
    assert r["nu"] == pytest.approx(0.85**2 / (0.4**2 / 9 + 0.45**2 / 19))


def test_published_arithmetic(spark):
    r = published_quality(spark).first()
    assert int(r["true_incumbent"]) == 7444
    assert round(r["total"]) == 182453
    assert (round(r["precision_incumbent"], 2), round(r["recall_ours"], 3), round(r["recall_incumbent"], 2)) == (0.97, 0.989, 0.04)
    assert r["precision_ours"] == 1


def test_majority_forecast(spark):
    r = spark.range(1).select(majority_right(F.lit(0.7), 3).alias("a"), majority_right(F.lit(0.7), 1).alias("b")).first()
    assert r["a"] == pytest.approx(0.784)
    assert r["b"] == pytest.approx(0.7)
