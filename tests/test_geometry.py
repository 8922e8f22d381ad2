"""Cone and box bounds against brute force over completions."""

from __future__ import annotations

import itertools
import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from ctxrank.functions import cone


def best_cosine(v, tau, q, steps=13):
    """The greatest cosine over a grid of completions."""
    free = [h for h, x in enumerate(v) if math.isnan(x)]
    best = 0.0
    for combo in itertools.product(*[np.linspace(0, tau[h], steps) for h in free]):
        x = np.array(v, dtype=float)
        x[free] = combo
        n = np.linalg.norm(x)
        best = max(best, float(x @ q / n) if n else 0.0)
    return best


def cases(n, c, seed):
    rng = np.random.default_rng(seed)
    for _ in range(n):
        q = rng.random(c) + 1e-3
        q /= np.linalg.norm(q)
        v = rng.random(c) * 0.8
        tau = rng.random(c) * 0.6
        v[rng.random(c) < 0.5] = np.nan
        yield v, tau, q


@pytest.mark.parametrize("c", [2, 3, 4])
def test_box_bound_is_never_below_a_completion_and_is_reached(c):
    for v, tau, q in cases(60, c, c):
        got = cone.box_bound(v, tau, q)[0]
        brute = best_cosine(v, tau, q)
        assert got >= brute - 1e-9
        if not np.isnan(v).all():
            assert got <= brute + 0.06  # the grid is coarse


def test_far_radius_drops_only_what_cannot_reach_the_floor(spark):
    rows, expected = [], []
    rng = np.random.default_rng(3)
    for v, tau, q in cases(300, 3, 5):
        s = cone.significant(list(q))
        if np.isnan(v[s]):
            continue
        floor = float(0.7 + 0.3 * rng.random())
        rows.append((len(rows), [None if np.isnan(x) else float(x) for x in v], tau.tolist(), float(v[s]), q.tolist(), float(q[s]), floor))
        expected.append(cone.box_bound(v, tau, q)[0])
    df = spark.createDataFrame(rows, "i int, v array<double>, tau array<double>, w double, q array<double>, qs double, floor double")
    out = df.select("i", "floor", cone.droppable(F.col("v"), F.col("tau"), F.col("w"), F.col("q"), F.col("qs"), F.col("floor")).alias("drop"), cone.corner(F.col("v"), F.col("tau"), F.col("q")).alias("sure"),
                    cone.promotable(F.col("v"), F.col("tau"), F.col("w"), F.col("q"), F.col("qs"), F.col("floor")).alias("inside")).collect()
    assert any(r.drop for r in out)
    for r in out:
        v, tau, q = (np.array([np.nan if x is None else x for x in rows[r.i][k]]) for k in (1, 2, 4))
        if r.drop:
            assert expected[r.i] < r.floor
        for end in itertools.product(*[(0.0, t) if np.isnan(x) else (x,) for x, t in zip(v, tau, strict=True)]):
            x = np.array(end)
            if np.linalg.norm(x):
                score = float(x @ q / np.linalg.norm(x))
                assert score >= r.sure - 1e-9
                assert not r.inside or score >= r.floor - 1e-9


def test_open_cone_and_zero_floor_never_drop(spark):
    df = spark.createDataFrame([([0.1, None], 0.1, 0.0), ([0.1, None], 0.1, 0.2)], "v array<double>, w double, floor double")
    q = F.array(F.lit(0.6), F.lit(0.8))
    out = df.select(cone.droppable(F.col("v"), F.array(F.lit(0.9), F.lit(0.9)), F.col("w"), q, F.lit(0.6), F.col("floor")).alias("d")).collect()
    assert not any(r.d for r in out)


def test_two_concepts_three_rules_agree():
    for q in ((0.8, 0.6), (0.9, math.sqrt(0.19))):
        for known in np.linspace(0.02, 1, 25):
            for tau1 in np.linspace(0.02, 1, 25):
                for floor in (0.85, 0.95, 0.99):
                    by_kappa = known > cone.kappa(tau1, q, floor) + 1e-6
                    by_distance = cone.droppable_2d(known, tau1, q, floor)
                    by_box = cone.box_bound(np.array([np.nan, known]), np.array([tau1, 1.0]), np.array(q))[0] < floor - 1e-6
                    if abs(known - cone.kappa(tau1, q, floor)) > 1e-3:
                        assert by_kappa == by_box == by_distance


def test_significant_takes_lowest_index_on_ties():
    assert cone.significant([0.5, 0.7, 0.7]) == 1
    assert cone.significant([0.5, 0.7, 0.6], "second") == 2
