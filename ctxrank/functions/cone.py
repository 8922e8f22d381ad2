"""Geometry of the cone bound as Column expressions.

A document's concept vector is partly known: ``v`` holds doubles, null where unknown, and ``tau`` the largest value
that an unknown coordinate can still have. The plane in which the coordinate ``sig`` equals the document's value w cuts
the cone of vectors whose cosine with the query reaches the floor; its far and near radius around the point where the
query's ray meets the plane decide whether every, or no, completion of the document lies inside.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

EPS = 1e-9


def significant(qhat: list[float], choice: str | int = "max") -> int:
    """The concept whose plane is used: the query's largest, lowest index on ties; others for comparison."""
    if isinstance(choice, int):
        return choice
    order = sorted(range(len(qhat)), key=lambda h: (-qhat[h], h))
    return order[0] if choice == "max" or len(order) == 1 else order[1]


def project_point(w: Column, qhat: Column, q_sig: Column) -> Column:
    """Where the query's ray meets the plane in which the significant coordinate is w."""
    return F.transform(qhat, lambda q: w * q / q_sig)


def closest(v: Column, tau: Column, p: Column) -> Column:
    """The completion nearest to p: known values stay, unknown ones are p cut to [0, tau]."""
    boxed = F.zip_with(tau, p, lambda t, x: F.greatest(F.lit(0.0), F.least(t, x)))
    return F.zip_with(v, boxed, lambda known, b: F.coalesce(known, b))


def furthest(v: Column, tau: Column, p: Column) -> Column:
    """The completion furthest from p: unknown values at whichever end of [0, tau] is further away."""
    ends = F.zip_with(tau, p, lambda t, x: F.when(F.abs(t - x) > F.abs(x), t).otherwise(F.lit(0.0)))
    return F.zip_with(v, ends, lambda known, e: F.coalesce(known, e))


def gap(a: Column, b: Column) -> Column:
    """Euclidean distance of two arrays."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def r_far(w: Column, q_sig: Column, floor: Column) -> Column:
    """Distance from the projected query to the far end of the cut; infinite when the cut is open."""
    delta, theta = F.acos(F.least(q_sig, F.lit(1.0))), F.acos(F.least(floor, F.lit(1.0)))
    return F.when(delta + theta < math.pi / 2 - EPS, w / q_sig * F.sin(theta) / F.cos(delta + theta)).otherwise(F.lit(float("inf")))


def r_near(w: Column, q_sig: Column, floor: Column, near: str = "safe") -> Column:
    """Radius of a ball inside the cut. ``printed`` takes the near vertex always, which is too large when the query's
    angle to the axis exceeds the cone's; ``safe`` takes the true minimum over directions there."""
    delta, theta = F.acos(F.least(q_sig, F.lit(1.0))), F.acos(F.least(floor, F.lit(1.0)))
    length = w / q_sig
    vertex = length * F.sin(theta) / F.abs(F.cos(theta - delta))
    return vertex if near == "printed" else F.when(delta > theta, length * F.sin(theta)).otherwise(vertex)


def droppable(v: Column, tau: Column, w: Column, qhat: Column, q_sig: Column, floor: Column) -> Column:
    """Whether no completion reaches the floor, by the far radius; never while the floor is 0 or the cut is open."""
    p = project_point(w, qhat, q_sig)
    far = r_far(w, q_sig, floor)
    return (floor > 0) & (far < float("inf")) & (gap(closest(v, tau, p), p) > far + EPS)


def promotable(v: Column, tau: Column, w: Column, qhat: Column, q_sig: Column, floor: Column, near: str = "safe") -> Column:
    """Whether every completion lies inside the cone; exact scoring follows, so a wrong promotion does no harm."""
    p = project_point(w, qhat, q_sig)
    return (floor > 0) & (w > 0) & (gap(furthest(v, tau, p), p) < r_near(w, q_sig, floor, near) - EPS)


def corner(v: Column, tau: Column, qhat: Column) -> Column:
    """A score that the document certainly has: known dot product over the norm with all unknown values at tau."""
    known = F.aggregate(F.zip_with(v, qhat, lambda x, q: F.coalesce(x, F.lit(0.0)) * q), F.lit(0.0), lambda s, x: s + x)
    most = F.aggregate(F.zip_with(v, tau, lambda x, t: F.coalesce(x, t)), F.lit(0.0), lambda s, x: s + x * x)
    return F.when(most > 0, known / F.sqrt(most)).otherwise(F.lit(0.0))


def kappa(tau1: float, qhat: tuple[float, float], floor: float) -> float:
    """Two concepts, the first unknown in [0, tau1]: known second values above this lie outside the cone.

    The cone's upper edge is the query's direction turned by acos(floor) towards the second axis.
    """
    edge = math.atan2(qhat[1], qhat[0]) + math.acos(min(1.0, floor))
    return math.inf if edge >= math.pi / 2 - EPS else tau1 * math.tan(edge)


def droppable_2d(known: float, tau1: float, qhat: tuple[float, float], floor: float) -> bool:
    """The distance form of the two-concept rule, on the line where the second coordinate is ``known``: the completion
    nearest to the query's ray is further from it than the cone's edge on the same side."""
    edge = math.atan2(qhat[1], qhat[0]) + math.acos(min(1.0, floor))
    if edge >= math.pi / 2 - EPS:
        return False
    crossing = known / math.tan(edge)
    if qhat[1] <= 0:  # the ray never meets the line
        return tau1 < crossing - EPS
    ray = known * qhat[0] / qhat[1]
    return tau1 < ray and ray - tau1 > ray - crossing + EPS


def kappa_column(tau1: Column, q0: Column, q1: Column, floor: Column) -> Column:
    """``kappa`` as an expression; null where nothing can be dropped."""
    edge = F.atan2(q1, q0) + F.acos(F.least(F.lit(1.0), floor))
    return F.when(edge < math.pi / 2 - EPS, tau1 * F.tan(edge))


def droppable_2d_column(known: Column, tau1: Column, q0: Column, q1: Column, floor: Column) -> Column:
    """``droppable_2d`` as an expression."""
    edge = F.atan2(q1, q0) + F.acos(F.least(F.lit(1.0), floor))
    crossing = known / F.tan(edge)
    ray = F.when(q1 > 0, known * q0 / F.nullif(q1, F.lit(0.0)))
    return (edge < math.pi / 2 - EPS) & F.when(ray.isNull(), tau1 < crossing - EPS).otherwise((tau1 < ray) & (ray - tau1 > ray - crossing + EPS))


def box_bound(v: np.ndarray, tau: np.ndarray, qhat: np.ndarray) -> np.ndarray:
    """The greatest cosine of any completion, exactly. v: rows with NaN where unknown; tau, qhat: one row or as many.

    The best completion follows the query's direction up to a common factor and is cut at tau. Coordinates are cut in
    the order of tau / qhat, so the factor is tried for every number of cut coordinates and the best feasible kept.
    """
    v = np.atleast_2d(v)
    tau, qhat = np.broadcast_to(tau, v.shape), np.broadcast_to(qhat, v.shape)
    unknown = np.isnan(v)
    known = np.where(unknown, 0.0, v)
    dot0, sq0 = (known * qhat).sum(1), (known**2).sum(1)
    top, q = np.where(unknown, tau, 0.0), np.where(unknown, qhat, 0.0)
    with np.errstate(divide="ignore", invalid="ignore"):
        breaks = np.where(q > 0, top / q, np.inf)
    order = np.argsort(breaks, axis=1)
    top_s, q_s = np.take_along_axis(top, order, 1), np.take_along_axis(q, order, 1)
    zero = np.zeros((len(v), 1))
    cut_dot = np.hstack([zero, np.cumsum(top_s * q_s, axis=1)])
    cut_sq = np.hstack([zero, np.cumsum(np.where(q_s > 0, top_s, 0.0) ** 2, axis=1)])
    best = np.zeros(len(v))
    for j in range(v.shape[1] + 1):
        below = dot0 + cut_dot[:, j]
        with np.errstate(divide="ignore", invalid="ignore"):
            factor = np.where(below > 0, (sq0 + cut_sq[:, j]) / below, 0.0)
        x = np.minimum(factor[:, None] * q, top)
        dot_x, sq_x = dot0 + (x * q).sum(1), sq0 + (x**2).sum(1)
        with np.errstate(divide="ignore", invalid="ignore"):
            best = np.maximum(best, np.where(sq_x > 0, dot_x / np.sqrt(sq_x), 0.0))
    reach = np.sqrt((np.where(top > 0, q, 0.0) ** 2).sum(1))
    return np.minimum(np.where(sq0 > 0, best, reach), 1.0)


def _box_series(v: pd.Series, tau: pd.Series, qhat: pd.Series) -> pd.Series:
    if not len(v):
        return pd.Series([], dtype=float)
    return pd.Series(box_bound(np.array([np.array(x, dtype=np.float64) for x in v]), np.stack(tau.to_numpy()), np.stack(qhat.to_numpy())))


def box_bound_udf(v: Column, tau: Column, qhat: Column) -> Column:
    """``box_bound`` over Arrow batches; null coordinates are unknown. Made when used: workers import this module too."""
    return F.pandas_udf(_box_series, "double")(v, tau, qhat)
