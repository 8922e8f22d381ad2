"""Scores of concept vectors with what pruning asks of them (V8): a value, a score that a vector of an interval certainly
has, and the greatest score of an interval. Also the radii of the cone test on arrays.

Scores are fractions of a function that is linear in the vector and one that grows with its square, and none is monotone
in the coordinates. The greatest value of such a fraction over a box is where linear part less value times square part
can just reach 0: for a trial value the best vector follows the query's direction and is cut at the box, and the trial
value is halved in on.
"""

from __future__ import annotations

import numpy as np

from .cone import EPS

STEPS = 60


def far_radius(w: np.ndarray, q_sig: float, floor: float) -> np.ndarray:
    """``cone.r_far`` on arrays."""
    delta, theta = np.arccos(min(q_sig, 1.0)), np.arccos(min(floor, 1.0))
    return w / q_sig * np.sin(theta) / np.cos(delta + theta) if delta + theta < np.pi / 2 - EPS else np.full(len(w), np.inf)


def near_radius(w: np.ndarray, q_sig: float, floor: float, near: str) -> np.ndarray:
    """``cone.r_near`` on arrays."""
    delta, theta = np.arccos(min(q_sig, 1.0)), np.arccos(min(floor, 1.0))
    if near == "printed" or delta <= theta:
        return w / q_sig * np.sin(theta) / abs(np.cos(theta - delta))
    return w / q_sig * np.sin(theta)


class Cosine:
    """The angle to the query, a unit vector."""

    @staticmethod
    def value(x: np.ndarray, q: np.ndarray) -> np.ndarray:
        size = np.sqrt((x**2).sum(1))
        return np.where(size > 0, x @ q / np.maximum(size, 1e-300), 0.0)

    @staticmethod
    def least(lo: np.ndarray, hi: np.ndarray, q: np.ndarray) -> np.ndarray:
        size = np.sqrt((hi**2).sum(1))
        return np.where(size > 0, lo @ q / np.maximum(size, 1e-300), 0.0)

    @classmethod
    def most(cls, lo: np.ndarray, hi: np.ndarray, q: np.ndarray) -> np.ndarray:
        """The best vector is the query's direction times a factor, cut at the box; the factor balances both parts."""
        a, b = np.zeros(len(lo)), np.full(len(lo), 1.0)
        balance = lambda f: ((x := np.clip(f[:, None] * q, lo, hi)) * (f[:, None] * q - x)).sum(1)
        while (short := balance(b) < 0).any() and b.max() < 1e12:
            b[short] *= 4
        for _ in range(STEPS):
            mid = (a + b) / 2
            low = balance(mid) < 0
            a, b = np.where(low, mid, a), np.where(low, b, mid)
        best = np.maximum(cls.value(np.clip(a[:, None] * q, lo, hi), q), cls.value(np.clip(b[:, None] * q, lo, hi), q))
        # A box that holds the origin has vectors of any factor.
        open_end = (lo <= 0).all(axis=1)
        reach = np.sqrt((np.where(hi > 0, q, 0.0) ** 2).sum(1))
        return np.minimum(np.where(open_end, np.maximum(best, reach), best) + 1e-9, 1.0)


class Fraction:
    """(gain * x.q) / (|x|^2 + 1 - part * x.q): Dice for (2, 0), weighted Jaccard for (1, 1)."""

    def __init__(self, gain: float, part: float):
        self.gain, self.part = gain, part

    def value(self, x: np.ndarray, q: np.ndarray) -> np.ndarray:
        return self.gain * (x @ q) / ((x**2).sum(1) + 1 - self.part * (x @ q))

    def least(self, lo: np.ndarray, hi: np.ndarray, q: np.ndarray) -> np.ndarray:
        return self.gain * (lo @ q) / ((hi**2).sum(1) + 1 - self.part * (lo @ q))

    def most(self, lo: np.ndarray, hi: np.ndarray, q: np.ndarray) -> np.ndarray:
        a, b = np.zeros(len(lo)), np.ones(len(lo))
        for _ in range(STEPS):
            s = (a + b) / 2
            pull = (self.gain + self.part * s)[:, None] * q
            x = np.clip(pull / (2 * np.maximum(s, 1e-300)[:, None]), lo, hi)
            reached = (pull * x).sum(1) - s * ((x**2).sum(1) + 1) >= 0
            a, b = np.where(reached, s, a), np.where(reached, b, s)
        return np.minimum(b + 1e-9, 1.0)


SCORES = {"cosine": Cosine, "dice": Fraction(2.0, 0.0), "jaccard": Fraction(1.0, 1.0)}
