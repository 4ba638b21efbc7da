"""Single-side objectives.

For a fixed clustering of the other side, an item enters only by its sums over that
side's clusters, and each objective's score of a cluster is linear in those sums. An
objective therefore is a rule that turns the block table into a coefficient per (cluster,
other cluster) and a constant per cluster; terms that don't depend on the cluster are
left out. The same product serves the core tables on the driver and Arrow batches in Spark.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

#: stands for an infinite score and keeps 0 * infinity at 0
HUGE = 1e15


@dataclass(frozen=True)
class Scores:
    """score(item, g) = sum over h of sums[h] * slope[g, h] + base[g]; the least wins."""

    slope: np.ndarray
    base: np.ndarray


def _log(x: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.where(x > 0, np.log(np.maximum(x, 1e-300)), -HUGE)


class Objective:
    """Base class; subclasses fill in the rule and the value over the whole matrix."""

    name = ""
    nonneg = False

    def scores(self, totals: np.ndarray, items: np.ndarray, others: np.ndarray) -> Scores:
        """totals[g, h]: sum of the block; items[g], others[h]: sizes of the clusters."""
        # finite values stay as they are: squares of large sums are over HUGE
        slope, base = (np.nan_to_num(x, nan=np.nan, posinf=HUGE, neginf=-HUGE) for x in self.rule(totals, items, others))
        return Scores(slope, np.where(items > 0, base, np.inf))

    def rule(self, totals, items, others):
        raise NotImplementedError

    def value(self, totals: np.ndarray, items: np.ndarray, others: np.ndarray, square_sum: float) -> float:
        raise NotImplementedError

    @staticmethod
    def means(totals, items, others):
        cells = np.outer(items, others)
        return np.divide(totals, cells, out=np.zeros_like(totals, dtype=float), where=cells > 0)


class SquaredError(Objective):
    """Squared distance to the block means."""

    name = "kmeans"

    def rule(self, totals, items, others):
        mu = self.means(totals, items, others)
        return -2 * mu, (mu * mu) @ others

    def value(self, totals, items, others, square_sum):
        mu = self.means(totals, items, others)
        return float(square_sum - (np.outer(items, others) * mu * mu).sum())


class InformationLoss(Objective):
    """Loss of mutual information between the two sides."""

    name = "itc"
    nonneg = True

    def rule(self, totals, items, others):
        mass = totals.sum(axis=1, keepdims=True)
        share = np.divide(totals, mass, out=np.zeros_like(totals, dtype=float), where=mass > 0)
        # log of P(h | g) up to a part that is common to all g
        return -_log(share), np.where(mass[:, 0] > 0, 0.0, HUGE)

    def value(self, totals, items, others, square_sum):
        """Minus the information that the clusters keep; add the matrix's own to get the loss."""
        p = totals / max(totals.sum(), 1e-300)
        outer = np.outer(p.sum(axis=1), p.sum(axis=0))
        on = p > 0
        return float(-(p[on] * np.log(p[on] / outer[on])).sum())


class IDivergence(Objective):
    """Generalised Kullback-Leibler divergence to the block means."""

    name = "idiv"
    nonneg = True

    def rule(self, totals, items, others):
        mu = self.means(totals, items, others)
        return -_log(mu), mu @ others

    def value(self, totals, items, others, square_sum):
        """Up to the matrix's own sum of v ln v - v."""
        mu = self.means(totals, items, others)
        on = totals > 0
        return float(-(totals[on] * np.log(mu[on])).sum() + (np.outer(items, others) * mu).sum())


class CodeLength(Objective):
    """Bits of a 0/1 matrix under the densities of its blocks (cross-association)."""

    name = "xassoc"
    nonneg = True

    def rule(self, totals, items, others):
        p = np.clip(self.means(totals, items, others), 0, 1)
        return -(_log(p) - _log(1 - p)), -(_log(1 - p) @ others)

    def value(self, totals, items, others, square_sum):
        p, cells = np.clip(self.means(totals, items, others), 0, 1), np.outer(items, others)
        part = lambda x, q: np.where(x > 0, x * _log(q), 0.0)
        return float(-(part(totals, p) + part(cells - totals, 1 - p)).sum() / np.log(2))


class Custom(Objective):
    """Any user rule (totals, items, others) -> (slope, base), with an optional value."""

    def __init__(self, name: str, rule, value=None):
        self.name, self._rule, self._value = name, rule, value

    def rule(self, totals, items, others):
        return self._rule(totals, items, others)

    def value(self, totals, items, others, square_sum):
        return self._value(totals, items, others, square_sum) if self._value else float("nan")


OBJECTIVES = {o.name: o for o in (SquaredError(), InformationLoss(), IDivergence(), CodeLength())}


def objective(which: str | Objective) -> Objective:
    return which if isinstance(which, Objective) else OBJECTIVES[which]


def assign(sums: np.ndarray, scores: Scores, current: np.ndarray | None = None) -> np.ndarray:
    """Best cluster per item; ties to the smaller id; items without mass keep their label.

    Terms are added one cluster of the other side after the other, so that equal items
    score alike however they are batched.
    """
    dead = np.isinf(scores.base)
    table = np.tile(np.where(dead, 0.0, scores.base), (len(sums), 1))
    for h in range(sums.shape[1]):
        table += sums[:, h, None] * scores.slope[None, :, h]
    table[:, dead] = np.inf
    best = table.argmin(axis=1).astype(np.int32)
    if current is not None:
        idle = (sums == 0).all(axis=1)
        best[idle] = current[idle]
    return best


def half_step(sums: np.ndarray, labels: np.ndarray, k: int, others: np.ndarray, which: str | Objective) -> np.ndarray:
    """Re-cluster items by their sums over the other side's clusters."""
    items = np.bincount(labels, minlength=k).astype(float)
    totals = np.zeros((k, sums.shape[1]))
    np.add.at(totals, labels, sums)
    return assign(sums, objective(which).scores(totals, items, others), labels)
