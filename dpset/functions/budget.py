"""Budgets over steps, the bound on updates, thresholds and node classes."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from dpset.functions.taxonomy import Taxonomy


def per_step(eps: float, updates: int) -> float:
    """The even share of each of the updates + 1 steps."""
    return eps / (updates + 1)


def allocate(eps: float, updates: int, kind: str = "uniform", first_share: float = 0.5) -> list[float]:
    """Budgets of steps 0..updates; they sum to eps."""
    if kind == "uniform" or updates == 0:
        return [per_step(eps, updates)] * (updates + 1)
    if kind == "front_loaded":
        return [eps * first_share] + [eps * (1 - first_share) / updates] * updates
    raise ValueError(f"no such allocation: {kind}")


def policy(name: str, eps: float, updates: int, step: int) -> float:
    """Budget of one sanitization by a baseline.

    full: eps each time (the total grows); split: the even share (the bound is known); halving and telescoping: for a
    publisher who doesn't know the bound, their sums stay under eps.
    """
    if name == "full":
        return eps
    if name == "split":
        return per_step(eps, updates)
    if name == "halving":
        return eps / 2 ** (step + 1)
    if name == "telescoping":
        return eps / ((step + 1) * (step + 2))
    raise ValueError(f"no such policy: {name}")


class UpdateRefused(ValueError):
    """A step beyond the bound, out of turn, or with a deletion."""


@dataclass
class UpdateBound:
    """Accepts steps 0..updates, each once, in order."""

    updates: int
    next_step: int = 0

    def admit(self, step: int) -> int:
        if step > self.updates:
            raise UpdateRefused(f"step {step} is beyond the bound of {self.updates} updates")
        if step != self.next_step:
            raise UpdateRefused(f"step {step} is out of turn; step {self.next_step} is next")
        self.next_step += 1
        return step


def theta(c: float, sum_inv_alpha: Column, visits: Column, alpha: Column, scheme: str = "mean", sensitivity: float = 1.0) -> Column:
    """Threshold: c standard deviations of the noise, averaged over a node's visits (mean) or of this step (current)."""
    scale = F.lit(math.sqrt(2.0) * c * sensitivity)
    if scheme == "mean":
        return scale * sum_inv_alpha / visits
    if scheme == "current":
        return scale / alpha
    raise ValueError(f"no such scheme: {scheme}")


def critical_c(fan_out: int, visits: int = 1) -> float:
    """Below this many standard deviations an expansion admits one empty child or more on average, again at each expansion.

    ``visits``: tests of an established node's empty children over a whole series (each step repeats them). A threshold that is
    critical for one step lets the empty nodes of ``visits`` steps branch in deep taxonomies, even if every step alone is below.
    """
    return math.log(visits * (2**fan_out - 1) / 2) / math.sqrt(2)


def refuse_supercritical(tax: Taxonomy, c1: float) -> None:
    """Below the critical c1 every admitted empty child admits another on average, and the recursion has no end but the taxonomy's."""
    least = critical_c(min(tax.fan_out, tax.n))
    # In a taxonomy of one level all children are leaves, which aren't expanded.
    if tax.height > 1 and c1 < least:
        raise ValueError(f"c1 = {c1:g} is below the critical {least:.3f} of fan-out {tax.fan_out}")


def classify(psum: Column, theta1: Column, leaf: Column) -> Column:
    return F.when(leaf, "leaf").when(psum >= theta1, "established").when(psum > 0, "pending").otherwise("pruned")


def compose(budgets: list[float], kind: str = "sequential") -> float:
    """Total budget of runs on one population (sum) or on disjoint individuals (largest)."""
    return sum(budgets) if kind == "sequential" else max(budgets)


def composed(eps: Column, kind: str = "sequential") -> Column:
    """The same over the rows of a group."""
    return F.sum(eps) if kind == "sequential" else F.max(eps)
