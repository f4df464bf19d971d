"""Occlusion rules and the pruning kernel.

A node's candidates are taken in ascending distance; a candidate stays if for every candidate kept before it the
distance from the node is less than a bound that grows with the distance between the two. Rules differ in the bound.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


@dataclass(frozen=True)
class Rule:
    """Bound ``ratio * d(kept, candidate) + slack``; strict: 1 and 0. ``keep_ties`` lets equality stay."""

    ratio: float = 1.0
    slack: float = 0.0
    keep_ties: bool = False

    def bound(self, between: np.ndarray, factor: float | np.ndarray = 1.0) -> np.ndarray:
        return (between * self.ratio + self.slack) * factor


def strict(keep_ties: bool = False) -> Rule:
    return Rule(keep_ties=keep_ties)


def ratio(value: float) -> Rule:
    if value < 1:
        raise ValueError("a ratio below 1 would be stricter than strict")
    return Rule(ratio=value)


def offset(tau: float) -> Rule:
    if tau < 0:
        raise ValueError("tau must not be negative")
    return Rule(slack=3 * tau)


class Distances:
    """Distances among the rows of one cell, by row number: whole matrix while small, else computed as asked; ``mu`` scales by local density."""

    WHOLE = 4096

    def __init__(self, x: np.ndarray, mu: np.ndarray | None = None, power: float = 1.0, whole: int = WHOLE):
        from proxgraph.functions.distance import block_l2

        self.x, self.mu, self.power, self._block = x, mu, power, block_l2
        self.mean = float(np.mean(mu)) if mu is not None else 1.0
        self.full = block_l2(x, x) if len(x) <= whole else None

    def plain(self, i: int, js: np.ndarray) -> np.ndarray:
        if self.full is not None:
            return self.full[i, js]
        return self._block(self.x[i : i + 1], self.x[js])[0]

    def __call__(self, i: int, js: np.ndarray) -> np.ndarray:
        d = self.plain(i, js)
        if self.mu is None:
            return d
        return d * np.power(self.mean * self.mean / (self.mu[i] * self.mu[js]), self.power)


def occlude(node: int, candidates: np.ndarray, to_node: np.ndarray, between: Distances, rule: Rule, most: int, factor: np.ndarray | float = 1.0) -> np.ndarray:
    """Places in ``candidates`` (ascending in ``to_node``) that stay, ``most`` at the most.

    ``factor`` multiplies the bound, one number or one for each candidate.
    """
    factors = np.broadcast_to(np.asarray(factor, float), candidates.shape)
    alive = np.ones(len(candidates), bool)
    kept = []
    for at in range(len(candidates)):
        if not alive[at]:
            continue
        kept.append(at)
        if len(kept) == most:
            break
        rest = np.flatnonzero(alive[at + 1 :]) + at + 1
        if len(rest):
            bound = rule.bound(between(int(candidates[at]), candidates[rest]), factors[rest])
            alive[rest] = to_node[rest] <= bound if rule.keep_ties else to_node[rest] < bound
    return np.array(kept, int)


def certificate(node: int, candidates: np.ndarray, to_node: np.ndarray, kept: np.ndarray, between: Distances, rule: Rule, most: int, factor: np.ndarray | float = 1.0) -> bool:
    """Whether every candidate left out has a kept one that occludes it, or came after the list was full, and no kept one is occluded."""
    factors = np.broadcast_to(np.asarray(factor, float), candidates.shape)
    chosen = set(kept.tolist())
    for at in range(len(candidates)):
        before = kept[kept < at]
        b = np.array([float(rule.bound(between(int(candidates[j]), candidates[at : at + 1]), factors[at])[0]) for j in before])
        hidden = bool(((to_node[at] > b) if rule.keep_ties else (to_node[at] >= b)).any()) if len(b) else False
        if (at in chosen) == hidden and not (at not in chosen and len(before) >= most):
            return False
    return True
