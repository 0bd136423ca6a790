"""Identifier sequence, round counts and walk plans: everything known before a job starts."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import lru_cache


def segment_count(lam: int, theta: int) -> int:
    return -(-lam // theta)


def last_length(lam: int, theta: int) -> int:
    return lam - theta * (segment_count(lam, theta) - 1)


def id_sequence(eta: int) -> list[int]:
    """Largest identifier at the start and after each merge round."""
    if eta < 1:
        raise ValueError("eta must be positive")
    out = [eta]
    while out[-1] > 1:
        out.append((out[-1] + 1) // 2)
    return out


def composition(eta: int) -> list[int]:
    """Initial segment identifiers of the final walk, in order."""
    made = {i: [i] for i in range(1, eta + 1)}
    for top in id_sequence(eta)[:-1]:
        made = {i: made[i] + (made[top + 1 - i] if 2 * i < top + 1 else []) for i in range(1, (top + 1) // 2 + 1)}
    return made[1]


def rounds_doubling(lam: int, theta: int = 1) -> int:
    return theta + math.ceil(math.log2(segment_count(lam, theta)))


def rounds_sequential(lam: int, theta: int) -> dict[str, int]:
    """``printed`` counts an append to the trivial walk as a round, ``executed`` does not."""
    eta = segment_count(lam, theta)
    return {"printed": theta + eta, "executed": theta + eta - 1}


def rounds_stepwise(lam: int) -> int:
    return lam


def min_rounds(lam: int) -> int:
    """Least rounds of any method that only extends by an edge or merges two walks."""
    return 1 + math.ceil(math.log2(lam))


@lru_cache(maxsize=None)
def tree_levels(label: int) -> int:
    """Least levels of a binary merge tree with this root label, by search over the root's split."""
    if label == 1:
        return 1
    return 1 + min(max(tree_levels(a), tree_levels(label - a)) for a in range(1, label // 2 + 1))


@dataclass(frozen=True)
class PlanTree:
    label: int
    children: tuple[PlanTree, ...] = ()

    @property
    def levels(self) -> int:
        most, left = 0, [(self, 1)]
        while left:  # a chain is as deep as its walk is long
            node, depth = left.pop()
            most = max(most, depth)
            left += [(c, depth + 1) for c in node.children]
        return most

    def valid(self) -> bool:
        """Leaves are single edges; the children of a node reach its label."""
        if not self.children:
            return self.label == 1
        return sum(c.label for c in self.children) >= self.label and all(c.valid() for c in self.children)


def plan_tree(lam: int, method: str = "doubling", theta: int = 1) -> PlanTree:
    """How a method composes a walk out of single edges."""

    def chain(n: int) -> PlanTree:
        tree = PlanTree(1)
        for k in range(2, n + 1):
            tree = PlanTree(k, (tree, PlanTree(1)))
        return tree

    if method == "stepwise":
        return chain(lam)
    eta = segment_count(lam, theta)
    parts = {i: chain(theta if i < eta else last_length(lam, theta)) for i in range(1, eta + 1)}
    if method == "sequential":
        tree = parts[1]
        for i in range(2, eta + 1):
            tree = PlanTree(tree.label + parts[i].label, (tree, parts[i]))
        return tree
    if method != "doubling":
        raise ValueError(f"unknown method {method}")
    for top in id_sequence(eta)[:-1]:
        parts = {i: PlanTree(parts[i].label + parts[top + 1 - i].label, (parts[i], parts[top + 1 - i])) if 2 * i < top + 1 else parts[i] for i in range(1, (top + 1) // 2 + 1)}
    return parts[1]


def best_theta_rounds(lam: int, method: str = "doubling") -> int:
    count = (lambda t: rounds_doubling(lam, t)) if method == "doubling" else (lambda t: rounds_sequential(lam, t)["executed"])
    return min(range(1, lam + 1), key=lambda t: (count(t), t))


@dataclass(frozen=True)
class Run:
    """One walk per node: run number, length, initial segment length."""

    run: int
    lam: int
    theta: int

    @property
    def eta(self) -> int:
        return segment_count(self.lam, self.theta)


def make_plan(lengths: list[int], thetas: list[int]) -> list[Run]:
    if len(lengths) != len(thetas) or any(x < 1 for x in (*lengths, *thetas)):
        raise ValueError("a plan needs a positive length and theta for every run")
    return [Run(i, lam, min(theta, lam)) for i, (lam, theta) in enumerate(zip(lengths, thetas), 1)]
