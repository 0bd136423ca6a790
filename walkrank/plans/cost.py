"""Item-count cost model: exact counts with ceilings, asymptotic forms, and the choice of theta."""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass, field

from .ids import Run, last_length, make_plan, segment_count

EDGE_ITEMS = 3


@dataclass
class IoLedger:
    """Items read and written by grouped reduces and two-input combines."""

    rows: list[tuple[str, int, int]] = field(default_factory=list)

    def reduce(self, read: int, written: int) -> None:
        self.rows.append(("reduce", read, written))

    def combine(self, left: int, right: int, written: int) -> None:
        self.rows.append(("combine", left + right, written))

    @property
    def total(self) -> int:
        return sum(r + w for _, r, w in self.rows)


def io_segments(n: int, m: int, lam: int, theta: int) -> float:
    return (m + n * lam) * theta


def io_doubling(n: int, m: int, lam: int, theta: int) -> float:
    return (m + n * lam) * theta + n * lam * math.log2(max(lam / theta, 1))


def io_sequential(n: int, m: int, lam: int, theta: int) -> float:
    return (m + n * lam) * theta + n * lam * lam / theta


def io_stepwise(n: int, m: int, lam: int) -> float:
    return (m + n * lam) * lam


def io_floor(n: int, lam: int) -> float:
    return n * lam


def io_doubling_ppr(n: int, m: int, lengths: list[int], thetas: list[int]) -> float:
    return m * max(thetas) + n * sum(lam * t + lam * math.log2(max(lam / t, 1)) for lam, t in zip(lengths, thetas))


def io_rounding(n: int, m: int, eps: float) -> float:
    return (m + n) / eps**2


def walk_budget(n: int, eps: float, c: float = 1.0) -> float:
    """Total walk length per source for constant error with high probability."""
    return c * math.log(n) / eps


def io_doubling_ppr_bound(n: int, m: int, eps: float) -> float:
    return m + (n / eps) * math.log(n) * math.log(1 / eps)


def density_favours_walks(n: int, m: int, eps: float) -> bool:
    """Whether edges per node exceed the threshold beyond which walks need less I/O than rounding."""
    return m / n > eps * math.log(1 / eps) * math.log(n)


def length_spread(lengths: list[int], budget: int) -> float:
    return sum(lengths) / budget - 1


def _growing(lam: int, theta: int) -> list[int]:
    """Segments still growing at each step 1..theta."""
    eta, last = segment_count(lam, theta), last_length(lam, theta)
    return [eta - (j > last) for j in range(1, theta + 1)]


def items_per_node(lam: int, theta: int) -> int:
    """Exact items read and written for one node and run: growing segments, then merges."""
    grow = sum(rows * (2 * j - 1) for j, rows in enumerate(_growing(lam, theta), 1))
    return grow + 2 * lam * math.ceil(math.log2(segment_count(lam, theta)))


def io_items(method: str, n: int, m: int, lam: int, theta: int = 1) -> int:
    edges = EDGE_ITEMS * m
    if method == "stepwise":
        theta = lam
    grow = sum(n * rows * (2 * j - 1) + edges for j, rows in enumerate(_growing(lam, theta), 1))
    if method in ("segments", "stepwise"):
        return grow
    eta = segment_count(lam, theta)
    if method == "doubling":
        return grow + 2 * n * lam * math.ceil(math.log2(eta))
    if method == "sequential":
        sizes = [theta] * (eta - 1) + [last_length(lam, theta)]
        total, have = grow, sizes[0]
        for extra in sizes[1:]:
            total += n * (have + extra) + n * (have + extra)
            have += extra
        return total
    raise ValueError(f"unknown method {method}")


def _per_node(lam: int, theta: int, model: str) -> float:
    return items_per_node(lam, theta) if model == "items" else lam * theta + lam * math.log2(lam / theta)


def choose_theta(lengths: list[int], n: int, m: int, mode: str | int = "adaptive", model: str = "items") -> list[int]:
    """Initial segment length for every run: a fixed number, or the least predicted I/O.

    The graph is read max(theta) times for all runs together, so each cap on theta is tried.
    """
    if isinstance(mode, int):
        return [min(mode, lam) for lam in lengths]
    if mode != "adaptive":
        raise ValueError(f"unknown mode {mode}")
    if model not in ("items", "asymptotic"):
        raise ValueError(f"unknown model {model}")
    counts = Counter(lengths)
    best: dict[int, tuple[float, int]] = {lam: (math.inf, 1) for lam in counts}
    edges, answer = (EDGE_ITEMS if model == "items" else 1) * m, None
    for cap in range(1, max(lengths, default=1) + 1):
        for lam in counts:
            if cap <= lam and (cost := _per_node(lam, cap, model)) < best[lam][0]:
                best[lam] = (cost, cap)
        total = edges * cap + n * sum(k * best[lam][0] for lam, k in counts.items())
        if answer is None or total < answer[0]:
            answer = (total, {lam: t for lam, (_, t) in best.items()})
    return [answer[1][lam] for lam in lengths] if answer else []


def plan_for(lengths: list[int], n: int, m: int, theta: str | int = "adaptive", model: str = "items") -> list[Run]:
    return make_plan(lengths, choose_theta(lengths, n, m, theta, model))


def predict_io(plan: list[Run], n: int, m: int) -> dict[str, float]:
    lengths, thetas = [r.lam for r in plan], [r.theta for r in plan]
    return {
        "items": EDGE_ITEMS * m * max(thetas) + n * sum(items_per_node(r.lam, r.theta) for r in plan),
        "asymptotic": io_doubling_ppr(n, m, lengths, thetas),
    }
