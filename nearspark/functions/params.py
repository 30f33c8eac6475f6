"""Closed forms: parameters of the indexes, volumes, dimensions, tails and the constants of the tree."""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class Plan:
    k: int
    l: int  # noqa: E741
    rho: float
    exact_k: float
    exact_l: float


def _whole(x: float) -> int:
    return max(1, math.ceil(x - 1e-9))


def plan_a(n: int, p1: float, p2: float) -> Plan:
    """The rule with a constant chance of success: k from 2n far points, l from the chance of one table."""
    rho = math.log(1 / p1) / math.log(p1 / p2)
    k, l = math.log(2 * n) / math.log(p1 / p2), (2 * n) ** rho / p1  # noqa: E741
    return Plan(_whole(k), _whole(l), rho, k, l)


def plan_b(n: int, p1: float, p2: float, capacity: float, rounding=round) -> Plan:
    """The rule for buckets of a given capacity."""
    rho = math.log(1 / p1) / math.log(1 / p2)
    k, l = math.log(n / capacity) / math.log(1 / p2), (n / capacity) ** rho  # noqa: E741
    return Plan(max(1, rounding(k)), max(1, rounding(l)), rho, k, l)


def manual(k: int, l: int) -> Plan:  # noqa: E741
    return Plan(k, l, float("nan"), k, l)


def boost(l: int, delta: float) -> int:  # noqa: E741
    """Tables for a chance of failure of at most delta."""
    return l * max(1, math.ceil(math.log(1 / delta)))


def collision(p: float, k: int, l: int) -> float:  # noqa: E741
    """Chance that some table of l holds both, each with k hashes that agree with chance p."""
    return 1 - (1 - p**k) ** l


def bits(r1: float, r2: float, dim: int) -> tuple[float, float]:
    return 1 - r1 / dim, 1 - r2 / dim


def padded_dim(r: float, n: int, dim: int) -> int:
    """Length with appended zero bits at which r is under dim / ln n."""
    return max(dim, math.floor(r * math.log(n)) + 1)


def ball_volume(p: float, d: int, r: float = 1.0) -> float:
    if p == math.inf:
        return (2 * r) ** d
    return math.exp(d * math.log(2 * math.gamma(1 + 1 / p)) - math.lgamma(1 + d / p) + d * math.log(r))


def grid_side(p: float, d: int, eps: float, r: float) -> float:
    """Side of cells whose l_p diameter is eps * r."""
    return eps * r / (1.0 if p == math.inf else d ** (1 / p))


def cells_bound(d: int, eps: float, p: float = 2.0) -> float:
    """Cells that a unit ball can meet: the volume of the ball grown by a cell's diameter, over a cell's."""
    return ball_volume(p, d, 1 + eps) / grid_side(p, d, eps, 1.0) ** d


def projected_dim(n: int, eps: float, c: float = 9.0) -> int:
    if not 0 < eps < 0.5:
        raise ValueError("the slack must be between 0 and 1/2")
    return math.ceil(c * math.log(n) / (eps**2 - 2 * eps**3 / 3)) + 1


def tail_upper(k: int, beta: float) -> float:
    """Bound of the chance that a squared length over k coordinates exceeds beta times its mean."""
    return k * math.exp(-(k / 2) * (beta - 1 - math.log(beta)))


def tail_lower(k: int, beta: float) -> float:
    return k * math.exp(-(k / 2) * (1 / beta - 1 + math.log(beta)))


@dataclass(frozen=True)
class TreeConstants:
    alpha: float
    beta: float
    b: float

    @property
    def gamma(self) -> float:
        return 1 / (2 * self.beta)

    @property
    def delta(self) -> float:
        return self.alpha


def tree_constants(n: int, eps: float, preset: str = "theory") -> TreeConstants:
    beta = 2 * (1 + 1 / eps)
    if preset == "practical":
        return TreeConstants(0.1, beta, 1.9)
    log = max(2.0, math.log2(max(2, n)))
    return TreeConstants((1 - 1 / log) / 2, beta, 1 + 1 / log**2)


def rungs(r0: float, top: float, eps: float) -> int:
    """Radii r0 (1 + eps)^i from r0 up to at least `top`."""
    return 1 if top <= r0 or r0 <= 0 else math.ceil(math.log(top / r0) / math.log(1 + eps) - 1e-12) + 1


def dot_to_resemblance(s: float, w1: float, w2: float) -> float:
    return s / (w1 + w2 - s)
