"""Settings of a relevance query."""

from __future__ import annotations

import math
from dataclasses import dataclass


@dataclass(frozen=True)
class PprParams:
    """``alpha`` is the chance that a walk stops at a step; ``seed`` keys every random draw."""

    alpha: float = 0.2
    seed: int = 42
    fail_exponent: int = 3
    gap_min: float = 1e-10
    max_rounds: int = 40
    walk_kind: str = "discount"
    spread: str = "raw"
    range_mode: str = "observed"
    push_rule: str = "cost_variance"
    gate: str = "budget"
    #: Reverse work, in edge visits over the number of edges, above which the pilot is extended instead.
    reverse_budget: float = 8.0
    walk_factor: float = 1.0
    #: Factor by which a round of the loop divides thresholds and multiplies walks.
    growth: float = 2.0
    least_walks: int = 64
    use_forward: bool = True
    use_reverse: bool = True
    use_envelope: bool = True
    #: The ablation that does not raise walks as nodes are settled.
    fixed_open: bool = False
    #: Accept and reject again until a round changes nothing.
    fixpoint: bool = False
    #: ``power``: exact iteration for the rest once reverse pushes would cost more than it.
    fallback: str = ""
    #: Edge visits and walk steps of a query after which it ends uncertified; 0 for no bound.
    budget_edges: int = 0


def rounds_for(alpha: float, tol: float) -> int:
    """Rounds after which the mass that still walks is at most ``tol``."""
    return max(1, math.ceil(math.log(tol) / math.log(1 - alpha)))


def pilot_schedule(m: int, n: int) -> dict[str, float]:
    """Walks and push threshold of the pilot."""
    size = math.sqrt(max(m * n * math.log(max(n, 2)), 1.0))
    return {"n_walks": math.ceil(4 * size), "r_max_forward": 4 / size}


def loop_schedule(m: int, n: int, n_open: int, round_no: int, growth: float = 2.0) -> dict[str, float]:
    """Walks and thresholds of a round of the loop: halved, halved and doubled from their first values."""
    return {
        "n_walks": math.ceil(max(n, 2) * math.log(max(n, 2)) / max(n_open, 1)) * growth**round_no,
        "r_max_reverse": 1 / math.sqrt(m) / growth**round_no,
        "r_max_forward": 1 / m / growth**round_no,
    }


def walk_budget(m: int, n: int, n_open: int | None = None, round_no: int = 0) -> int:
    return int(pilot_schedule(m, n)["n_walks"] if n_open is None else loop_schedule(m, n, n_open, round_no)["n_walks"])


def required_walks(m: int, n: int, r_sum: float, r_max_reverse: float, gap: float) -> float:
    """Walks that suffice to tell the k-th from the next node across a gap."""
    return m * r_sum * r_max_reverse**2 * math.log(max(n, 2)) / gap**2


def bidirectional_settings(n: int, m: int, eps: float, delta: float | None, p_fail: float | None) -> tuple[float, int]:
    """Reverse threshold and walks; both parts of the work are of one order."""
    delta, p_fail = delta or 1 / n, p_fail or 1 / n
    c = (2 * eps / 3 + 2) * math.log(2 / p_fail) / eps**2
    r_max = math.sqrt(m * delta / (n * c))
    return r_max, math.ceil(c * r_max / delta)
