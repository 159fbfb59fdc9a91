"""Sample sizes, number of samples and vote thresholds: driver arithmetic, no data.

N samples of w rows each are good with probability 1 - phi apiece; an itemset is kept if R of them
hold it. For a fixed N the rows shuffled, N w, fall as phi grows, and the vote condition bounds phi in
closed form, so the best plan is the least of N w over N = 1 .. n_slots; no solver is needed.
"""

from __future__ import annotations

import math
from dataclasses import asdict, dataclass

SLACK = 1e-9


class InfeasiblePlan(ValueError):
    """No number of samples meets the accuracy within the slots and memory given."""


@dataclass(frozen=True)
class VotePlan:
    kind: str
    eps: float
    delta: float
    d: int
    phi: float
    n_samples: int
    sample_rows: int
    vote_threshold: float
    n_slots: int
    mem_rows: int
    theta: float = 0.0
    gamma: float = 0.0
    k: int = 0
    eta: float = 0.0
    p_low: float = 0.0

    @property
    def min_votes(self) -> int:
        return math.ceil(self.vote_threshold - SLACK) if self.n_samples > 1 else 1

    @property
    def window_votes(self) -> int:
        return max(1, math.ceil(self.n_samples - self.vote_threshold + 1 - SLACK)) if self.n_samples > 1 else 1

    @property
    def rows_shuffled(self) -> int:
        return self.n_samples * self.sample_rows

    def row(self) -> dict:
        return asdict(self) | {"min_votes": self.min_votes, "window_votes": self.window_votes, "rows_shuffled": self.rows_shuffled}


def _open_unit(**values: float) -> None:
    for name, v in values.items():
        if not 0 < v < 1:
            raise ValueError(f"{name} must lie between 0 and 1, not {v}")


def sample_size_itemsets(eps: float, d: int, phi: float) -> int:
    """Rows for an (eps, eps/2)-approximation of the frequent itemsets with probability 1 - phi."""
    return math.ceil(2 / eps**2 * (d + math.log(1 / phi)) - SLACK)


def sample_size_topk(eps: float, d: int, phi: float) -> int:
    """As for itemsets, but each frequency must be within eps/4: the K-th one moves the threshold too."""
    return math.ceil(8 / eps**2 * (d + math.log(1 / phi)) - SLACK)


def rule_constants(eps: float, theta: float, gamma: float, c: float = 4.0) -> tuple[float, float]:
    """eta and p_low of the relative bound that rules need."""
    rel = eps / max(theta, gamma)
    if c <= 4 - 2 * rel:
        raise ValueError("c is too small")
    eta = rel / c
    return eta, theta * (1 - eta) / (1 + eta)


def sample_size_rules(eps: float, theta: float, gamma: float, d: int, phi: float, c: float = 4.0) -> int:
    eta, p_low = rule_constants(eps, theta, gamma, c)
    return math.ceil((d * math.log(1 / p_low) + math.log(1 / phi)) / (eta**2 * p_low) - SLACK)


def sample_size(kind: str, eps: float, d: int, phi: float, theta: float = 0.0, gamma: float = 0.0, c: float = 4.0) -> int:
    if kind == "itemsets":
        return sample_size_itemsets(eps, d, phi)
    if kind == "topk":
        return sample_size_topk(eps, d, phi)
    if kind == "rules":
        return sample_size_rules(eps, theta, gamma, d, phi, c)
    raise ValueError(f"unknown kind {kind}")


def phi_min(kind: str, eps: float, d: int, mem_rows: int, theta: float = 0.0, gamma: float = 0.0, c: float = 4.0) -> float:
    """Least phi for which a sample still fits in mem_rows rows."""
    if kind == "rules":
        eta, p_low = rule_constants(eps, theta, gamma, c)
        exponent = d * math.log(1 / p_low) - mem_rows * eta**2 * p_low
    else:
        exponent = d - mem_rows * eps**2 / (8 if kind == "topk" else 2)
    return math.inf if exponent >= 0 else math.exp(exponent)


def phi_max(n: int, delta: float) -> float:
    """Largest phi for which N samples can still out-vote the bad ones; at most 0 means none."""
    l = math.log(1 / delta)
    x = ((math.sqrt(2 * l) + math.sqrt(2 * l + 4 * (n / 2 + 1))) / 2) ** 2
    return 1 - x / n


def vote_threshold(n: int, phi: float, delta: float) -> float:
    good = n * (1 - phi)
    return good - math.sqrt(good * 2 * math.log(1 / delta))


def least_samples(delta: float) -> int:
    n = 1
    while phi_max(n, delta) <= 0:
        n += 1
    return n


def plan_min_transfer(eps: float, delta: float, d: int, n_slots: int = 64, mem_rows: int = 10**9, kind: str = "itemsets", theta: float = 0.0, gamma: float = 0.0, k: int = 0, c: float = 4.0) -> VotePlan:
    """The plan that shuffles the fewest sample rows."""
    _open_unit(eps=eps, delta=delta)
    if kind == "itemsets" and theta and theta <= eps / 2:
        raise ValueError("theta must be above eps/2: the lowered threshold would be zero")
    low = phi_min(kind, eps, d, mem_rows, theta, gamma, c)
    best = None
    for n in range(1, n_slots + 1):
        phi = phi_max(n, delta)
        if phi <= 0 or phi < low:
            continue
        w = sample_size(kind, eps, d, phi, theta, gamma, c)
        if w <= mem_rows and (best is None or n * w < best[0]):
            best = (n * w, n, phi, w)
    if best is None:
        raise InfeasiblePlan(f"no plan within {n_slots} samples of {mem_rows} rows; delta={delta} needs {least_samples(delta)} samples at least")
    _, n, phi, w = best
    eta, p_low = rule_constants(eps, theta, gamma, c) if kind == "rules" else (0.0, 0.0)
    return VotePlan(kind, eps, delta, d, phi, n, w, vote_threshold(n, phi, delta), n_slots, mem_rows, theta, gamma, k, eta, p_low)


def plan_single(eps: float, delta: float, d: int, mem_rows: int = 10**9, kind: str = "itemsets", theta: float = 0.0, gamma: float = 0.0, k: int = 0, c: float = 4.0) -> VotePlan:
    """One sample that is good by itself with probability 1 - delta."""
    w = sample_size(kind, eps, d, delta, theta, gamma, c)
    if w > mem_rows:
        raise InfeasiblePlan(f"one sample needs {w} rows, memory holds {mem_rows}")
    eta, p_low = rule_constants(eps, theta, gamma, c) if kind == "rules" else (0.0, 0.0)
    return VotePlan(kind, eps, delta, d, delta, 1, w, 1.0, 1, mem_rows, theta, gamma, k, eta, p_low)


def plan_fixed_rows(w: int, eps: float, delta: float, d: int, n_samples: int) -> VotePlan:
    """Any number of samples of w rows each: more samples of one size raise the quality."""
    phi = math.exp(d - w * eps**2 / 2)
    if phi >= 1 or vote_threshold(n_samples, phi, delta) < n_samples / 2 + 1 - SLACK:
        raise InfeasiblePlan(f"{n_samples} samples of {w} rows are not enough")
    return VotePlan("itemsets", eps, delta, d, phi, n_samples, w, vote_threshold(n_samples, phi, delta), n_samples, w)


def _phis(n_slots: int, delta: float) -> list[float]:
    found = [phi for n in range(1, n_slots + 1) if 0 < (phi := phi_max(n, delta)) < 1]
    if not found:
        raise InfeasiblePlan(f"delta={delta} needs {least_samples(delta)} samples at least")
    return found


def plan_min_eps(n_slots: int, mem_rows: int, delta: float, d: int, kind: str = "itemsets", theta: float = 0.0, gamma: float = 0.0, c: float = 4.0) -> float:
    """Best accuracy that the slots and the memory allow."""
    phi = max(_phis(n_slots, delta))  # the fewest rows a sample
    if kind != "rules":
        return math.sqrt((8 if kind == "topk" else 2) * (d + math.log(1 / phi)) / mem_rows)
    low, high = 0.0, max(theta, gamma) * (1 - 1e-9)  # samples shrink as eps grows
    if sample_size_rules(high, theta, gamma, d, phi, c) > mem_rows:
        raise InfeasiblePlan("memory is too small for any accuracy")
    for _ in range(100):
        mid = (low + high) / 2
        low, high = (low, mid) if mid > 0 and sample_size_rules(mid, theta, gamma, d, phi, c) <= mem_rows else (mid, high)
    return high


def plan_min_delta(n_slots: int, mem_rows: int, eps: float, d: int, kind: str = "itemsets", theta: float = 0.0, gamma: float = 0.0, c: float = 4.0) -> float:
    """Least failure probability that the slots and the memory allow."""
    low = phi_min(kind, eps, d, mem_rows, theta, gamma, c)
    best = math.inf
    for n in range(1, n_slots + 1):
        x = n * (1 - low)
        if low < 1 and x > n / 2 + 1:
            best = min(best, math.exp(-((x - n / 2 - 1) ** 2) / (2 * x)))
    if best >= 1:
        raise InfeasiblePlan("memory or slots are too few for this accuracy")
    return best


def plan_min_slots(mem_rows: int, eps: float, delta: float, d: int, limit: int = 100_000, kind: str = "itemsets", theta: float = 0.0, gamma: float = 0.0, c: float = 4.0) -> int:
    """Fewest samples that reach the accuracy within the memory."""
    low = phi_min(kind, eps, d, mem_rows, theta, gamma, c)
    for n in range(1, limit + 1):
        if phi_max(n, delta) >= max(low, 1e-300) and phi_max(n, delta) > 0:
            return n
    raise InfeasiblePlan("no number of samples is enough")


def plan_min_memory(n_slots: int, eps: float, delta: float, d: int, kind: str = "itemsets", theta: float = 0.0, gamma: float = 0.0, c: float = 4.0) -> int:
    """Fewest rows of memory with which the slots reach the accuracy."""
    return min(sample_size(kind, eps, d, phi, theta, gamma, c) for phi in _phis(n_slots, delta))


def vote_failure_bound(n: int, phi: float, q: float) -> float:
    """Bound on the chance that q or fewer of n samples are good."""
    good = n * (1 - phi)
    return 1.0 if q >= good else math.exp(-good * (1 - q / good) ** 2 / 2)


def vote_failure_exact(n: int, phi: float, q: int) -> float:
    """That chance for independent samples, summed exactly."""
    return sum(math.comb(n, i) * (1 - phi) ** i * phi ** (n - i) for i in range(0, min(q, n) + 1))


def at_least(threshold: float, rows: int) -> int:
    """Smallest count whose share of `rows` reaches the threshold."""
    return max(1, math.ceil(threshold * rows - SLACK))
