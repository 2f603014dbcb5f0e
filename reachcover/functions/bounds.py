"""Sample sizes, guarantees and tail bounds; driver-side arithmetic."""

from __future__ import annotations

import math

E1 = 1 - 1 / math.e


def log_choose(n: int, k: int) -> float:
    return math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)


def lambda_prime(n: int, k: int, epsilon: float, delta: float) -> float:
    """Scale of the search rounds' sample sizes; epsilon is the maximiser's, its search uses sqrt(2) times that."""
    e = math.sqrt(2) * epsilon
    return (2 + 2 * e / 3) * (log_choose(n, k) + math.log(2 / delta) + math.log(max(math.log2(n), 1.0))) * n / e**2


def alpha_beta(n: int, k: int, delta: float) -> tuple[float, float]:
    a = math.log(2 / delta) + math.log(2)
    return math.sqrt(a), math.sqrt(E1 * (log_choose(n, k) + a))


def lambda_star(n: int, k: int, epsilon: float, delta: float) -> float:
    a, b = alpha_beta(n, k, delta)
    return 2 * n * (E1 * a + b) ** 2 / epsilon**2


def delta_prime(n: int, k: int, epsilon: float, delta: float, mode: str = "corrected") -> float:
    """`corrected`: largest d with ceil(lambda_star(d)) * d <= delta, so that every possible sample size is paid for; `plain`: delta."""
    if mode == "plain":
        return delta
    fits = lambda x: math.ceil(lambda_star(n, k, epsilon, math.exp(x))) * math.exp(x) <= delta
    hi = math.log(delta)
    lo = hi - 1.0
    while not fits(lo):
        lo -= 5.0
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if fits(mid) else (lo, mid)
    return math.exp(lo)


def search_rounds(n: int) -> int:
    return max(1, math.floor(math.log2(n)) - 1) if n > 1 else 1


def coreset_guarantees(l: int, k: int, kappa: int, epsilon: float, theta: int) -> list[tuple[str, float, float]]:  # noqa: E741
    """(scheme, rounds, share of the optimum) of the set-distributed schemes and of the element-distributed greedy."""
    return [
        ("threshold_scaling", math.ceil(math.log(max(theta, 2)) / epsilon), E1 - epsilon),
        ("two_round", 1, (1 - math.exp(-kappa / k)) * E1 / min(l, k)),
        ("large_coreset", 1, 0.545 - 1 / k),
        ("random_partition", 1, E1 / 2),
        ("multi_round_pool", math.ceil(1 / epsilon), E1 - epsilon),
        ("element_distributed", k, E1),
    ]


def martingale_tail(total: float, spread: float, gap: float) -> float:
    """P[a sum of bounded martingale differences of total variance at most `total` leaves its mean by `gap`], difference bound `spread`."""
    return math.exp(-gap * gap / (2 * total + 2 * spread * gap / 3))


def size_tail(theta: int, eps_mean: float, gamma: float, n: int) -> float:
    """Bound on P[the total size of theta RR sets is off its mean theta * eps_mean by a share gamma], per side."""
    return min(1.0, math.exp(-gamma * gamma * theta * eps_mean / (2 * n * (1 + gamma / 3))))


def width_tail(theta: int, ept: float, gamma: float, m: int) -> float:
    """The same for the total width; a width is at most m."""
    return min(1.0, math.exp(-gamma * gamma * theta * ept / (2 * m * (1 + gamma / 3))))


def holdout_constant(n: int, k: int, epsilon: float, delta: float) -> tuple[float, int]:
    """Sample unit and largest number of rounds of the verify-by-holdout sampler."""
    t_max = max(1, math.ceil(math.log2(max(2.0, 2 * lambda_star(n, k, epsilon, delta) * epsilon**2 / (2 + 2 * epsilon / 3)))))
    return (2 + 2 * epsilon / 3) * math.log(3 * t_max / delta) / epsilon**2, t_max


def holdout_error(spread1: float, spread2: float, n: int, epsilon: float, t: int) -> float:
    """Combined error after round t; the run may end once it is at most epsilon."""
    goal = E1 - epsilon
    e1 = spread1 / spread2 - 1
    e2 = epsilon * math.sqrt(n * (1 + epsilon) / (2 ** (t - 1) * spread2))
    e3 = epsilon * math.sqrt(n * (1 + epsilon) * goal / ((1 + epsilon / 3) * 2 ** (t - 1) * spread2))
    return (e1 + e2 + e1 * e2) * goal + E1 * e3


def paired_plan(n: int, k: int, epsilon: float, delta: float) -> tuple[int, int, int]:
    """Largest and first sample size and the number of rounds of the paired-bounds sampler."""
    root = E1 * math.sqrt(math.log(6 / delta)) + math.sqrt(E1 * (log_choose(n, k) + math.log(6 / delta)))
    most = 2 * n * root**2 / (epsilon**2 * k)
    return math.ceil(most), max(1, math.ceil(most * epsilon**2 * k / n)), max(1, math.ceil(math.log2(max(2.0, n / (epsilon**2 * k)))))


def paired_lower(covered: int, theta: int, n: int, delta: float) -> float:
    a = math.log(1 / delta)
    return max(0.0, (math.sqrt(covered + 2 * a / 9) - math.sqrt(a / 2)) ** 2 - a / 18) * n / theta


def paired_upper(best: float, theta: int, n: int, delta: float) -> float:
    a = math.log(1 / delta)
    return (math.sqrt(best + a / 2) + math.sqrt(a / 2)) ** 2 * n / theta
