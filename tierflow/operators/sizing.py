"""How many routes to keep hot: utilization, policies and the cost model."""

from __future__ import annotations

import math

HIGH, LOW = 0.75, 0.25
# Costs in a task, in microseconds of CPython and numpy, of which only the ratios matter: of a rebuild as such, of
# reading a route again, of admitting one
REBUILD, READ, ADMIT = 350.0, 0.1, 8.0
DEAR, CHEAP = 0.5, 1.6  # weighed utilization between which the size stays
LEAST_K, STEP = 8, 4


def next_k(policy: str, k: int, alpha: float, n: int, least: int = 1, scale: float = 1.0) -> int:
    """The next hot-set size. High utilization halves it, low utilization doubles it, between them it stays."""
    if policy == "threshold":
        k = k // 2 if alpha >= HIGH else 2 * k if alpha <= LOW else k
    elif policy == "proportional":
        k = round(scale * n / (1 + alpha))
    return max(least, min(k, max(n, least)))


def weighed(alpha: float, admitted: int, again: int) -> float:
    """Utilization times the cost of admitting routes over that of the rebuild they share; ``again`` routes were read before.

    Where a rebuild is dear, fills have to spread it over more routes, and a full use of few of them is no reason to keep fewer.
    With one cold set every rebuild reads all of it again; bands are read about once, whatever the size, and do not count.
    """
    return alpha * ADMIT * admitted / (REBUILD + READ * again)


class Controller:
    """The size of the hot set, changed between epochs.

    ``weighed`` moves the weighed utilization towards 1: between the limits the size
    stays (dead band), it changes by a factor of at most ``STEP`` and keeps between
    ``LEAST_K`` and a quarter of the candidates (clamp), and every turn of direction halves the
    exponent of later steps, so it cannot swing for ever (damping).
    """

    def __init__(self, policy: str, k: int, n: int):
        self.policy, self.n, self.k, self.damp, self.last = policy, n, max(1, k), 1.0, 0

    def ended(self, fills: int, admitted: int, again: int) -> int:
        alpha = fills / admitted
        if self.policy == "weighed":
            signal = weighed(alpha, admitted, again)
            move = -1 if signal > CHEAP else 1 if signal < DEAR else 0
            if move > 0 and admitted < self.k:  # the candidates below the edge, not the size, were the limit
                move = 0
            if move:
                if move == -self.last:
                    self.damp /= 2
                self.last = move
                step = max(1 / STEP, min(STEP, 1 / signal)) ** self.damp
                self.k = max(min(LEAST_K, self.n), min(round(self.k * step), self.n // 4))
        elif self.policy != "fixed":
            self.k = next_k(self.policy, self.k, alpha, self.n)
        return self.k


def cost(n: int, k: int, t: float) -> float:
    """Amortized work per fill with one cold set: a scan of all candidates over t fills, and heap work."""
    return n / t + (1 + k / t) * math.log2(max(k, 2))


def cost_banded(prefix: int, bands: int, k: int, t: float) -> float:
    """The same where a rebuild reads a prefix of the bands."""
    return (prefix + bands) / t + (1 + k / t) * math.log2(max(k, 2))


def best_k(n: int, alpha: float) -> float:
    """Where the model with unit constants is least."""
    return n / (1 + alpha)
