"""Scalars of the guarantee and the closed-form bounds on rounds."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace


@dataclass(frozen=True)
class Guarantee:
    """Relative error eps for values of delta or more, with probability 1 - p_f; p parallel parts, gamma sources at once."""

    n: int
    m: int
    alpha: float = 0.2
    eps: float = 0.5
    delta: float = 0.0
    p_f: float = 0.0
    p: int = 4
    gamma: int = 1

    @staticmethod
    def of(n: int, m: int, **options) -> "Guarantee":
        g = Guarantee(n, m, **options)
        return replace(g, delta=g.delta or 1 / n, p_f=g.p_f or 1 / n)

    @property
    def walks_each(self) -> int:
        """Walks that the index holds for every vertex: gamma times about m / n, a multiple of p, at least one wave."""
        return max(1, self.gamma * self.p * math.ceil((self.m // self.n) / self.p))

    @property
    def factor(self) -> float:
        """Walks for a unit of mass at error eps and threshold 1."""
        return (2 * self.eps / 3 + 2) * math.log(2 / self.p_f) / self.eps**2

    @property
    def omega(self) -> int:
        """Walks for a unit of mass."""
        return math.ceil(self.factor / self.delta - 1e-9)

    @property
    def stop(self) -> float:
        """Sweeps end when the largest residue is at most this."""
        return self.walks_each / self.omega

    @property
    def power_rounds(self) -> int:
        """Least l with (1 - alpha)^l <= eps delta."""
        return math.ceil(math.log(self.eps * self.delta) / math.log(1 - self.alpha) - 1e-9)

    @property
    def push_threshold(self) -> float:
        """Residue per out-edge that threshold push leaves: the published balance between pushing and walking."""
        return self.eps * math.sqrt(self.delta / (self.m * (2 * self.eps / 3 + 2) * math.log(2 / self.p_f)))

    def scaled(self, gamma: int) -> "Guarantee":
        return replace(self, gamma=gamma)

    def scale_out(self, gamma: int) -> tuple["Guarantee", int, int]:
        """(guarantee, parts, load): gamma times the executors answer gamma sources at once over a gamma times larger index; a part's load stays within gamma m / (gamma p)."""
        return self.scaled(gamma), gamma * self.p, self.load_cap(gamma * self.p, gamma)

    def load_cap(self, parts: int | None = None, gamma: int = 1) -> int:
        """Records that a part may send or get in a round, but for a constant: gamma m over the parts."""
        return math.ceil(gamma * self.m / (parts or self.p))

    def for_top_k(self) -> "Guarantee":
        """Half the error and a share of the failure for each vertex."""
        return replace(self, eps=self.eps / 2, p_f=self.p_f / self.n)


def delta_prime(g: Guarantee, r_max: float, rule: str = "printed") -> float:
    """Reserve from which a vertex is certain to be approximated well, at the largest residue r_max; g as for_top_k gives it."""
    if rule == "printed":
        return r_max * math.ceil(g.factor / g.walks_each - 1e-9)
    if rule == "smooth":
        return g.factor * r_max / g.walks_each
    if rule == "integer":
        return g.factor / max(1, math.floor(g.walks_each / r_max + 1e-9))
    raise ValueError(f"unknown rule {rule!r}")


def sweep_bound(g: Guarantee) -> int:
    """Sweeps after which the residue's sum, and so its maximum, is small enough."""
    return max(0, math.ceil(math.log(g.gamma * (g.walks_each / g.gamma) / g.omega) / math.log(1 - g.alpha) - 1e-9))


def round_cap(g: Guarantee, level: float) -> int:
    """Sweeps after which the residue's sum, and so its maximum, is at most `level` whatever the graph; never fewer than power iteration takes."""
    return max(g.power_rounds, math.ceil(math.log(level) / math.log(1 - g.alpha) + 1e-9) if level < 1 else 0)


def injection_rounds(g: Guarantee) -> int:
    """Rounds in which pipelined Monte-Carlo starts walks, alpha m of them a round."""
    return math.ceil(g.omega / max(1, math.floor(g.alpha * g.m)) - 1e-9)


def walk_steps_bound(g: Guarantee) -> float:
    """Steps that no walk of the index exceeds with high probability."""
    return (1 + 4 * math.log(g.walks_each * g.n)) / g.alpha
