"""What a sampling query asks for, and the statistics of an index."""

from __future__ import annotations

import math
from dataclasses import dataclass


class Bias:
    """Exponents for common aims: 0 uniform, positive towards dense places, negative towards thin ones."""

    UNIFORM, NOISY, CLEAN_SMALL, MIXED, OUTLIER = 0.0, 1.0, -0.5, -0.25, -1.0


@dataclass(frozen=True)
class SampleSpec:
    """Expected size ``m``, bias exponent ``a``, seed, and how densities are normalised.

    ``norm``: None takes the maximum for a >= 0 and the minimum for a < 0, so that the bias
    factor lies in (0, 1]; "q95" and "q05" clip at one; "sticky_max" keeps ``prior``.
    """

    m: int
    a: float = 1.0
    seed: int = 7
    norm: str | None = None
    prior: float | None = None
    rounding: str = "round"

    def __post_init__(self):
        if self.m < 0:
            raise ValueError("a sample can't have a negative size")
        if self.norm not in (None, "max", "min", "q95", "q05", "sticky_max"):
            raise ValueError(f"unknown normaliser {self.norm}")

    @property
    def how(self) -> str:
        return self.norm or ("max" if self.a >= 0 else "min")


@dataclass(frozen=True)
class IndexStats:
    """Statistics of a packed index. ``height`` counts levels from root to leaves."""

    points: int
    leaves: int
    f_max: int
    f_root: int
    height: int
    nodes: int
    f_avg: float
    g_avg: float
    mass: float
    """Sum over leaves of fanout times bias factor."""

    @property
    def sizes(self) -> list[int]:
        """Nodes of each level from leaves to root."""
        return level_sizes(self.leaves, self.f_max, self.height)

    @property
    def beta(self) -> float:
        return self.f_avg / self.f_max

    @property
    def acceptance(self) -> float:
        """Chance that one descent ends with a point."""
        return self.mass / (self.f_root * float(self.f_max) ** (self.height - 1)) if self.leaves else 0.0

    def trials(self, m: int) -> float:
        """Trials of each leaf's binomial for an expected sample of ``m``."""
        return m * self.points / self.mass if self.mass else 0.0


def max_fanout(dims: int, page_bytes: int = 4096) -> int:
    """Entries of a page: a box of doubles and a pointer each."""
    return page_bytes // (16 * dims + 8)


def level_sizes(leaves: int, f_max: int, height: int | None = None) -> list[int]:
    """Nodes of each level from leaves to root; one leaf is a root by itself.

    With a ``height`` the root holds whatever the level below has, be it more than a page or one node.
    """
    sizes = [leaves]
    while sizes[-1] > 1 if height is None else len(sizes) < height - 1:
        sizes.append(math.ceil(sizes[-1] / f_max))
    return sizes if height is None or height < 2 else [*sizes, 1]
