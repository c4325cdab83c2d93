"""Settings of a release series."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class ReleaseConfig:
    """One series of releases: an initial load (step 0) and at most ``updates`` updates.

    mode ``strict`` remembers only what noise has admitted and tests the true backlog again with fresh noise;
    ``printed`` accumulates the noisy counts of pending nodes, as the method is described (see README for why that is
    not private). Established nodes are never demoted in either.
    """

    eps: float = 1.0
    updates: int = 10
    c1: float = 2.0
    c2: float = 2.0
    mode: str = "strict"  # strict | printed
    scheme: str = "mean"  # mean | current
    basis: str = "accumulated"  # accumulated | update
    visit: str = "known"  # known | touched
    carry_held: bool = True
    retain_semi: bool = False
    reuse_alpha: bool = False
    order: str = "coarse_first"  # coarse_first | left_first | seeded
    noise: str = "laplace"  # laplace | geometric | none
    phantoms: str = "enumerate"  # enumerate | binomial | none
    secret: str = "dpset"
    sensitivity: float = 1.0
    allocation: str = "uniform"  # uniform | front_loaded
    first_share: float = 0.5

    def __post_init__(self) -> None:
        if self.eps <= 0 or self.updates < 0:
            raise ValueError("eps must be positive and updates not negative")

    @classmethod
    def printed(cls, **more) -> ReleaseConfig:
        return cls(**({"mode": "printed", "visit": "touched", "retain_semi": True} | more))

    @classmethod
    def exact(cls, **more) -> ReleaseConfig:
        """No noise, thresholds 0, no phantoms: every release is the input itself."""
        return cls(**({"noise": "none", "c1": 0.0, "c2": 0.0, "phantoms": "none"} | more))

    def but(self, **more) -> ReleaseConfig:
        return replace(self, **more)
