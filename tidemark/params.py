"""Parameters of every stage; each open choice is a field with its default."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class SegmentParams:
    """Adaptive segmentation: window and lag in samples, band factor, behaviour on a change."""

    w: int = 100
    alpha: int = 50
    kappa: float = 0.1
    on_change: str = "slide"
    checkpoints: tuple[str, ...] = ("intra", "inter", "quartile")
    min_gap: int = 1
    fallback_length: int | None = None  # None: 5 x w

    def __post_init__(self):
        if self.w < 3 or self.alpha < 1 or self.kappa < 0 or self.min_gap < 1:
            raise ValueError("w >= 3, alpha >= 1, kappa >= 0 and min_gap >= 1")
        if self.on_change not in ("slide", "grow", "reset") or set(self.checkpoints) - {"intra", "inter", "quartile"}:
            raise ValueError("unknown on_change or checkpoint")

    @property
    def fixed_length(self) -> int:
        return self.fallback_length or 5 * self.w

    @property
    def reach(self) -> int:
        """Samples, itself included, that decide whether a sample is marked."""
        return self.w + self.alpha

    @property
    def thirds(self) -> tuple[tuple[int, int], ...]:
        """Row frames of the three sub-windows, oldest first; the newest has the remainder."""
        t = self.w // 3
        return (-self.w + 1, -self.w + t), (-self.w + t + 1, -self.w + 2 * t), (-self.w + 2 * t + 1, 0)


#: The published setting, and the one for short signals with the same ratio of window to lag.
LONG = SegmentParams()
SHORT = SegmentParams(w=12, alpha=6)


@dataclass(frozen=True)
class ProfileParams:
    """Anchors, fingerprints and class profiles."""

    q: int = 4
    bins: str = "tukey6"
    feature_sets: str = "two"  # "same": one attribute set for both phases
    discretize: bool = True
    lam: float = 1.0
    form: str = "additive"
    eps: float = 1e-9
    mode: str = "batch"
    seeding: str = "binary"
    normalize_seeds: bool = False
    max_iter: int | None = None  # None: until the profiles stay or recur
    ties: str = "first"
