"""All parameters of a tree and its upkeep, checked once."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

CHOICES = {
    "pivots": ("spread", "random"),
    "objective": ("stddev", "mean", "min"),
    "cut": ("median", "approx", "zero"),
    "form": ("printed", "centred", "plain"),
    "reference": ("previous", "indexed"),
    "granularity": ("batch", "object"),
    "policy": ("migrate", "threshold", "frozen", "eager", "rebuild"),
    "candidates": ("last_update", "since_rebuild"),
    "benefit": ("plain", "ratio"),
    "insert_guard": ("correctness", "confidence"),
    "boundary": ("strict", "mirrored"),
    "scope": ("below", "root"),
    "roll_up": ("paths", "levels", "balanced"),
    "rule": ("plane", "ball"),
}


@dataclass(frozen=True)
class TreeConfig:
    """``pairs`` None scores every disjoint pair; ``sample`` None scores on all members."""

    ws: int = 20
    shift: int = 1
    metric: str = "erp"
    gap: int = 0
    min_split: int = 8
    rule: str = "plane"
    pivots: str = "spread"
    objective: str = "stddev"
    pairs: int | None = 16
    sample: int | None = None
    near: int = 4
    cut: str = "median"
    tau1: float = 0.8
    tau2: float = 16.8
    slope: float = 1 / 32
    form: str = "printed"
    safe: bool = False
    reference: str = "previous"
    granularity: str = "batch"
    policy: str = "threshold"
    conf_floor: float = 0.9
    benefit_floor: float = 1.0
    exclude_root: bool = True
    candidates: str = "last_update"
    benefit: str = "plain"
    max_fraction: float = 1.0
    insert_guard: str = "correctness"
    boundary: str = "strict"
    scope: str = "below"
    roll_up: str = "paths"
    k: int | str = "10%"
    seed: int = 0
    local_cap: int = 50_000
    extra: dict = field(default_factory=dict, compare=False)

    def __post_init__(self):
        for name, known in CHOICES.items():
            if getattr(self, name) not in known:
                raise ValueError(f"{name} must be one of {known}, not {getattr(self, name)!r}")
        if self.min_split < 4:
            raise ValueError("min_split must be 4 or more, so that both sides can hold two pivots")
        if self.ws < 1 or self.shift < 1 or self.near < 1 or self.local_cap < self.min_split:
            raise ValueError("ws, shift and near must be positive, and local_cap no less than min_split")
        if not 0 <= self.conf_floor <= 1 or self.benefit_floor < 0 or not 0 < self.max_fraction <= 1:
            raise ValueError("conf_floor and max_fraction are shares, benefit_floor isn't negative")
        if self.tau1 > self.tau2 or self.slope < 0:
            raise ValueError("tau1 must not exceed tau2, and slope not be negative")

    def with_(self, **changes) -> TreeConfig:
        return replace(self, **changes)

    def neighbours(self, n: int) -> int:
        """k for n objects: a number, or a share of the objects and at least one."""
        if isinstance(self.k, str):
            return max(1, int(float(self.k.rstrip("%")) / 100 * n))
        return self.k
