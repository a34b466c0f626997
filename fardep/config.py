"""Parameters of the curriculum pipeline, checked once."""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class CurriculumConfig:
    """length: tokens of a chunk; ks: distance thresholds; alpha: weight of the variance; share: kept part; n_docs: chunks
    of a sample (or target_tokens / length); mix: weights of the strategies; ratio: parts of a sample from each domain;
    distinct_docs: no document twice in a sample; parts: pieces of a chunk."""

    length: int = 256
    ks: tuple[int, ...] = ()
    mode: str = "cover"
    alpha: float = 1.0
    beta: float = 4.0
    share: float = 0.5
    n_docs: int = 8
    target_tokens: int | None = None
    mix: dict[str, float] = field(default_factory=lambda: {"mirrored": 0.5, "ordered": 0.5})
    ties: str = "min"
    order: str = "points"
    seed: int = 42
    ratio: dict[str, int] | None = None
    distinct_docs: bool = False
    parts: int = 2

    def __post_init__(self):
        if not self.ks:
            object.__setattr__(self, "ks", tuple(self.length * q // 4 for q in (1, 2, 3)))
        if self.target_tokens:
            object.__setattr__(self, "n_docs", max(1, self.target_tokens // self.length))
        if max(self.ks) >= self.length - 1 or min(self.ks) < 0:
            raise ValueError(f"ks {self.ks} need 0 <= k < length - 1 = {self.length - 1}: no pair is farther apart")
        if not 0 < self.share <= 1 or self.n_docs < 1 or self.length < 2:
            raise ValueError("share in (0, 1], n_docs >= 1 and length >= 2 are needed")
        if self.ratio and self.distinct_docs:
            raise ValueError("ratio and distinct_docs exclude each other")
        if self.parts < 2 or self.parts > self.length:
            raise ValueError("parts between 2 and length are needed")
        if set(self.mix) - {"ordered", "mirrored", "concat"} or sum(self.mix.values()) <= 0 or min(self.mix.values()) < 0:
            raise ValueError("mix gives non-negative weights to ordered, mirrored and concat")


#: Small chunks for tests and SQL oracles; the default tier divides the printed context lengths by 32.
TIER_T = CurriculumConfig(length=64, ks=(16, 32, 48), n_docs=4)
TIER_S = CurriculumConfig(length=256, ks=(64, 128, 192), n_docs=8)
TIER_M = CurriculumConfig(length=1024, ks=(256, 512, 768), n_docs=8)
TIER_L = CurriculumConfig(length=4096, ks=(1024, 2048, 3072), n_docs=16)
