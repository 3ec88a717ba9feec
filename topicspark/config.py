"""Parameters of a topic model and of its training."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class TopicConfig:
    """alpha defaults to 50 / topics; both thresholds to one shared value."""

    topics: int = 10
    alpha: float | None = None
    beta: float = 0.01
    seed: int = 42
    len_threshold: int = 600
    topic_threshold: int = 600
    inclusive: bool = True
    mh_init: int = 2
    max_steps: int = 16
    smoothing: str = "v_beta"
    balance: bool = True

    def __post_init__(self):
        if self.topics < 1 or self.topics > 32767:
            raise ValueError("topics must be 1 to 32767: assignments are 2-byte integers")
        if self.smoothing not in ("v_beta", "beta"):
            raise ValueError("smoothing is v_beta or beta")

    @property
    def a(self) -> float:
        return 50.0 / self.topics if self.alpha is None else self.alpha
