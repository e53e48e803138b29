"""How a join runs."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class JoinConfig:
    """Thresholds, filters and the verifier of a join; every sound choice returns the same pairs.

    ``tau``: a pair is similar where its probability, rounded to 9 digits, is over tau. Filters leave a margin of 1e-9
    and pass anything closer on to verification.
    """

    k: int
    tau: float
    q: int = 3
    window: str = "position_aware"  # shift_k, all
    occurrence: str = "exact"  # printed, naive_sum: for comparison only
    dependence: str = "auto"  # safe, independent
    qgram_mode: str = "bound"  # count
    use_qgram: bool = True
    use_freq: bool = True
    use_cdf: bool = True
    cdf_use: str = "both"  # lower, upper
    cdf_lower: str = "tight"  # printed
    verifier: str = "trie_lazy"  # naive, trie_full, merged
    early: bool = False
    max_worlds: float = 20000.0
    max_instances: float = 4096.0
    emit_prob: bool = True
    generation: str = "all"  # rarest
    pair_budget: int = 50_000_000

    def __post_init__(self):
        if self.k < 0 or self.q < 1:
            raise ValueError("k must be at least 0 and q at least 1")
        if self.generation not in ("all", "rarest") or self.qgram_mode not in ("bound", "count"):
            raise ValueError("unknown generation or qgram_mode")
        if self.early and self.emit_prob:
            raise ValueError("an early verifier knows no whole probability: set emit_prob=False")

    def but(self, **changes) -> JoinConfig:
        return replace(self, **changes)


#: The configurations that the experiments compare: which filters run before verification.
CONFIGURATIONS = {
    "cascade_full": {},
    "cascade_no_freq": {"use_freq": False},
    "cascade_no_cdf": {"use_cdf": False},
    "cascade_no_qgram": {"use_qgram": False},
    "cascade_naive": {"verifier": "naive"},
}
