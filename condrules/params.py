"""Parameters of discovery, and presets for the experiment workloads."""

from __future__ import annotations

from dataclasses import dataclass, replace

# Critical points of the chi-squared distribution, one degree of freedom.
CHI2_CRITICAL = {0.90: 2.7055, 0.95: 3.8415, 0.99: 6.6349, 0.999: 10.8276}
# Maximum inconsistency by rate of injected errors.
INCONSISTENCY_BY_RATE = {0.1: 0.025, 0.2: 0.05, 0.3: 0.1, 0.4: 0.15, 0.5: 0.2}


@dataclass(frozen=True)
class DiscoveryParams:
    """Everything that discovery can be told; see the README for silent choices."""

    combo_size: int = 4
    min_strength: float = 0.5
    max_overlap: float = 0.85
    difference: int = 1
    overlap_against: str = "preceding"  # or "kept"
    min_support: float = 0.03
    max_inconsistency: float = 0.05
    check_every: int = 2000
    dense_checks: int = 100  # checkpoints that come after every ``check_every`` rows
    check_growth: float = 1.1  # growth of the rows between later ones; 1: always after ``check_every`` rows
    top_k: int = 2
    confidence: float = 0.99
    use_chi2: bool = True
    use_penalty: bool = True
    prune_by_strength: bool = True
    prune_by_overlap: bool = True
    stability_window: int = 10
    stability_threshold: float | None = 0.025  # None: every row is examined
    stability_sd: str = "population"  # or "sample"
    inherit_history: bool = True
    cascade: bool = False
    instantiate: str = "cross"  # or "observed": only combinations of constants that some row has
    min_conviction: float = 5.0
    conviction_counts: str = "adjusted"  # for an expected share ``noise`` of wrong values; or "raw", or "live" with penalties
    noise: float = 0.0
    filter_counts: str = "stop"  # or "full"
    generalization: str = "validated"  # or "literal", "none"
    allow_rhs_wildcard: bool = True
    seed: int = 7
    order: str = "hash"  # or "natural"

    @property
    def critical(self) -> float:
        return CHI2_CRITICAL[self.confidence]

    def but(self, **changes) -> DiscoveryParams:
        return replace(self, **changes)


PRESETS = {
    "grants": DiscoveryParams(min_support=0.05, check_every=200),
    "manifest": DiscoveryParams(min_support=0.02, check_every=1000),
    "operations": DiscoveryParams(min_support=0.03, check_every=2000),
    # the given tables' narrow relation has few values in an attribute, so its strengths are low under noise
    "operations_weak": DiscoveryParams(min_support=0.03, check_every=2000, min_strength=0.05),
    "smoke": DiscoveryParams(min_support=0.03, check_every=200),
    "worked_example": DiscoveryParams(min_support=0.20, check_every=8),
    "clean": DiscoveryParams(min_support=0.03, check_every=2000, max_inconsistency=0.01, conviction_counts="raw"),
}


def for_rate(preset: str, rate: float) -> DiscoveryParams:
    """A preset with the inconsistency bound that belongs to an injected rate, and with that noise."""
    return PRESETS[preset].but(max_inconsistency=INCONSISTENCY_BY_RATE[round(rate, 1)], noise=rate)
