"""Settings of indexes, relaxation and clusters; defaults are those of the experiments."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class IndexConfig:
    """levels: longest label path held; buckets: of frequency; hashes, bits: of each filter (bits a power of two)."""

    levels: int = 3
    buckets: int = 4
    hashes: int = 4
    bits: int = 1024
    policy: str = "ceil_rank"
    val_merge: str = "weighted"

    def __post_init__(self) -> None:
        if self.bits & (self.bits - 1) or self.bits < self.hashes:
            raise ValueError("bits must be a power of two and not below hashes")


@dataclass(frozen=True)
class RelaxConfig:
    """k: results wanted; axis_cost: units of loosening an axis; max_dist, max_backtracks: of the greedy search; walks: of the random walks."""

    k: int = 20
    axis_cost: int = 1
    max_dist: float | None = 0.75
    max_backtracks: int = 8
    walks: int = 3
    early_x: int = 1
    count_mode: str = "incremental"


@dataclass(frozen=True)
class ClusterConfig:
    clusters: int = 8
    eps: float = 0.05
    max_docs: int = 50
    max_fpr: float = 0.2
    min_docs: int = 10
    iterations: int = 10
    sample: int = 120
