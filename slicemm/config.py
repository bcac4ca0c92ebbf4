"""Settings of the engine, by value type, as calibration leaves them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace


@dataclass(frozen=True)
class EngineConfig:
    """Slice heights, strip width and decision limits.

    m_r, n_r: rows of a left and of a right slice; k_c: columns of a strip; buckets: density classes;
    min_dense: least dense multiplications for which the dense route pays;
    min_products: partial products below which a plain join-aggregate is taken without laying anything out (0: never); sparse_ratio: share of sparse work below which
    everything goes dense; full_ratio: share of M*K*N above which the plain block product is taken; band: rows of a shuffle
    tile; ablate: ideas to switch off (pairwise, skipping, order, fallback, buckets).
    """

    m_r: int = 12
    n_r: int = 16
    k_c: int = 64
    buckets: int = 100
    min_dense: float = 0.0
    min_products: int = 0
    sparse_ratio: float = 0.1
    full_ratio: float = 0.8
    band: int = 1024
    capacity: str = "full"
    estimator: str = "expected"
    dtype: str = "double"
    ablate: frozenset = field(default_factory=frozenset)

    def fitted(self, inner: int) -> EngineConfig:
        """k_c halved while half of it still covers the common dimension: a wide strip would make full rows look sparse."""
        k = self.k_c
        while k // 2 >= max(1, inner):
            k //= 2
        return replace(self, k_c=k)


def register_tile(dtype: str = "double") -> tuple[int, int]:
    """Slice heights that fill 32 vector registers of 512 bits; on Spark they are the grain of decisions."""
    return (12, 32) if dtype == "float" else (12, 16)
