"""Options of a rank."""

from __future__ import annotations

from dataclasses import dataclass, replace

__all__ = ["RankOptions", "replace"]


@dataclass(frozen=True)
class RankOptions:
    damping: float = 0.85
    #: L1 change at which iteration ends
    tol: float = 1e-4
    max_iter: int = 100
    #: exactly so many steps instead, for comparison with SQL
    fixed_iters: int | None = None
    #: pages plus links of a scope that one task solves by itself; larger scopes are iterated as DataFrames
    block_limit: int = 4_000_000


FIXED = RankOptions(fixed_iters=30)
