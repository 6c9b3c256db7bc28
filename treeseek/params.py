"""All parameters of an index and its queries, in one record."""

from __future__ import annotations

from dataclasses import asdict, dataclass, replace

METHODS = ("text", "graph", "taxo", "roles", "roles_dl")


@dataclass(frozen=True)
class Params:
    method: str = "roles"
    delta_onto: float = 0.5
    delta_doc: float = 0.5
    alpha: float = 0.5
    theta: float = 0.1
    ir: str = "bm25"
    k1: float = 1.2
    b: float = 0.75
    norm: str = "max_keyword"
    ns_agg: str = "max"
    node_agg: str = "max"
    query_agg: str = "sum"
    origin_agg: str = "max"
    strategy: str = "merged"
    turns: str = "free"
    seed_restrictions: bool = True
    semantics: str = "smallest"
    stem: str = "none"
    layout: str = "materialised"
    k: int = 10
    vocab_hops: int = 2
    p_kendall: float = 0.5
    engine: str = "plan"
    max_rounds: int = 64

    def __post_init__(self):
        if self.method not in METHODS:
            raise ValueError(f"method must be one of {METHODS}")
        if not 0 < self.theta < 1:
            raise ValueError("theta must lie between 0 and 1")
        for name in ("delta_onto", "delta_doc", "alpha", "p_kendall"):
            if not 0 <= getattr(self, name) <= 1:
                raise ValueError(f"{name} must lie between 0 and 1")
        if self.k < 1:
            raise ValueError("k must be at least 1")
        if self.engine not in ("plan", "stack"):
            raise ValueError("engine must be 'plan' or 'stack'")
        if self.strategy == "merged" and self.origin_agg != "max":
            raise ValueError("merged expansion is exact for max only; use strategy='per_seed'")

    def but(self, **changes) -> Params:
        return replace(self, **changes)

    def record(self) -> dict:
        return asdict(self)
