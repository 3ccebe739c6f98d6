"""Settings and results shared by all component methods."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import DataFrame


class NotConverged(RuntimeError):
    """Raised when max_rounds pass without a fixpoint; carries the trace, never partial labels."""

    def __init__(self, method: str, trace: list[dict[str, Any]]):
        super().__init__(f"{method} did not converge in {len(trace)} rounds")
        self.trace = trace


@dataclass(frozen=True)
class CCConfig:
    """Knobs of the component methods; the defaults are the ones meant for large data.

    hooks            arms of the grandparent method: any of stochastic, aggressive
    stop_on          gf (stop when grandparents are stable) or f (one round later)
    direction        pull: all edges each round; push: only neighbours of changed rows; auto: by densities
    push_threshold   changed share below which auto pushes, if the product is then sparse too
    first_round      monotone, strict or dense guard of the star method's first round
    use_sparsity     retire finished stars (star method)
    lemma2           unconditional hooks only onto non-stars
    tie              min, max or any: which unconditional target wins
    mask_mode        pre: filter before the product; post: after it; auto: by the share of stars
    hot_factor       a parent asked for more than this many times the mean rows a partition is broadcast
    max_hot          at most so many parents are broadcast (the size bound of the broadcast)
    dedupe           ask each distinct parent once
    prune_every      drop edges of retired components every so many rounds (0: never)
    buckets          0: plain files; else state and edges are bucketed tables of so many buckets;
                     None: as many as it takes for bucket_rows edges in each, at least one a core, 0 if one holds all
    bucket_rows      edges a bucket (8 million: some 128 MB)
    """

    hooks: frozenset[str] = frozenset({"stochastic", "aggressive"})
    stop_on: str = "gf"
    direction: str = "auto"
    push_threshold: float = 0.1
    first_round: str = "monotone"
    use_sparsity: bool = True
    lemma2: bool = True
    tie: str = "min"
    mask_mode: str = "auto"
    hot_factor: float = 0.0
    max_hot: int = 10_000
    dedupe: bool = False
    prune_every: int = 2
    buckets: int | None = None
    bucket_rows: int = 8_000_000
    max_rounds: int = 200


@dataclass
class CCResult:
    """labels(id, component), the number of rounds, one trace row a round, the last forest."""

    labels: DataFrame
    rounds: int
    trace: list[dict[str, Any]] = field(default_factory=list)
    state: DataFrame | None = None
