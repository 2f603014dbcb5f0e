"""Parameters of the maximisers and of the engine."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class ImParams:
    """Defaults are those of the experiments: k = 50, epsilon = 0.01, delta = 1/n (None)."""

    k: int = 50
    epsilon: float = 0.01
    delta: float | None = None
    model: str = "ic"
    generator: str = "bfs"  # bfs: a coin an edge; subset: jumps over failed coins
    greedy: str = "block"  # block, step or seq
    shards: int | None = None
    block: int = 2048
    seed: int = 42
    coin: str = "xx64"  # md5: the same samples in plain SQL
    plan: str = "auto"
    delta_mode: str = "corrected"
    max_rr: int = 50_000_000


@dataclass(frozen=True)
class EngineConf:
    #: Bytes of the compressed graph (4 an edge, 12 if edges of one head differ in probability) up to which it is sent to every
    #: task; beyond, it stays partitioned.
    broadcast_limit: int = 192 << 20
    #: Candidates whose marginal coverage the driver may hold (16 bytes each); beyond, it stays a table.
    driver_nodes: int = 20_000_000
    #: Rows that the gather-all baseline may bring to one place.
    gather_limit: int = 20_000_000
    #: Distinct block patterns that the driver reads in a round, a quarter of what all shards may send; beyond, the block is halved.
    max_patterns: int = 200_000
    #: Sets that hold one element up to which its list is kept in one row; beyond, incidence rows are not grouped.
    list_limit: int = 1_000_000


CONF = EngineConf()
