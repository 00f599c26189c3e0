
from __future__ import annotations

from dataclasses import dataclass

from gridjoin.functions.mapping import GridMapping


@dataclass(frozen=True)
class JoinConfig:
    """``mapping``: adaptive, square, optimal or a mapping. ``stats``: exact, or sampled by ``controller_shard`` (with ``failover``,
    (place, shard): from there on another shard decides). ``pad``: virtual, stored or off. ``groups``: single, binary or largest.
    ``policy``: paper, eager or oracle (both look at every ``every``-th part of the input) or never. ``memory_budget``: rows that a
    joiner can hold; above it, copies go through files. ``service``: time to work on a row, by the time between arrivals."""

    joiners: int = 16
    mapping: str | GridMapping = "adaptive"
    initial: str | GridMapping = "square"
    eps: float = 1.0
    warmup: float = 0.01
    search: str = "spectrum-then-neighbours"
    stats: str = "exact"
    controller_shard: int = 0
    failover: tuple[int, int] | None = None
    left_size: float = 1.0
    right_size: float = 1.0
    pad: str = "virtual"
    groups: str = "single"
    capacity: float | None = None
    memory_budget: float | None = None
    protocol: str = "nonblocking"
    relocation: str = "local"
    move_rate: float = 2.0
    service: float = 0.25
    signal_lag: tuple[int, ...] = (0,)
    policy: str = "paper"
    every: int = 1000
    local: str = "auto"
    seed: int = 42

    def warmup_rows(self, total: int) -> int:
        """A share of the input, or a number of rows."""
        return int(self.warmup * total) if self.warmup < 1 else int(self.warmup)
