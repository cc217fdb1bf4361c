"""Settings of a run, checked when made."""

from __future__ import annotations

from dataclasses import dataclass

#: Counted rows (four longs at most) up to which a side is broadcast: two such sides and the copies made of them pass through the driver at once.
BROADCAST_ROWS = 1 << 17


@dataclass(frozen=True)
class RunConfig:
    """``tie`` min | any, ``direction`` push | hybrid, ``schedule`` chunk | chunk_exact | exponential | literal."""

    beta: float = 0.2
    seed: int = 7
    tie: str = "any"
    direction: str = "push"
    schedule: str = "chunk"
    policy: str = "smallest"  # of claimants under tie any: smallest | arbitrary
    pull_threshold: float = 0.20
    edge_mode: str = "inline"  # inline: edges judged in the rounds | deferred: by a pass over all arcs at the end
    dedup: bool = True
    drop_singletons: bool = True
    renumber: bool = False
    max_levels: int = 64
    cutover_arcs: int = 0
    local_rows: int = 1 << 20  # counted vertices and arcs (16 bytes each) up to which the levels left run in one task; 0: never
    broadcast_rows: int = BROADCAST_ROWS
    hub_salt: int = 1
    compact_vertices: int = 1_000_000  # arcs of done vertices are left out of further rounds once half of more vertices than this are done; -1: never
    allow_large_beta: bool = False

    def __post_init__(self):
        bound = 0.5 if self.tie == "any" else 1.0
        if not 0 < self.beta < 1 or (self.beta >= bound and not self.allow_large_beta):
            raise ValueError(f"beta must be above 0 and below {bound} with tie {self.tie}")
        for name, allowed in {
            "tie": ("min", "any"),
            "direction": ("push", "hybrid"),
            "schedule": ("chunk", "chunk_exact", "exponential", "literal"),
            "policy": ("smallest", "arbitrary"),
            "edge_mode": ("deferred", "inline"),
        }.items():
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}")
        if self.tie == "min" and self.direction == "hybrid":
            raise ValueError("the pull step takes any claimant; it goes with tie any")
