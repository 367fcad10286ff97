"""Parameters of a search and their defaults."""

from __future__ import annotations

from dataclasses import dataclass

DIRECTIONS = ("top_down", "bottom_up", "auto", "mixed")
RULES = ("unvisited_vertices", "unvisited_edges", "always_down", "always_up", "alpha_beta")
POLICIES = ("none", "first_hit", "staggered", "round_trip")
LAYOUTS = ("edge_list", "skip_list", "coarse_index")
EXCHANGES = ("pipelined", "bulk")


@dataclass(frozen=True)
class SearchConfig:
    """What a level-synchronous search may vary; every choice gives the same canonical tree (``tie='min'``)."""

    direction: str = "auto"
    heuristic: str = "unvisited_vertices"
    switch_ratio: float = 1.0
    alpha: float = 14.0
    beta: float = 24.0
    probe_policy: str = "first_hit"
    #: Strands of a list that advance together (``staggered``), probes under way at once (``round_trip``).
    strands: int = 4
    in_flight: int = 4
    layout: str = "coarse_index"
    exchange: str = "pipelined"
    #: Candidates of one vertex are combined before the exchange.
    combine: bool = True
    tie: str = "min"
    pivot_degree: int = 16
    max_level: int | None = None
    #: Frontier edges up to which a level of the coarse index is two look-ups by literal keys.
    index_literals: int = 1024
    #: Largest id (a bit each) up to which vertex sets are broadcast as words; beyond it sets are joined.
    bitmap_bits: int = 1 << 27
    #: New vertices up to which a level's rows come to the driver instead of a checkpoint.
    driver_rows: int = 1 << 16
    #: Ask the executed plans how many rows each level read.
    measure: bool = False

    def __post_init__(self):
        for value, allowed in ((self.direction, DIRECTIONS), (self.heuristic, RULES), (self.probe_policy, POLICIES), (self.layout, LAYOUTS), (self.exchange, EXCHANGES), (self.tie, ("min", "any"))):
            if value not in allowed:
                raise ValueError(f"{value!r} is none of {allowed}")
