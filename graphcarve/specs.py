"""Choices of the two phases. `as_printed()` is the method as published; the defaults repair its oscillation, collapse and starved remainder."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class CoarsenSpec:
    affinity: str = "sender"  # sender | receiver | common | unit
    damping: bool = True
    update: str = "alternating"  # alternating | sync
    tie: str = "keep"  # keep | min | hash
    stable_fraction: float = 0.95
    max_rounds: int = 20
    top_vertices: int | None = None  # by k if unset
    max_levels: int = 10
    min_top: int | None = None
    min_shrink: float = 0.05
    atom_cap: float | None = 0.25
    split_disconnected: bool = False
    cut_every: int = 4  # rounds between lineage cuts
    match_stalled: bool = True  # match a level that its communities shrink by less than min_shrink

    @staticmethod
    def as_printed() -> CoarsenSpec:
        return CoarsenSpec(update="sync", atom_cap=None, min_top=1, min_shrink=0.0, match_stalled=False)

    def threshold(self, k: int) -> int:
        return min(50_000, self.top_vertices or max(200, 20 * k))


@dataclass(frozen=True)
class CarveSpec:
    score: str = "per_size"  # gain | per_size | exact
    stop: str = "target"  # target | lower
    prefix: str = "last"  # last | best
    disconnected: str = "jump"  # jump | stop
    retarget: bool = True
    last: str = "remainder"  # remainder | carve
    degree_scope: str = "remaining"  # remaining | original
    reuse: bool = True
    start_limit: int | None = None

    @staticmethod
    def as_printed() -> CarveSpec:
        return CarveSpec(score="gain", retarget=False, reuse=False)
