"""Configuration of a run generator."""

from __future__ import annotations

from dataclasses import dataclass, replace

METHODS = ("single_heap", "dual_heap", "chunk_sort", "natural")
SETUPS = ("both", "lookahead", "gap", "none")
PLACEMENTS = ("random", "mean", "median", "alternate", "useful", "balancing")
RELEASES = ("random", "alternate", "useful", "balancing", "min_distance")
UNITS = ("records", "bytes")
SEGMENTS = ("low", "in_low", "in_up", "up")
#: Segments whose records are released in falling order.
FALLING = ("low", "in_up")


@dataclass(frozen=True)
class RunConfig:
    """Memory covers both heaps, the look-ahead and the gap buffer, in records or in bytes of data.

    In bytes the heaps never hold more than their share, unless one record alone is larger; a buffer may go over
    its share by the record that fills it.
    """

    memory: int
    setup: str = "both"
    buffer_share: float = 0.02
    gap_fraction: float = 0.5
    placement: str = "mean"
    release: str = "random"
    seed: int = 42
    separation: bool = True
    release_batch: int = 1
    gap_streams: int = 2
    gap_init: str = "late"
    ascending: bool = True
    nulls: str = "first"
    lookahead: int | None = None
    gap: int | None = None
    memory_unit: str = "records"

    def __post_init__(self):
        for value, known in ((self.setup, SETUPS), (self.placement, PLACEMENTS), (self.release, RELEASES), (self.nulls, ("first", "last")), (self.gap_init, ("late", "early")), (self.gap_streams, (1, 2)), (self.memory_unit, UNITS)):
            if value not in known:
                raise ValueError(f"{value!r} is none of {known}")
        if self.memory < 2:
            raise ValueError("a run generator needs memory for two records at least")
        if not 0 <= self.buffer_share < 1 or not 0 <= self.gap_fraction <= 1:
            raise ValueError("buffer_share has to be in [0, 1), gap_fraction in [0, 1]")
        if self.release_batch < 1:
            raise ValueError("release_batch has to be 1 at least")
        if self.heap_size() < 2:
            raise ValueError("the buffers leave no memory for the heaps")

    def buffers(self) -> tuple[int, int]:
        """Look-ahead and gap buffer in units of memory; a gap buffer of less than two is off."""
        total = round(self.memory * self.buffer_share)
        gap = {"both": round(total * self.gap_fraction), "gap": total}.get(self.setup, 0)
        ahead = {"both": total - gap, "lookahead": total}.get(self.setup, 0)
        if self.setup in ("both", "lookahead"):
            ahead = max(1, ahead)
        ahead = self.lookahead if self.lookahead is not None else ahead
        gap = self.gap if self.gap is not None else gap
        return ahead, gap if gap >= 2 else 0

    def heap_size(self) -> int:
        """What both heaps hold together."""
        return self.memory - sum(self.buffers())

    def with_(self, **changes) -> RunConfig:
        return replace(self, **changes)


def named(name: str, memory: int, **changes) -> RunConfig:
    """Configurations that the evaluation names: 1 suits random input, 2 mixed input, 3 both well enough."""
    base = {
        "cfg1": {"setup": "lookahead", "buffer_share": 0.002},
        "cfg2": {"setup": "both", "buffer_share": 0.2},
        "cfg3": {"setup": "both", "buffer_share": 0.02},
    }[name]
    return RunConfig(memory, placement="mean", **base | changes)
