"""Parameters of a lane filter."""

from __future__ import annotations

import math
import random
import warnings
from dataclasses import dataclass


@dataclass(frozen=True)
class FilterSpec:
    """k lanes of 2**slot_bits slots, addressed by sampled bits of records of record_bits bits.

    n_sets: clusters; threshold: least hits that are not small (None: half of the lanes, rounded
    up); weak_winner: what a single best set with few hits does, join or open; mark: always, or
    if_new; mark_margin: least lead of the winner for marking; tie: hash or lowest; fold_to: slots
    after a secondary hash; capacity: records the size was chosen for.
    """

    k: int = 8
    slot_bits: int = 12
    record_bits: int = 512
    n_sets: int = 1
    threshold: int | None = None
    seed: int = 7
    replacement: bool = True
    fold_to: int | None = None
    weak_winner: str = "join"
    mark: str = "always"
    mark_margin: int = 0
    tie: str = "hash"
    capacity: int | None = None

    def __post_init__(self):
        if self.k < 1 or self.slot_bits < 1 or self.record_bits < 1:
            raise ValueError("k, slot_bits and record_bits must be positive")
        if not 1 <= self.n_sets <= 63:
            raise ValueError("n_sets must be 1 to 63: memberships are one long")
        if not self.replacement and self.slot_bits > self.record_bits:
            raise ValueError("cannot draw more bits than a record has without replacement")
        if self.weak_winner not in ("join", "open") or self.mark not in ("always", "if_new") or self.tie not in ("hash", "lowest"):
            raise ValueError("unknown weak_winner, mark or tie")

    @property
    def need(self) -> int:
        return math.ceil(self.k / 2) if self.threshold is None else self.threshold

    @property
    def slots_per_lane(self) -> int:
        return self.fold_to or 2**self.slot_bits

    @property
    def total_slots(self) -> int:
        return self.k * self.slots_per_lane

    @property
    def filter_bits(self) -> int:
        """Bloom bits and memberships."""
        return self.total_slots * (1 + self.n_sets)

    def positions(self) -> list[list[int]]:
        """Sampled bit positions of each lane, fixed by the seed."""
        r = random.Random(self.seed)
        draw = (lambda: [r.randrange(self.record_bits) for _ in range(self.slot_bits)]) if self.replacement else (
            lambda: r.sample(range(self.record_bits), self.slot_bits)
        )
        return [draw() for _ in range(self.k)]

    def check_capacity(self, n: int) -> None:
        if self.capacity is not None and n > self.capacity:
            raise ValueError(f"{n} records exceed the capacity of {self.capacity}")

    def expected_hits(self, distance: float) -> float:
        """Mean hits of a record at this relative distance from a lone earlier one."""
        return self.k * (1 - distance) ** self.slot_bits

    def advise(self, eps: float, delta: float) -> None:
        if self.expected_hits(eps) < self.need:
            warnings.warn(f"isolated pairs at distance {eps} hit {self.expected_hits(eps):.1f} lanes, fewer than {self.need}", stacklevel=2)
        if self.expected_hits(delta) >= self.need:
            warnings.warn(f"far pairs at distance {delta} hit {self.expected_hits(delta):.1f} lanes", stacklevel=2)
