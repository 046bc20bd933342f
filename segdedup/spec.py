"""Parameters: cut thresholds and run configurations."""

from __future__ import annotations

from dataclasses import dataclass, replace

# Thresholds for a mean of 4096 units; others scale in proportion.
STANDARD_MEAN, STANDARD_MIN, STANDARD_MAX, STANDARD_PRIMARY, STANDARD_SECONDARY = 4096, 1856, 11299, 2179, 1099


@dataclass(frozen=True)
class CutSpec:
    """Thresholds of a two-threshold two-divisor cutter; ``secondary`` None: one divisor only."""

    least: int
    most: int
    primary: int
    secondary: int | None = None

    def __post_init__(self):
        if not 1 <= self.least <= self.most or self.primary < 1:
            raise ValueError(f"no usable thresholds: {self}")

    @classmethod
    def from_mean(cls, mean: int) -> CutSpec:
        """Standard thresholds scaled to a mean; a primary divisor that the secondary divides moves up by one."""
        least, most, primary, secondary = (max(1, round(x * mean / STANDARD_MEAN)) for x in (STANDARD_MIN, STANDARD_MAX, STANDARD_PRIMARY, STANDARD_SECONDARY))
        if secondary > 1 and primary % secondary == 0:
            primary += 1
        return cls(least, most, primary, secondary)

    @classmethod
    def for_segments(cls, segment_bytes: int, chunk_bytes: int) -> CutSpec:
        return cls.from_mean(max(1, round(segment_bytes / chunk_bytes)))

    def single_divisor(self) -> CutSpec:
        return replace(self, secondary=None)


@dataclass(frozen=True)
class Profile:
    """Sizes that keep the number of hooks per segment on data of another scale."""

    chunk_mean: int
    segment_bytes: int
    bits: int

    @property
    def chunks(self) -> CutSpec:
        return CutSpec.from_mean(self.chunk_mean)

    @property
    def segments(self) -> CutSpec:
        return CutSpec.for_segments(self.segment_bytes, self.chunk_mean)


PROFILES = {
    "paper": Profile(4096, 10 << 20, 6),
    "medium": Profile(256, 64 << 10, 4),
    "small": Profile(128, 8 << 10, 2),
    "tiny": Profile(64, 2 << 10, 1),
}


@dataclass(frozen=True)
class RunConfig:
    """The knobs of one simulated run; ids_per_hook None: no cap."""

    segmentation: str = "variable"
    segments: CutSpec = CutSpec.from_mean(2560)
    goal_bytes: int = 10 << 20
    bits: int = 6
    max_champions: int = 10
    ids_per_hook: int | None = 1
    carry_previous: bool = False
    key_bytes: int | None = None
    chunk_mean: int = 4096
    local_compression: float = 2.0

    def __post_init__(self):
        if self.segmentation not in ("variable", "fixed"):
            raise ValueError(f"segmentation is variable or fixed, not {self.segmentation}")
        if self.bits < 0 or self.max_champions < 0 or (self.ids_per_hook is not None and self.ids_per_hook < 1):
            raise ValueError(f"no usable configuration: {self}")
