"""Closed forms of RAM, index and rate figures. Sizes in bytes; binary units."""

from __future__ import annotations

GIB, TIB, MIB = 1 << 30, 1 << 40, 1 << 20

# The parameters of the models.
LINK, MANIFEST_ID, CHECK, POINTER, LOAD = 4, 8, 4, 4, 0.7
FULL_ENTRY, FULL_SEEK_S, CHAMPION_SEEK_S, BLOOM_BYTES = 40, 0.004, 0.020, 1
DISK, COMPRESSION = 100 * TIB, 2


def key_bytes() -> float:
    """RAM per hook of a chained hash table with one manifest id per key."""
    return LINK + MANIFEST_ID + CHECK + POINTER / LOAD


def most_unique(chunk: int, disk: float = DISK, compression: float = COMPRESSION) -> float:
    return disk * compression / chunk


def hook_index_ram(chunk: int, rate: float, disk: float = DISK, compression: float = COMPRESSION) -> float:
    return key_bytes() * most_unique(chunk, disk, compression) * rate


def bloom_ram(chunk: int, disk: float = DISK, compression: float = COMPRESSION) -> float:
    return BLOOM_BYTES * most_unique(chunk, disk, compression)


def full_index_size(unique_bytes: float, chunk: int, entry: int = FULL_ENTRY) -> float:
    return unique_bytes / chunk * entry


def full_index_rate(chunk: int, seek: float = FULL_SEEK_S) -> float:
    """Bytes per second when every chunk costs a seek."""
    return chunk / seek


def seek_bound_rate(loads_per_mb: float, drives: int = 1, seek: float = CHAMPION_SEEK_S) -> float:
    """MB per second that loading champions allows."""
    return float("inf") if loads_per_mb == 0 else drives / (loads_per_mb * seek)


def index_reduction(rate: float) -> float:
    return 1 / rate


def manifest_share(chunk: int, entry: int = FULL_ENTRY) -> float:
    """A manifest's size by its segment's."""
    return entry / chunk


def stream_buffers(segment: int, streams: int) -> int:
    return segment * streams


def holding_area(fulls: int, change: float) -> tuple[float, float, float]:
    """(fulls stored, one full more relative to them, and as a share of the new total)."""
    stored = 1 + (fulls - 1) * change
    return stored, 1 / stored, 1 / (stored + 1)


def hooks_per_segment(segment: float, chunk: float, rate: float) -> float:
    return segment / chunk * rate


def rate_for_equal_factor(points: list[tuple[float, float]], factor: float) -> float | None:
    """The size at which a curve of (size, dedup factor) reaches a factor, by straight lines between points."""
    points = sorted(points)
    for (x0, y0), (x1, y1) in zip(points, points[1:]):
        if y0 != y1 and min(y0, y1) <= factor <= max(y0, y1):
            return x0 + (factor - y0) * (x1 - x0) / (y1 - y0)
    return None
