"""Which plan to use."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Delivery:
    """sink: files (records must lie in order), host (one consumer pulls) or virtual (order without moving)."""

    sink: str
    record_bytes: float
    key_bytes: float
    sites: int


def moved_bytes(plan: str, d: Delivery) -> float:
    """Bytes that cross the all-to-all network for each record."""
    sequence = 2 if d.sites <= 32_767 else 4
    if plan == "krs":
        return d.key_bytes + sequence + (d.record_bytes + sequence if d.sink == "files" else 0)
    return d.record_bytes


def choose(d: Delivery) -> str:
    """krs where delivery leaves records at their sites; for files, records move anyhow and rrs moves least."""
    return min(("krs", "rrs"), key=lambda p: moved_bytes(p, d))
