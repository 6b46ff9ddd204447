"""Which strategy a problem's size asks for; nothing here touches data."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Plan:
    assign: str
    search: str
    far: str
    partitions: int


def choose(n: int, d: int, k: int, z: int, m: int, *, cores: int = 8, host_points: int = 4000, unroll: int = 24, top_rows: int = 100_000) -> Plan:
    """``assign``: unrolled literals for few centres, else an Arrow kernel. ``search``: on one host while the
    sketch is small, else its candidates over tasks. ``far``: top-k, or a histogram first. ``partitions``: about 128 MB of points each."""
    size = n * (8 * d + 24)
    return Plan(
        "literal" if k * d <= unroll else "arrow",
        "local" if m <= host_points else "candidates",
        "top" if z <= top_rows else "histogram",
        max(1, min(100_000, max(cores if n > 50_000 else 1, -(-size // (128 << 20))))),
    )
