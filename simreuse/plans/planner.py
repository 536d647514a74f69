"""Choices that depend on measured sizes."""

from __future__ import annotations

from dataclasses import dataclass

from simreuse.functions import cost


@dataclass(frozen=True)
class Choice:
    reuse: bool
    lookup: str
    keep_assignments: str


def choose(n_rows: int, n_blocks: int, n_planes: int, filters: int, sub_len: int, r_c: float, broadcast_bytes: int = 256 << 20, memory_bytes: int = 64 << 30) -> Choice:
    """Exact product where no gain is predicted; broadcast, and kept ids, where they fit."""
    pays = cost.forward(n_planes, filters, r_c, sub_len) < 1
    table = r_c * n_rows * n_blocks * (8 * filters + 32)
    return Choice(pays, "broadcast" if table <= broadcast_bytes else "shuffle", "persist" if 8 * n_rows * n_blocks <= memory_bytes else "recompute")
