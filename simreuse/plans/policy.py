"""Ranges of block length and number of planes, the list of settings to try, and when to move on."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from simreuse.config import ConvSpec
from simreuse.functions import cost


def length_range(spec: ConvSpec, is_first: bool) -> tuple[int, int]:
    """From the kernel width to the kernel width times the rounded-up root of the channels.

    Layers after the first start at the squared width when that is under ten. The upper end never lies below.
    """
    low = spec.k_w * spec.k_w if not is_first and spec.k_w * spec.k_w < 10 else spec.k_w
    return low, max(low, (math.isqrt(spec.in_c - 1) + 1) * spec.k_w)


def plane_range(n_rows: int, floor: float = 0.01) -> tuple[int, int]:
    """Least number of planes with more than ``floor`` of the rows as ids, greatest with fewer ids than rows."""
    low = next(h for h in range(64) if 2**h > floor * n_rows)
    high = max((h for h in range(64) if 2**h < n_rows), default=0)
    return max(1, low), max(1, low, high)


def length_grid(spec: ConvSpec, is_first: bool) -> list[int]:
    """Divisors of the row length inside the range, and its ends, descending."""
    low, high = length_range(spec, is_first)
    return sorted({low, high, *[x for x in range(low, high + 1) if spec.row_len % x == 0]}, reverse=True)


def plane_grid(n_rows: int, floor: float = 0.01) -> list[int]:
    low, high = plane_range(n_rows, floor)
    return list(range(low, high + 1))


def candidates(lengths: Sequence[int], planes: Sequence[int], filters: int) -> list[tuple[int, int]]:
    """Settings from the coarsest (longest blocks, fewest planes) to the finest, the cheaper step first."""
    i = j = 0
    out = [(lengths[0], planes[0])]
    while i + 1 < len(lengths) or j + 1 < len(planes):
        by_len = cost.delta_len(lengths[i], lengths[i + 1]) if i + 1 < len(lengths) else math.inf
        by_planes = cost.delta_planes(planes[j], planes[j + 1], filters) if j + 1 < len(planes) else math.inf
        if by_len <= by_planes:
            i += 1
        else:
            j += 1
        out.append((lengths[i], planes[j]))
    return out


def pick_next(n_candidates: int, current: int, probe: Callable[[int], float], on_exhausted: str = "last") -> int:
    """The first later setting that helps enough on the probe batch.

    Under 0.5 a setting must reach 1.5 times the present accuracy, from 0.5 on 0.1 more; else the first one with 1.1
    times; else the last one, or the present one with ``on_exhausted='stop'``.
    """
    if current + 1 >= n_candidates:
        return current
    now = probe(current)
    seen = []
    for k in range(current + 1, n_candidates):
        a = probe(k)
        seen.append(a)
        if (now < 0.5 and a > 0 and a >= 1.5 * now - 1e-12) or (now >= 0.5 and a - now >= 0.1 - 1e-12):
            return k
    for k, a in enumerate(seen, current + 1):
        if now > 0 and a >= 1.1 * now - 1e-12:
            return k
    return n_candidates - 1 if on_exhausted == "last" else current


@dataclass
class Plateau:
    """Tells when the smoothed loss has stopped falling for ``patience`` steps."""

    patience: int = 5
    min_delta: float = 1e-3
    smooth: float = 0.5
    best: float = math.inf
    value: float | None = None
    waited: int = 0

    def update(self, loss: float) -> bool:
        self.value = loss if self.value is None else self.smooth * self.value + (1 - self.smooth) * loss
        if self.value < self.best - self.min_delta:
            self.best, self.waited = self.value, 0
        else:
            self.waited += 1
        return self.waited >= self.patience

    def reset(self) -> None:
        self.best, self.value, self.waited = math.inf, None, 0


@dataclass
class Schedule:
    """Candidate lists of several layers that advance together or one after another."""

    lists: list[list[tuple[int, int]]]
    advance: str = "lockstep"
    at: list[int] = field(default_factory=list)

    def __post_init__(self):
        self.at = self.at or [0] * len(self.lists)

    def settings(self, step: int | None = None) -> list[tuple[int, int]]:
        at = self.positions(step)
        return [x[i] for x, i in zip(self.lists, at)]

    def __len__(self) -> int:
        return max(map(len, self.lists)) if self.advance == "lockstep" else sum(len(x) - 1 for x in self.lists) + 1

    def positions(self, step: int | None) -> list[int]:
        if step is None:
            return list(self.at)
        if self.advance == "lockstep":
            return [min(step, len(x) - 1) for x in self.lists]
        out = []
        for x in self.lists:
            out.append(min(step, len(x) - 1))
            step -= out[-1]
        return out


@dataclass
class ReuseSwitch:
    """Cross-batch reuse is on until the loss first stops falling, and off from then on."""

    plateau: Plateau
    on: bool = True

    def update(self, loss: float) -> bool:
        if self.on and self.plateau.update(loss):
            self.on = False
        return self.on
