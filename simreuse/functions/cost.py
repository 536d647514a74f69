"""Multiply-add counts of exact and reusing layers, relative to one exact forward product unless noted."""

from __future__ import annotations


def dense_forward() -> float:
    return 1.0


def dense_backward() -> float:
    return 2.0


def forward(n_planes: int, filters: int, r_c: float, sub_len: int | None = None, reuse_rate: float = 0.0, hashing: bool = True) -> float:
    """Hashing, products of the remaining groups and, for blocks, the additions of partial outputs."""
    return (n_planes / filters if hashing else 0.0) + (1 - reuse_rate) * r_c + (1 / sub_len if sub_len else 0.0)


def weight_grad(r_c: float, row_len: int, sub_len: int | None = None, form: str = "summed") -> float:
    """Grouping of deltas and products of groups. ``printed`` counts the grouping once, ``summed`` once for each block."""
    grouping = (1 - r_c) / row_len
    if form == "summed" and sub_len:
        grouping = (1 - r_c) / sub_len
    return grouping + r_c


def input_delta(r_c: float, sub_len: int, shared_grouping: bool = False) -> float:
    return r_c + (0.0 if shared_grouping else (1 - r_c) / sub_len)


def step_ratio(n_planes: int, filters: int, r_c: float, row_len: int, sub_len: int, reuse_rate: float = 0.0) -> float:
    """A training step against the exact one, when both backward products share one grouping."""
    return (forward(n_planes, filters, r_c, sub_len, reuse_rate) + weight_grad(r_c, row_len, sub_len) + input_delta(r_c, sub_len, True)) / 3


def hashing_pays(n_planes: int, filters: int, r_c: float, margin: float = 1.0) -> bool:
    """Hashing is worth it when its share lies well under what the groups save."""
    return n_planes < margin * filters * (1 - r_c)


def expected_time(n_planes: int, filters: int, r_c: float, sub_len: int, unit: float = 1.0) -> float:
    return unit * forward(n_planes, filters, r_c, sub_len)


def delta_len(longer: int, shorter: int) -> float:
    return 1 / shorter - 1 / longer


def delta_planes(fewer: int, more: int, filters: int) -> float:
    return (more - fewer) / filters
