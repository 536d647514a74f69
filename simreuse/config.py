"""Static shapes of a layer and the knobs of reuse."""

from __future__ import annotations

from dataclasses import dataclass, replace


@dataclass(frozen=True)
class ConvSpec:
    """Sizes of a convolution layer: input, kernel, stride, filters and the order of a patch's elements."""

    in_w: int
    in_h: int = 1
    in_c: int = 1
    k_w: int = 1
    k_h: int = 1
    stride: int = 1
    filters: int = 1
    layout: str = "channel_first"

    def __post_init__(self):
        if self.layout not in ("channel_first", "channel_last"):
            raise ValueError(self.layout)
        if self.k_w > self.in_w or self.k_h > self.in_h or min(self.in_w, self.in_h, self.in_c, self.k_w, self.k_h, self.stride) < 1:
            raise ValueError("the kernel must fit into the input")

    @property
    def out_w(self) -> int:
        return (self.in_w - self.k_w) // self.stride + 1

    @property
    def out_h(self) -> int:
        return (self.in_h - self.k_h) // self.stride + 1

    @property
    def row_len(self) -> int:
        return self.in_c * self.k_h * self.k_w

    @property
    def cells(self) -> int:
        return self.in_w * self.in_h * self.in_c

    @property
    def rows_per_input(self) -> int:
        return self.out_w * self.out_h

    def index(self) -> list[list[int]]:
        """For each patch, the positions of its elements in an input stored channel by channel, then row by row."""
        out = []
        for y in range(0, self.out_h * self.stride, self.stride):
            for x in range(0, self.out_w * self.stride, self.stride):
                at = lambda c, j, i: (c * self.in_h + y + j) * self.in_w + x + i  # noqa: B023, E731
                if self.layout == "channel_first":
                    out.append([at(c, j, i) for c in range(self.in_c) for j in range(self.k_h) for i in range(self.k_w)])
                else:
                    out.append([at(c, j, i) for j in range(self.k_h) for i in range(self.k_w) for c in range(self.in_c)])
        return out


@dataclass(frozen=True)
class ReuseConfig:
    """How rows are grouped and what stands for a group."""

    sub_len: int
    n_planes: int = 8
    seed: str = "planes"
    scope: str = "batch"  # input, batch or across
    representative: str = "centroid"  # or first
    clusterer: str = "hash"  # kmeans or random
    weight_policy: str = "stale"  # versioned or refresh
    lookup: str = "auto"  # broadcast or shuffle
    broadcast_bytes: int = 256 << 20
    chunks: int = 0  # of a lookup by exchange, each held by one task; 0: four for each shuffle partition

    def __post_init__(self):
        for value, allowed in ((self.scope, ("input", "batch", "across")), (self.representative, ("centroid", "first")), (self.clusterer, ("hash", "kmeans", "random")), (self.weight_policy, ("stale", "versioned", "refresh")), (self.lookup, ("auto", "broadcast", "shuffle"))):
            if value not in allowed:
                raise ValueError(f"{value} is not one of {allowed}")
        if not 1 <= self.n_planes <= 62 or self.sub_len < 1:
            raise ValueError("1 to 62 planes and a positive length are allowed")

    def with_(self, **changes) -> ReuseConfig:
        return replace(self, **changes)

    def blocks(self, row_len: int) -> list[tuple[int, int]]:
        """(start, end) of each block of a row; the last one may be shorter."""
        return [(a, min(a + self.sub_len, row_len)) for a in range(0, row_len, self.sub_len)]


def default_config(spec: ConvSpec, **changes) -> ReuseConfig:
    """Blocks of one channel group and single-batch scope."""
    return ReuseConfig(sub_len=changes.pop("sub_len", spec.in_c), **changes)
