"""Parameters of a sketch: method, size, hashing, update mode and layout."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

#: method -> (family of cells, update rule, query rule)
METHODS = {
    "row_min": ("row", "add", "min"),
    "flat_min": ("flat", "add", "min"),
    "row_denoised": ("row", "add", "denoised"),
    "row_signed": ("row", "add", "signed"),
    "row_min_cu": ("row", "raise", "min"),
    "flat_min_cu": ("flat", "raise", "min"),
    "row_denoised_cu": ("row", "raise", "denoised"),
    "row_signed_cu": ("row", "raise_signed", "signed"),
    "decay_linear_cu": ("row", "decay_linear", "min"),
    "decay_sqrt_cu": ("row", "decay_sqrt", "min"),
}
#: Methods that query the grid of another one.
SHARED_GRID = {"row_denoised": "row_min", "row_denoised_cu": "row_min_cu"}
COUNTER_BYTES = 4  # of the published accounting; columns hold BIGINT


@dataclass(frozen=True)
class SketchSpec:
    """``w`` counters in each of ``d`` rows (``flat`` methods: one array of ``d * w``)."""

    method: str
    w: int
    d: int = 3
    seed: int = 1
    hash_family: str = "limb"  # "limb": same digits in SQL; "xx64": faster; "table": given cells
    update_mode: str = "token"  # "token", "epoch" or "type"
    layout: str = "global"  # "global", "combine" or "sharded"
    parts: int = 1
    signed_rule: str = "jump"  # "jump" or "bounded"
    cap_with_min: bool | None = None
    dedupe_cells: bool = True
    window_items: int | None = None

    def __post_init__(self) -> None:
        if self.method not in METHODS:
            raise ValueError(f"unknown method {self.method!r}")
        if self.w < 1 or self.d < 1 or self.parts < 1:
            raise ValueError("w, d and parts are at least 1")
        if self.query == "denoised" and self.w < 2:
            raise ValueError("noise removal needs w of 2 or more")
        if self.update == "raise_signed" and self.d % 2 == 0:
            raise ValueError("row_signed_cu keeps whole counters only for odd d")
        if self.layout == "sharded" and self.w < self.parts:
            raise ValueError("each shard needs a column")
        for name, value, known in (("update_mode", self.update_mode, ("token", "epoch", "type")), ("layout", self.layout, ("global", "combine", "sharded")), ("signed_rule", self.signed_rule, ("jump", "bounded")), ("hash_family", self.hash_family, ("limb", "xx64", "table"))):
            if value not in known:
                raise ValueError(f"{name} is one of {known}")

    family = property(lambda self: METHODS[self.method][0])
    update = property(lambda self: METHODS[self.method][1])
    query = property(lambda self: METHODS[self.method][2])
    additive = property(lambda self: self.update == "add")
    signed = property(lambda self: self.query == "signed")
    capped = property(lambda self: self.method == "row_denoised" if self.cap_with_min is None else self.cap_with_min)

    @property
    def width(self) -> int:
        """Columns of a row in one shard; of the whole array for flat methods."""
        w = self.w // self.parts if self.layout == "sharded" else self.w
        return w * self.d if self.family == "flat" else w

    @property
    def window(self) -> int:
        """Stream items in a decay window: the counters of one shard unless given."""
        return self.window_items or self.width * (1 if self.family == "flat" else self.d)

    @property
    def grid(self) -> str:
        """The method whose cells answer this one's queries."""
        return SHARED_GRID.get(self.method, self.method)

    def same_cells(self, other: SketchSpec) -> bool:
        """Whether sketches may be added: same sizes and hashes."""
        key = lambda s: (s.family, s.width, s.d, s.seed, s.hash_family, s.signed, s.layout == "sharded" and s.parts)
        return key(self) == key(other)

    def of(self, method: str, **changes) -> SketchSpec:
        return replace(self, method=method, **changes)

    @classmethod
    def from_error(cls, method: str, eps: float, delta: float, **rest) -> SketchSpec:
        """Sizes that bound the error by ``eps`` with probability 1 - ``delta`` (logs to base 2)."""
        if METHODS[method][2] == "signed":
            return cls(method, math.ceil(2 / eps**2), max(1, math.ceil(math.log2(4 / delta))), **rest)
        return cls(method, math.ceil(2 / eps), max(1, math.ceil(math.log2(1 / delta))), **rest)

    @classmethod
    def blocks(cls, method: str, counters: float, d: int = 3, block: int = 64, **rest) -> SketchSpec:
        """About ``counters`` counters in independent shards of ``block`` columns each, whatever the stream's size.

        Additive methods need no order, so theirs is one grid of the same size.
        """
        parts = max(1, math.floor(counters / (d * block) + 0.5))
        if METHODS[method][1] == "add":
            return cls(method, parts * block, d, **rest)
        return cls(method, parts * block, d, layout="sharded", parts=parts, **rest)

    @classmethod
    def from_budget(cls, method: str, total: int, d: int = 3, **rest) -> SketchSpec:
        """As many columns as ``total`` counters allow."""
        return cls(method, total // d, d, **rest)
