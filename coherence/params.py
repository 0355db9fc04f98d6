"""Mining parameters."""

from __future__ import annotations

import math
from dataclasses import dataclass, field, replace


@dataclass(frozen=True)
class Guards:
    """Sizes beyond which a run stops with an error and a suggestion; results are never cut."""

    max_pairs: int | None = None
    max_nodes: int = 5_000_000
    max_group: int = 5_000
    hub: int = 2_000
    broadcast_rows: int = 1_000_000


@dataclass(frozen=True)
class MineParams:
    """Tolerance in ticks and least block size, with the variants of every step."""

    tol: int
    min_attrs: int
    min_objs: int
    strategy: str = "anchor"  # anchor, closure, lattice, exhaustive
    start: str = "attr_pairs"  # attr_pairs, obj_pairs, both: which side is pruned first
    scope: str = "run"  # run, all: where a partner attribute may lie
    sync: str = "alternate"  # alternate, both: whether sides see each other's latest state
    nested: str = "keep"  # keep, drop: whether pruning also drops runs that lie in another of their pair
    max_rounds: int | None = None
    cleaning: str = "split"  # split, filter
    carry: str = "original"  # original, cleaned
    maximal: str = "both"  # both, attrs, none
    axis: str = "objects"  # objects, attributes, auto
    run_method: str = "auto"  # auto, window, kernel, sharded
    prune: bool = True
    guards: Guards = field(default_factory=Guards)

    def __post_init__(self):
        if self.tol < 0 or self.min_attrs < 2 or self.min_objs < 2:
            raise ValueError("tol must be at least 0, min_attrs and min_objs at least 2")
        for name, allowed in (
            ("strategy", "anchor closure lattice exhaustive"), ("start", "attr_pairs obj_pairs both"), ("scope", "run all"), ("sync", "alternate both"), ("nested", "keep drop"),
            ("cleaning", "split filter"), ("carry", "original cleaned"), ("maximal", "both attrs none"), ("axis", "objects attributes auto"),
            ("run_method", "auto window kernel sharded"),
        ):
            if getattr(self, name) not in allowed.split():
                raise ValueError(f"{name} must be one of {allowed}")

    @staticmethod
    def from_units(tol: float, scale: int, min_attrs: int, min_objs: int, **more) -> "MineParams":
        return MineParams(math.floor(tol * scale), min_attrs, min_objs, **more)

    @staticmethod
    def from_ratio(ratio: float, scale: int, min_attrs: int, min_objs: int, **more) -> "MineParams":
        """Blocks whose quadruple ratios are at most ``ratio`` either way, on a log matrix of ``scale`` ticks."""
        return MineParams(math.floor(math.log(ratio) * scale), min_attrs, min_objs, **more)

    @staticmethod
    def fractions(tol: int, attr_share: float, obj_share: float, n_attrs: int, n_objs: int, **more) -> "MineParams":
        """Least sizes as shares of the matrix, at least 2."""
        return MineParams(tol, max(2, math.ceil(attr_share * n_attrs)), max(2, math.ceil(obj_share * n_objs)), **more)

    def swapped(self) -> "MineParams":
        """The same search on the transposed matrix."""
        return replace(self, min_attrs=self.min_objs, min_objs=self.min_attrs, axis="objects")
