"""What a similarity join is asked to do, as plan-time values."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass, field, replace

import numpy as np


@dataclass(frozen=True)
class SplitPolicy:
    """When a box that crosses the middle of its cell may be split into one part per child.

    ``max_lines``: at most so many hyperplanes hit; ``max_level``: on levels up to
    this one (inclusive; -1 forbids every split). ``rule`` replaces both: a
    function of numpy arrays (level, hits) giving a mask. ``cover`` splits down to
    cells that the box fills, whatever the other fields say.
    """

    max_lines: int | None = 3
    max_level: int | None = None
    rule: Callable[[np.ndarray, np.ndarray], np.ndarray] | None = None
    cover: bool = False
    most_lines: int = 12

    @staticmethod
    def none() -> SplitPolicy:
        return SplitPolicy(max_lines=0)

    @staticmethod
    def lines(k: int) -> SplitPolicy:
        return SplitPolicy(max_lines=k)

    @staticmethod
    def levels(msl: int) -> SplitPolicy:
        return SplitPolicy(max_lines=None, max_level=msl)

    @staticmethod
    def both(k: int, msl: int) -> SplitPolicy:
        return SplitPolicy(max_lines=k, max_level=msl)

    @staticmethod
    def custom(rule: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> SplitPolicy:
        return SplitPolicy(max_lines=None, rule=rule)

    def allows(self, level: np.ndarray, hits: np.ndarray) -> np.ndarray:
        """Mask over fragments; ``most_lines`` bounds the fan-out of one step whatever the rule."""
        ok = hits <= self.most_lines
        if self.rule is not None:
            return ok & self.rule(level, hits)
        if self.max_lines is not None:
            ok = ok & (hits <= self.max_lines)
        if self.max_level is not None:
            ok = ok & (level <= self.max_level)
        return ok

    def sql(self, level: str, hits: str) -> str:
        """The same condition in SQL, for the path that stays in the JVM."""
        if self.rule is not None or self.cover:
            raise ValueError("a rule in Python has no SQL form")
        parts = [f"{hits} <= {self.most_lines}"]
        parts += [f"{hits} <= {self.max_lines}"] if self.max_lines is not None else []
        parts += [f"{level} <= {self.max_level}"] if self.max_level is not None else []
        return " AND ".join(parts)


@dataclass(frozen=True)
class JoinSpec:
    """eps and the L_p metric (p = inf for the maximum), plus how to run the join.

    mode: ``unit`` (data in the unit cube), ``per_axis`` or ``uniform`` scaling by
    the data's bounds; ``bounds`` (low, high per axis) saves the pass that finds
    them. ``max_level`` caps the depth; by default it follows from eps. ``dedup``:
    refcell, refcode, hash, sort or none. ``reference``: lower, upper or centre.
    Shallow fragments are broadcast up to ``broadcast_rows`` and ``broadcast_bytes``; else
    they meet the rest in as many salts as keep ``pairs_a_task``, ``salts`` at least.
    Levels with over ``block_pairs`` pairs to test, and ``block_mates`` in a cell, meet by
    blocks in zones of some ``zone_rows`` instead, ``salts`` zones at least.
    Sets of more than ``dealt_rows`` vectors are dealt to tiles and cut into fragments there,
    instead of storing and shuffling fragments.
    ``cover_levels``: how many halvings an axis a complete cover goes down.
    ``keep_fragments`` writes fragments once, as the level counts and both sides of
    the join read them.
    """

    eps: float | tuple[float, ...]
    dim: int
    p: float = math.inf
    policy: SplitPolicy = field(default_factory=SplitPolicy)
    mode: str = "per_axis"
    bounds: tuple[tuple[float, ...], tuple[float, ...]] | None = None
    max_level: int | None = None
    dedup: str = "refcell"
    reference: str = "lower"
    partitioning: str = "quad"
    broadcast_rows: int = 20_000
    broadcast_bytes: int = 32 << 20
    salts: int = 16
    pairs_a_task: int = 50_000_000
    block_pairs: int = 20_000_000
    block_mates: int = 64
    zone_rows: int = 32_000
    dealt_rows: int = 4_000_000
    cover_levels: int = 3
    keep_fragments: bool = True

    def __post_init__(self) -> None:
        if self.p < 1:
            raise ValueError("p must be at least 1")
        if min(self.eps_axes) < 0:
            raise ValueError("eps must not be negative")

    @property
    def eps_axes(self) -> tuple[float, ...]:
        return self.eps if isinstance(self.eps, tuple) else (float(self.eps),) * self.dim

    @property
    def digit_width(self) -> int:
        return 1 if self.partitioning == "binary" else (self.dim + 3) // 4

    def with_(self, **changes) -> JoinSpec:
        return replace(self, **changes)


def level_cap(eps: float) -> int:
    """Deepest level that a cube of edge eps can reach without being split."""
    if eps <= 0:
        return 20
    return max(1, min(20, math.ceil(-math.log2(eps)) - 1))
