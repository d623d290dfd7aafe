"""What is joined with what: conjuncts, windows, tiers and state policies."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

FLIP = {"<": ">", "<=": ">=", ">": "<", ">=": "<=", "=": "=", "!=": "!="}
MINUTE, HOUR, DAY = 60, 3600, 86400


@dataclass(frozen=True)
class Cmp:
    """left op right, the left field taken from one tuple and the right field from the other."""

    left: str
    op: str
    right: str

    def __post_init__(self):
        if self.op not in FLIP:
            raise ValueError(f"unknown comparison {self.op!r}")

    def flip(self) -> Cmp:
        return Cmp(self.right, FLIP[self.op], self.left)

    def holds(self, left: str, right: str) -> Column:
        a, b = F.col(f"{left}.{self.left}"), F.col(f"{right}.{self.right}")
        return {"<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b, "=": a == b, "!=": a != b}[self.op]


@dataclass(frozen=True)
class Band:
    """abs(left - right) < width, or <= if closed."""

    left: str
    right: str
    width: float
    closed: bool = False

    def flip(self) -> Band:
        return Band(self.right, self.left, self.width, self.closed)

    def holds(self, left: str, right: str) -> Column:
        gap = F.abs(F.col(f"{left}.{self.left}") - F.col(f"{right}.{self.right}"))
        return gap <= self.width if self.closed else gap < self.width


@dataclass(frozen=True)
class JoinSpec:
    conjuncts: tuple

    @staticmethod
    def parse(text: str) -> JoinSpec:
        """From a small grammar: `a < b AND abs(c - d) < 0.5`; the first field is the left tuple's."""
        out = []
        for part in re.split(r"(?i)\s+and\s+", text.strip()):
            if m := re.fullmatch(r"\s*(\w+)\s*(<=|>=|!=|<|>|=)\s*(\w+)\s*", part):
                out.append(Cmp(m[1], m[2], m[3]))
            elif m := re.fullmatch(r"(?i)\s*abs\(\s*(\w+)\s*-\s*(\w+)\s*\)\s*(<=|<)\s*([0-9.eE+-]+)\s*", part):
                out.append(Band(m[1], m[2], float(m[4]), m[3] == "<="))
            else:
                raise ValueError(f"can't read the conjunct {part!r}")
        return JoinSpec(tuple(out))

    def flip(self) -> JoinSpec:
        return JoinSpec(tuple(c.flip() for c in self.conjuncts))

    def holds(self, left: str, right: str) -> Column:
        out = F.lit(True)
        for c in self.conjuncts:
            out = out & c.holds(left, right)
        return out

    @property
    def equalities(self) -> tuple:
        return tuple(c for c in self.conjuncts if isinstance(c, Cmp) and c.op == "=")


@dataclass(frozen=True)
class CountWindow:
    """The last `length` tuples of the opposing stream, sliding by `slide`; both in tuples."""

    length: int
    slide: int

    def __post_init__(self):
        if self.slide <= 0 or self.length % self.slide:
            raise ValueError("length must be a multiple of slide")


@dataclass(frozen=True)
class TimeWindow:
    """Tuples of the last `length` seconds, by whole slides of `slide` seconds since the epoch."""

    length: int
    slide: int

    def __post_init__(self):
        if self.slide <= 0 or self.length % self.slide:
            raise ValueError("length must be a multiple of slide")


@dataclass(frozen=True)
class StatePolicy:
    """How lanes learn the window position: stamped on each row (exact), slot, round_robin or cache."""

    kind: str = "stamped"
    lag: int = 0
    sync_every: int = 1


@dataclass(frozen=True)
class TierConfig:
    """delta: 'slide', 'divided' (slide / lanes), a number of tuples (seconds for time windows), or 'window' (one index
    as long as a window of counts, of which a probe sees a part).

    split: parts that each block is dealt to in turn; time slices that are crowded need it.
    tasks: tasks that the blocks are dealt to; 0 lets Spark choose, -1 gives each block one of its own.
    """

    delta: int | str = "slide"
    lanes: int = 4
    method: str = "permutation"
    evict: str = "slide"  # 'slide', 'delta' or 'exact'
    split: int = 1
    tasks: int = 0

    def width(self, window) -> int:
        """The merge interval; it must divide the slide, unless it is the window itself."""
        if self.delta == "window":
            if isinstance(window, TimeWindow):
                raise ValueError("an index as long as the window needs a window of counts")
            return window.length
        delta = window.slide if self.delta == "slide" else window.slide // self.lanes if self.delta == "divided" else int(self.delta)
        if self.evict == "exact" and isinstance(window, CountWindow) and 0 < delta <= window.length:
            return delta  # whole blocks never expire, so none need end where a slide does
        if delta <= 0 or window.slide % delta:
            raise ValueError(f"merge interval {delta} doesn't divide the slide {window.slide}")
        return delta

    def but(self, **kw) -> TierConfig:
        return replace(self, **kw)
