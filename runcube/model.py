"""Axes, cubes, requests and the environment of a transposition."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from math import prod

#: One row of a stored segment. Runs carry the segment's slice of the header.
SEGMENT = "measure string, seg long, lp_lo long, lp_hi long, n int, runs array<struct<lp:bigint,phys:int,len:int>>, vals array<{}>"
LIMIT = (1 << 63) - 1


@dataclass(frozen=True)
class Axis:
    """kind: 'code' (numbers, code = value - base) or 'dictionary' (members in order)."""

    name: str
    card: int
    kind: str = "dictionary"
    base: int = 0


@dataclass(frozen=True)
class Cube:
    """Shape and storage of a cube; its segments are a DataFrame beside it.

    mode: 'constant' keeps every cell but those equal to ``constant``; 'rle' keeps
    one item for each run of equal values and leaves out runs of ``constant``.
    """

    axes: tuple[Axis, ...]
    measures: tuple[str, ...] = ("v",)
    mode: str = "constant"
    constant: float | int | None = 0
    target: int = 4096
    value_type: str = "bigint"

    def __post_init__(self):
        if not self.axes:
            raise ValueError("a cube has at least one axis")
        if any(a.card < 0 for a in self.axes):
            raise ValueError("cardinalities are not negative")
        if self.mode not in ("constant", "rle"):
            raise ValueError(f"unknown mode {self.mode}")

    @property
    def cards(self) -> tuple[int, ...]:
        return tuple(a.card for a in self.axes)

    @property
    def names(self) -> tuple[str, ...]:
        return tuple(a.name for a in self.axes)

    @property
    def cells(self) -> int:
        return prod(self.cards)

    @property
    def seg_cells(self) -> int:
        return segment_cells(self.cards, self.target)

    @property
    def schema(self) -> str:
        return SEGMENT.format(self.value_type)

    def check(self) -> Cube:
        if self.cells > LIMIT:
            raise OverflowError("positions of this cube do not fit in 63 bits: use linear.wide")
        return self

    def permuted(self, order: tuple[int, ...]) -> Cube:
        return replace(self, axes=tuple(self.axes[i] for i in order))


def segment_cells(cards: tuple[int, ...], target: int) -> int:
    """Cells of a segment: the largest multiple of a suffix product not above ``target``, at least one."""
    suffix = 1
    for c in reversed(cards):
        if suffix * c > target:
            break
        suffix *= max(c, 1)
    return suffix * max(1, target // suffix) if suffix < prod(cards) else max(1, suffix)


@dataclass(frozen=True)
class Env:
    """Buffers and block size of the cost model, and the memory of a real task in cells."""

    buffers: int = 64
    block: int = 4096
    memory: int | None = None

    @property
    def room(self) -> int:
        return self.memory if self.memory is not None else self.buffers * self.block


@dataclass(frozen=True)
class Params:
    """Arguments of the cost formulas. items: stored items; header: old and new header counts together."""

    items: int
    block: int
    buffers: int
    axes: int
    runs: int = 1
    points: int = 1
    buckets: int = 1
    header: int = 0

    def __post_init__(self):
        if self.buffers < 2:
            raise ValueError("merging needs at least two buffers")

    @property
    def blocks(self) -> int:
        return -(-self.items // self.block)


@dataclass(frozen=True)
class Decision:
    method: str
    costs: dict = field(default_factory=dict)
    reasons: tuple[str, ...] = ()
