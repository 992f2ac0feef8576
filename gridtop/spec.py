"""Descriptions of grids and queries; no Spark here."""

from __future__ import annotations

import json
import math
from dataclasses import dataclass, field, replace

OPERATORS = {">": "gt", ">=": "ge", "<": "lt", "<=": "le", "=": "eq", "<>": "ne"}


@dataclass(frozen=True)
class Dim:
    """A run of integers lo..hi, cut into chunks and, within these, tiles. A chunk holds whole tiles."""

    name: str
    lo: int
    hi: int
    chunk: int = 1000
    tile: int = 10

    def __post_init__(self):
        if self.chunk < 1 or self.tile < 1:
            raise ValueError(f"{self.name}: chunk and tile sizes must be positive")
        if self.chunk % self.tile:
            object.__setattr__(self, "chunk", -(-self.chunk // self.tile) * self.tile)

    @property
    def extent(self) -> int:
        return self.hi - self.lo + 1

    @property
    def cell(self) -> str:
        return f"d_{self.name}"

    @property
    def start(self) -> str:
        return f"s_{self.name}"

    @property
    def chunks(self) -> int:
        return max(1, -(-self.extent // self.chunk))

    @property
    def tiles(self) -> int:
        return max(1, -(-self.extent // self.tile))


@dataclass(frozen=True)
class GridSpec:
    dims: tuple[Dim, ...]
    attrs: tuple[str, ...] = ()

    @property
    def cells(self) -> list[str]:
        return [d.cell for d in self.dims]

    @property
    def starts(self) -> list[str]:
        return [d.start for d in self.dims]

    @property
    def slots(self) -> int:
        return math.prod(d.extent for d in self.dims)

    def dim(self, name: str) -> Dim:
        return next(d for d in self.dims if d.name == name)

    def with_tiles(self, tile: tuple[int, ...]) -> GridSpec:
        return replace(self, dims=tuple(replace(d, tile=min(t, d.extent)) for d, t in zip(self.dims, tile, strict=True)))

    def with_chunks(self, chunk: tuple[int, ...]) -> GridSpec:
        return replace(self, dims=tuple(replace(d, chunk=c) for d, c in zip(self.dims, chunk, strict=True)))

    def to_json(self) -> str:
        return json.dumps({"dims": [vars(d) for d in self.dims], "attrs": list(self.attrs)})

    @staticmethod
    def from_json(text: str) -> GridSpec:
        got = json.loads(text)
        return GridSpec(tuple(Dim(**d) for d in got["dims"]), tuple(got["attrs"]))


class Condition:
    """A Boolean over aggregates of a box."""

    def aggregates(self) -> list[tuple[str, str]]:
        raise NotImplementedError

    def holds(self, of):
        """of(fn, attr) gives an aggregate: a Spark column, a numpy array or SQL text with overloaded operators."""
        raise NotImplementedError

    def __and__(self, other):
        return _Pair(self, other, "and")

    def __or__(self, other):
        return _Pair(self, other, "or")

    def __invert__(self):
        return _Not(self)


@dataclass(frozen=True)
class BoxCondition(Condition):
    fn: str
    attr: str
    op: str
    value: float

    def __post_init__(self):
        if self.op not in OPERATORS:
            raise ValueError(f"unknown comparison {self.op}")

    def aggregates(self):
        return [(self.fn, self.attr)]

    def holds(self, of):
        return getattr(of(self.fn, self.attr), f"__{OPERATORS[self.op]}__")(self.value)


@dataclass(frozen=True)
class _Pair(Condition):
    left: Condition
    right: Condition
    kind: str

    def aggregates(self):
        return self.left.aggregates() + self.right.aggregates()

    def holds(self, of):
        a, b = self.left.holds(of), self.right.holds(of)
        return a & b if self.kind == "and" else a | b


@dataclass(frozen=True)
class _Not(Condition):
    inner: Condition

    def aggregates(self):
        return self.inner.aggregates()

    def holds(self, of):
        return ~self.inner.holds(of)


def cond_and(a: Condition, b: Condition) -> Condition:
    return a & b


def cond_or(a: Condition, b: Condition) -> Condition:
    return a | b


def cond_not(a: Condition) -> Condition:
    return ~a


@dataclass(frozen=True)
class BoxQuery:
    """The k boxes of one size with the highest score.

    mode: 'overlap' lets boxes share cells, 'disjoint' picks greedily boxes that share none. Ties go to the smaller start
    cell. within: {dim: (lo, hi)} restricts start cells; order 'asc' asks for the lowest scores; cell_filter is SQL text
    over cells, applied before anything is summed up.
    """

    k: int
    size: tuple[int, ...]
    score: str = "sum"
    measure: str = "value"
    condition: Condition | None = None
    mode: str = "overlap"
    within: dict = field(default_factory=dict)
    order: str = "desc"
    cell_filter: str | None = None

    def __post_init__(self):
        object.__setattr__(self, "size", tuple(int(w) for w in self.size))
        if self.k < 1:
            raise ValueError("k must be at least 1")
        if self.mode not in ("overlap", "disjoint"):
            raise ValueError(f"unknown mode {self.mode}")
        if self.order not in ("desc", "asc"):
            raise ValueError(f"unknown order {self.order}")
        if any(w < 1 for w in self.size):
            raise ValueError("box sides must be at least 1")

    @property
    def volume(self) -> int:
        return math.prod(self.size)

    def validate(self, spec: GridSpec) -> BoxQuery:
        if len(self.size) != len(spec.dims):
            raise ValueError(f"the box has {len(self.size)} sides, the grid {len(spec.dims)} dims")
        return self

    def start_range(self, d: Dim, w: int) -> tuple[int, int]:
        """First and last legal start in a dim; empty (lo > hi) if the box is larger than the grid."""
        lo, hi = d.lo, d.hi - w + 1
        if d.name in self.within:
            a, b = self.within[d.name]
            lo, hi = max(lo, a), min(hi, b)
        return lo, hi


@dataclass(frozen=True)
class Answer:
    rank: int
    start: tuple[int, ...]
    score: float
    n_cells: int


class ResourceGuardError(RuntimeError):
    """A single-task method was asked for more than its stated memory holds."""
