"""What to compute (CubeSpec) and how majors are chosen (Variant)."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

#: gid is a signed 64-bit number with one bit for each dimension.
MOST_DIMS = 62


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions and the least count of a cell; min_sup = 1 is the full cube."""

    dims: tuple[str, ...]
    min_sup: int = 1

    def __post_init__(self) -> None:
        object.__setattr__(self, "dims", tuple(self.dims))
        if not 1 <= len(self.dims) <= MOST_DIMS:
            raise ValueError(f"a cube has 1 to {MOST_DIMS} dimensions, not {len(self.dims)}")
        if len(set(self.dims)) < len(self.dims):
            raise ValueError("dimensions repeat")
        if self.min_sup < 1:
            raise ValueError("min_sup is 1 or more")

    @property
    def n(self) -> int:
        return len(self.dims)


@dataclass(frozen=True)
class Variant:
    """A version of factorized cubing.

    low, high: the table limit is the number of tuples of a call, kept between these two (equal: fixed).
    first_factor: what the weight of a dimension's first candidate is multiplied with.
    reorder: dimensions without majors go first ("none" keeps the order given, "minor_mass" sorts by the tuples that hold minors).
    low_cardinality: only the dimensions of lowest cardinality, up to a product of the limit, may have majors.
    marginal: stop when a promotion gains less than this many steps for each cell it adds to the table.
    skip: a candidate that does not fit is passed over, rather than ending the choice.
    weight: another target function of (count, sum before, tuples, majors before), as numpy or Python numbers.
    """

    name: str = "v1.3"
    low: int = 64
    high: int = 65536
    first_factor: float = 1.0
    reorder: str = "no_major_first"
    low_cardinality: bool = False
    marginal: float | None = None
    skip: bool = False
    weight: Callable | None = None

    def limit(self, tuples: int) -> int:
        return max(1, min(max(tuples, self.low), self.high))

    def with_limit(self, cells: int) -> Variant:
        return replace(self, low=cells, high=cells)


_FIXED = 65536

VARIANTS: dict[str, Variant] = {
    v.name: v
    for v in (
        Variant("v1.0", _FIXED, _FIXED, reorder="none"),
        Variant("v1.2", _FIXED, _FIXED),
        Variant("v1.21", _FIXED, _FIXED, first_factor=0.5),
        Variant("v1.22", _FIXED, _FIXED, low_cardinality=True),
        Variant("v1.3", 64, _FIXED, first_factor=0.5),
        Variant("marginal", 64, 1 << 20, marginal=0.5),
        Variant("sparse_only", 1, 1, reorder="none"),
        Variant("minor_mass", _FIXED, _FIXED, reorder="minor_mass"),
        Variant("skip", _FIXED, _FIXED, skip=True),
    )
}


def variant(v: str | Variant) -> Variant:
    if isinstance(v, Variant):
        return v
    if v not in VARIANTS:
        raise ValueError(f"no version {v}; there are {', '.join(VARIANTS)}")
    return VARIANTS[v]
