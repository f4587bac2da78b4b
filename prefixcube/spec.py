"""What a cube is asked for."""

from __future__ import annotations

from dataclasses import dataclass, replace

FUNCTIONS = ("count", "sum", "min", "max", "avg", "var", "distinct_approx")
HOLISTIC = ("distinct_exact", "median")


@dataclass(frozen=True)
class Measure:
    """``fn`` of ``column`` in every cell; ``count`` counts non-null values."""

    name: str
    fn: str
    column: str | None = None

    def __post_init__(self) -> None:
        if self.fn not in FUNCTIONS + HOLISTIC:
            raise ValueError(f"unknown measure function {self.fn!r}")
        if self.column is None and self.fn != "count":
            raise ValueError(f"{self.fn} needs a column")


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions, minimum support and measures of an iceberg cube.

    ``order``: ``cardinality_desc`` (ties keep the given order), ``given``,
    ``cardinality_asc`` or ``random:<seed>``.  It changes the work, never the
    result.  ``weight``: a non-negative whole-number column that counts as so
    many rows.  ``max_dims_in_cell`` leaves out finer group-bys.
    """

    dims: tuple[str, ...]
    min_support: int = 1
    measures: tuple[Measure, ...] = ()
    order: str = "cardinality_desc"
    include_apex: bool = False
    weight: str | None = None
    max_dims_in_cell: int | None = None

    def __post_init__(self) -> None:
        object.__setattr__(self, "dims", tuple(self.dims))
        object.__setattr__(self, "measures", tuple(self.measures))
        if not self.dims or len(set(self.dims)) != len(self.dims):
            raise ValueError("dims must be distinct and not empty")
        if len(self.dims) > 56:
            raise ValueError("a root has room for 56 dims")
        if self.min_support < 1:
            raise ValueError("min_support is at least 1")
        names = [*self.dims, "cuboid", "support", *(m.name for m in self.measures)]
        if len(set(names)) != len(names):
            raise ValueError("names of dims and measures clash with each other or with cuboid and support")

    def with_(self, **changes: object) -> CubeSpec:
        return replace(self, **changes)
