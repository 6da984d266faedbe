"""Cubes and slice queries as plain values."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame


@dataclass(frozen=True)
class CubeSpec:
    """Dimensions (short name, column) in bit order, the measure column, and the base relation that holds them."""

    dims: tuple[tuple[str, str], ...]
    measure: str = "measure"

    @property
    def names(self) -> list[str]:
        return [n for n, _ in self.dims]

    @property
    def columns(self) -> list[str]:
        return [c for _, c in self.dims]

    @property
    def n(self) -> int:
        return len(self.dims)

    def attrs(self, mask: int) -> list[str]:
        """Columns of a view."""
        return [c for i, c in enumerate(self.columns) if mask >> i & 1]

    def label(self, mask: int) -> str:
        """Name of a view; "none" has no attribute."""
        return self.joined([i for i in range(self.n) if mask >> i & 1]) or "none"

    def joined(self, bits: list[int]) -> str:
        return ("" if all(len(n) == 1 for n in self.names) else ".").join(self.names[i] for i in bits)

    def mask(self, names: str | list[str]) -> int:
        wanted = list(names)
        unknown = [n for n in wanted if n not in self.names]
        if unknown:
            raise ValueError(f"not a dimension: {', '.join(unknown)}")
        return sum(1 << self.names.index(n) for n in set(wanted))


@dataclass(frozen=True)
class SliceQuery:
    """Group by the dimensions of group_mask, fix those of select_mask to constants, aggregate the rest away."""

    group_mask: int
    select_mask: int
    constants: dict = field(default_factory=dict)

    def __post_init__(self) -> None:
        if self.group_mask & self.select_mask:
            raise ValueError("a dimension can't be grouped by and fixed at once")

    @property
    def query_id(self) -> int:
        return sum(3**i * ((self.group_mask >> i & 1) + 2 * (self.select_mask >> i & 1)) for i in range(max(self.group_mask, self.select_mask).bit_length()))

    @property
    def need(self) -> int:
        return self.group_mask | self.select_mask


@dataclass(frozen=True)
class QueryViewGraph:
    """structures(struct_key, view_mask, is_view, space), queries(query_id, default_cost, freq), edges(struct_key, query_id, cost).

    Costs are integers (micro-rows in cube graphs), so that sums and ties are the same in every engine and order."""

    structures: DataFrame
    queries: DataFrame
    edges: DataFrame
