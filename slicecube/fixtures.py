"""Graphs that are given, not measured: published sizes, the seven-unit instance, worst cases, random and synthetic ones."""

from __future__ import annotations

import math
import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import graph, kernel, sizing
from .model import CubeSpec, QueryViewGraph
from .sources.cubes import PSC

#: Rows of the views of a business warehouse cube (p: bit 0, s: bit 1, c: bit 2); those of p, c, pc and sc are inferred.
PUBLISHED_ROWS = {0: 1, 1: 200_000, 2: 10_000, 3: 800_000, 4: 100_000, 5: 6_000_000, 6: 6_000_000, 7: 6_000_000}


def published_sizes(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(sorted(PUBLISHED_ROWS.items()), "view_mask int, rows long")


def published_graph(spark: SparkSession, kind: str = "fat", factor: float = 1.0) -> QueryViewGraph:
    return graph.build(spark, PSC, published_sizes(spark), 6_000_000, kind, factor=factor)


def seven_unit_rows(tied: bool = True) -> tuple[list[tuple], list[tuple], list[tuple]]:
    """Structures, queries and edges of an instance with unit spaces and default cost 100, in which every further index
    taken at once finds more. tied: one tie for each of the first two greedy sizes."""
    s, e = [], []

    def view(n: int, indexes: list[dict[int, int]], own: dict[int, int]) -> None:
        s.append((f"V{n}", n, True, 1))
        e.extend((f"V{n}", q, c) for q, c in own.items())
        for k, costs in enumerate(indexes, 1):
            s.append((f"I{n},{k}", n, False, 1))
            e.extend((f"I{n},{k}", q, c) for q, c in costs.items())

    view(1, [{q: 90 for q in range(1, 10)}], {})
    view(2, [{q: 50} for q in range(1, 9)], {})
    view(3, [{10: 59}, {11: 59}, {12: 73}, {13: 73}], {9: 94})
    view(4, [{15: 64 if tied else 63}, {16: 79}, {17: 79}, {18: 79}], {14: 95})
    view(5, [{q: 93} for q in range(20, 24)], {19: 93})
    return s, [(q, 100, 1) for q in range(1, 24)], e


def small_unit_rows() -> tuple[list[tuple], list[tuple], list[tuple]]:
    """The part on which single steps earn 46: the other views' indexes are left out."""
    s, q, e = seven_unit_rows()
    out = {x[0] for x in s if x[1] in (1, 2) or (x[1] in (3, 4) and not x[2])}
    return [x for x in s if x[0] not in out], q, [x for x in e if x[0] not in out]


def hidden_index_rows(large: int, decoys: int) -> tuple[list[tuple], list[tuple], list[tuple]]:
    """A view that saves nothing has one index that saves `large`; decoys save 1 each."""
    s = [("H", 0, True, 1), ("H:i", 0, False, 1)] + [(f"D{k:04d}", k, True, 1) for k in range(1, decoys + 1)]
    q = [(0, large, 1)] + [(k, 1, 1) for k in range(1, decoys + 1)]
    return s, q, [("H:i", 0, 0)] + [(f"D{k:04d}", k, 0) for k in range(1, decoys + 1)]


def tight_rows(r: int, k: int, unit: int = 10**12) -> tuple[list[tuple], list[tuple], list[tuple]]:
    """A view worth nothing hides k - 1 equal indexes; decoys earn a hair more than any set that a stage may take, and
    take the worth of the hidden queries away bit by bit."""
    inner = (r - 1) / r * (k / (k - 1))
    rho = 1 - inner / k
    s = [("H", 0, True, 1)] + [(f"H:{i:04d}", 0, False, 1) for i in range(1, k)] + [(f"D{j:04d}", j, True, 1) for j in range(1, k + 1)]
    q, e = [], []
    for i in range(1, k):
        left = unit
        for j in range(1, k + 1):
            worth = int(unit * rho ** (j - 1) * (1 - rho) * (1 + 1e-6))
            worth = min(worth, left)
            left -= worth
            n = i * (k + 2) + j
            q.append((n, worth, 1))
            e += [(f"H:{i:04d}", n, 0), (f"D{j:04d}", n, 0)]
        n = i * (k + 2)
        q.append((n, left, 1))
        e.append((f"H:{i:04d}", n, 0))
    return s, q, e


def random_rows(seed: int, unit: bool = True, views: int = 4, indexes: int = 4, queries: int = 12) -> tuple[list[tuple], list[tuple], list[tuple]]:
    """A small random graph; an index never costs more than its view, and takes as much space."""
    rng = random.Random(seed)
    s, e = [], []
    q = [(k, rng.randint(20, 100), rng.randint(1, 3)) for k in range(queries)]
    for v in range(1, rng.randint(2, views) + 1):
        space = 1 if unit else rng.randint(1, 5)
        s.append((f"V{v}", v, True, space))
        base = {k: rng.randint(0, 100) for k, _, _ in q if rng.random() < 0.6}
        e += [(f"V{v}", k, c) for k, c in base.items()]
        for i in range(rng.randint(0, indexes)):
            s.append((f"V{v}:{i}", v, False, space))
            e += [(f"V{v}:{i}", k, rng.randint(0, c)) for k, c in base.items()]
    return s, q, e


def loaded(rows: tuple[list[tuple], list[tuple], list[tuple]]) -> kernel.Graph:
    return kernel.load(*rows)


def as_graph(spark: SparkSession, rows: tuple[list[tuple], list[tuple], list[tuple]]) -> QueryViewGraph:
    """The same as checked DataFrames."""
    s, q, e = rows
    structures = spark.createDataFrame(s, "struct_key string, view_mask int, is_view boolean, space long")
    queries = spark.createDataFrame(q, "query_id long, default_cost long, freq long")
    edges = spark.createDataFrame(e, "struct_key string, query_id long, cost long")
    got = graph.from_tables(structures, queries, edges)
    return QueryViewGraph(got.structures, got.queries, got.edges.join(structures.select("struct_key", "view_mask"), "struct_key"))


def synthetic_spec(n: int) -> CubeSpec:
    return CubeSpec(tuple((f"d{i}", f"d{i}") for i in range(n)))


def synthetic_shape(n: int, cards: str, sparsity: float) -> tuple[list[int], int]:
    """Cardinalities, and raw rows: sparsity times their product, 10**12 at most."""
    of = {"equal10": lambda i: 10, "equal100": lambda i: 100, "geometric": lambda i: 10 ** (i + 1)}[cards]
    values = [of(i) for i in range(n)]
    return values, max(1, min(int(math.prod(values) * sparsity), 10**12))


def synthetic_graph(spark: SparkSession, n: int, cards: str = "equal10", sparsity: float = 0.1, freq: str = "uniform") -> QueryViewGraph:
    """A cube that exists by its sizes alone, by the occupancy formula."""
    values, raw = synthetic_shape(n, cards, sparsity)
    spec = synthetic_spec(n)
    return graph.build(spark, spec, sizing.analytic(spark, spec, values, raw), raw, freq=freq)


def total_space(g: QueryViewGraph) -> int:
    return int(g.structures.agg(F.sum("space")).first()[0])


def frequencies(n: int, kind: str) -> list[tuple[int, int]]:
    """(query_id, frequency) of every slice query of n dimensions, as cost.with_frequency has them."""
    fixed = [sum(q // 3**i % 3 == 2 for i in range(n)) for q in range(3**n)]
    of = {"uniform": lambda q: 1, "zipf": lambda q: 10**6 // (q + 1), "selective": lambda q: fixed[q] + 1, "subcube": lambda q: int(fixed[q] == 0)}[kind]
    return [(q, of(q)) for q in range(3**n)]
