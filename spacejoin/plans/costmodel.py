"""Analytic cost model of replicated quadtree joins: levels, distance computations, memory, pages.

Assumptions: N cubes of edge eps, placed uniformly and independently in the unit
cube of dimension d. A cube is hit by a level-l hyperplane on one axis with
probability p_l = u / (1 - u), u = 2**l * eps. Everything here is arithmetic on
about 30 numbers and runs on the driver; ``as_frame`` makes tables of it.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


def deepest_level(eps: float) -> int:
    return math.ceil(-math.log2(eps)) - 1


def p_axis(level: int, eps: float) -> float:
    u = 2**level * eps
    return u / (1 - u)


def p_hit(level: int, eps: float, d: int) -> float:
    """A cube is hit by at least one hyperplane of a level."""
    u = 2**level * eps
    return 1 - ((1 - 2 * u) / (1 - u)) ** d


def p_hits(q: int, level: int, eps: float, d: int) -> float:
    """Exactly q hyperplanes: binomial with hit probability p_axis."""
    p = p_axis(level, eps)
    return math.comb(d, q) * p**q * (1 - p) ** (d - q)


def p_tail(k: int, level: int, eps: float, d: int) -> float:
    """More than k hyperplanes."""
    return sum(p_hits(q, level, eps, d) for q in range(k + 1, d + 1))


def p_tail_poisson(k: int, level: int, eps: float, d: int) -> tuple[float, float, float]:
    """(rate, exact Poisson tail, its leading term); the approximation asks for a rate below 1."""
    rate = p_axis(level, eps) * d
    exact = 1 - math.exp(-rate) * sum(rate**q / math.factorial(q) for q in range(k + 1))
    return rate, exact, rate ** (k + 1) / math.factorial(k + 1)


def level_probabilities(eps: float, d: int, k: int = 0) -> list[float]:
    """Share of cubes per level if more than k hits stop a cube and parts are not counted."""
    last, out = deepest_level(eps), []
    for level in range(last):
        out.append(p_tail(k, level, eps, d) * (1 - sum(out)))
    return [*out, 1 - sum(out)]


def expected_level_counts(n: float, eps: float, d: int, k: int = 0) -> list[float]:
    return [n * c for c in level_probabilities(eps, d, k)]


def expected_level_counts_replicated(n: float, eps: float, d: int, k: int, msl: int | None = None) -> list[float]:
    """Fragments per level when a cube with i <= k hits goes on as 2**i parts (levels above msl: k = 0)."""
    last, arriving, out = deepest_level(eps), n, []
    for level in range(last):
        lines = k if msl is None or level <= msl else 0
        out.append(arriving * p_tail(lines, level, eps, d))
        arriving *= sum(2**i * p_hits(i, level, eps, d) for i in range(lines + 1))
    return [*out, arriving]


def distance_computations(r: list[float], s: list[float] | None, n_children: float) -> float:
    """Expected nested pairs: sum over level pairs of R_i * S_j / n**min(i, j)."""
    s = r if s is None else s
    return sum(a * b * math.pow(n_children, -min(i, j)) for i, a in enumerate(r) for j, b in enumerate(s))


def memory_estimate(r: list[float], s: list[float] | None, n_children: float) -> float:
    """Expected residents of the stacks."""
    total = sum(a * math.pow(n_children, -i) for i, a in enumerate(r))
    return total + (0 if s is None else sum(a * math.pow(n_children, -i) for i, a in enumerate(s)))


@dataclass(frozen=True)
class ModelPoint:
    replication: float
    improvement: float
    memory: float
    computations: float


def model_point(eps: float, d: int, k: int, msl: int | None) -> ModelPoint:
    """Replication factor, improvement over k = 0, memory and distance computations, all for one object."""
    plain = expected_level_counts_replicated(1.0, eps, d, 0)
    split = expected_level_counts_replicated(1.0, eps, d, k, msl)
    children = 2.0**d
    dc = distance_computations(split, None, children)
    return ModelPoint(sum(split), distance_computations(plain, None, children) / dc, memory_estimate(split, None, children), dc)


# --- pages -----------------------------------------------------------------------


def merge_passes(pages: float, buffer: int, run_factor: int = 1) -> int:
    """Merge passes over sorted runs of ``run_factor`` buffers each."""
    if pages <= buffer * run_factor:
        return 0
    return math.ceil(math.log(pages / (buffer * run_factor)) / math.log(buffer - 1) - 1e-12)


def io_levelfile(r: list[float], s: list[float], buffer: int, run_factor: int = 1) -> float:
    """Pages moved by the level-file join: write and read of level files and of sorted ones, plus merges per file."""
    extra = sum(merge_passes(x, buffer, run_factor) * x for x in [*r, *s])
    return 4 * (sum(r) + sum(s)) + 2 * extra


def io_rqj(r: float, s: float, buffer: int, replication: float = 1.0, run_factor: int = 1) -> tuple[float, float]:
    """(pages without, pages with the replicas charged): runs are written and read once, the last merge is consumed."""

    def pages(x: float, y: float) -> float:
        later = lambda v: max(merge_passes(v, buffer, run_factor) - 1, 0) * v
        return 2 * (x + y) + 2 * (later(x) + later(y))

    return pages(r, s), pages(r * replication, s * replication)


def io_improvement(r: list[float], s: list[float], buffer: int, run_factor: int = 1) -> float:
    return io_levelfile(r, s, buffer, run_factor) / io_rqj(sum(r), sum(s), buffer, 1.0, run_factor)[0]


def max_sortable(memory_pages: int, sorters: int = 3) -> int:
    """Largest input, in pages, that needs no intermediate merge: runs of twice the memory, merged once by one sorter's share of it."""
    return (memory_pages // sorters - 1) * 2 * memory_pages


def eps_for_volume(volume: float, d: int) -> float:
    return volume ** (1 / d)


def expected_pairs_uniform(n: float, m: float, eps: float, d: float) -> float:
    """Ordered pairs within eps (maximum metric) if both sets were uniform."""
    return n * m * (2 * eps) ** d


def expected_per_cell(n: float, eps: float, d: float) -> float:
    """n * eps**d: the smaller figure, of objects in one cube."""
    return n * eps**d


def as_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)
