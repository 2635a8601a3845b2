"""A split policy chosen from a sample, under a bound on replication."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import api, measures
from ..plans.spec import JoinSpec, SplitPolicy

GRID = ((0, 0), (1, 0), (2, 0), (3, 0), (1, 2), (2, 2), (3, 2))


@dataclass(frozen=True)
class Choice:
    policy: SplitPolicy
    method: str
    report: list[tuple[int, int, float, int]]  # k, msl, replication, distance computations


def choose_policy(
    r: DataFrame, spec: JoinSpec, max_replication: float = 1.15, sample_rows: int = 20_000, grid=GRID
) -> Choice:
    """Fewest sampled distance computations among policies within the bound; a nested loop if none saves three quarters.

    The sample is by hash of the id, at most about ``sample_rows`` rows; it only
    steers cost, never results.
    """
    clean = api.geometry.clean(r, spec.dim)
    n = clean.count()
    share = min(1.0, sample_rows / max(n, 1))
    some = clean.filter(F.pmod(F.xxhash64("id"), F.lit(1_000_000)) < int(share * 1_000_000)) if share < 1 else clean
    size = some.count()
    report = []
    for k, msl in grid:
        p = api.prepare(some, None, spec.with_(policy=SplitPolicy.both(k, msl)))
        factor = sum(p.counts_r.values()) / max(size, 1)
        report.append((k, msl, factor, measures.observed_dc(p).first()["dc"]))
    fits = [x for x in report if x[2] <= max_replication] or report[:1]
    k, msl, _, dc = min(fits, key=lambda x: (x[3], x[2]))
    method = "nlj" if n <= 2_000 and dc > size * size / 4 else "rqj"
    return Choice(SplitPolicy.both(k, msl), method, report)
