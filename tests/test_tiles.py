import math

import numpy as np
import pytest

from spacejoin.functions.metrics import round_6
from spacejoin.operators import tiles
from spacejoin.operators.blocks import Near
from spacejoin.plans import api
from spacejoin.plans.spec import JoinSpec, SplitPolicy


def vectors(rng, n, dim):
    """Axes of a few values, of many, and of one; copies and negative numbers."""
    kinds = [rng.integers(-3, 3, n) / 4, rng.normal(0, 1, n), rng.integers(0, 50, n) / 49, np.full(n, 2.5), rng.random(n)]
    vec = np.stack([kinds[i % 5] for i in range(dim)], axis=1)
    vec[n // 2 : n // 2 + n // 8] = vec[: n // 8]
    return vec


def brute(ids, vec, eps, p):
    eps = np.broadcast_to(eps, vec.shape[1])
    out = {}
    for x in range(len(ids)):
        gap = np.abs(vec - vec[x])
        dist = gap.max(axis=1) if math.isinf(p) else gap.sum(axis=1) if p == 1 else np.sqrt((gap * gap).sum(axis=1))
        keep = (gap <= eps).all(axis=1) & (ids > ids[x]) & (dist <= (math.inf if math.isinf(p) else eps.max()))
        out |= {(int(ids[x]), int(ids[y])): float(dist[y]) for y in np.flatnonzero(keep)}
    return out


CASES = [(1, 0.1, math.inf), (2, 0.25, 1), (3, 0.3, 2), (4, (0.25, 0.1, 0.021, 0.0), math.inf), (6, 0.5, 2), (2, (1e-13, 0.3), math.inf), (2, (0.0, 1e-300), math.inf)]


@pytest.mark.parametrize("dim,eps,p", CASES)
def test_mates_are_all_pairs_by_definition(monkeypatch, dim, eps, p):
    monkeypatch.setattr(tiles, "CHUNK", 50)
    rng = np.random.default_rng(dim)
    vec, ids = vectors(rng, 300, dim), rng.permutation(10_000)[:300]
    near = Near(dim, eps if isinstance(eps, tuple) else (eps,) * dim, p)
    axes, every = [np.ascontiguousarray(vec[:, k]) for k in range(dim)], np.arange(300)
    got = [(int(i), int(j), float(d)) for x in tiles.mates(ids, axes, every, every, near) for i, j, d in zip(*x, strict=True)]
    want = brute(ids, vec, near.eps, p)
    assert len(got) == len(want)
    assert {(i, j) for i, j, _ in got} == set(want)
    assert all(d == pytest.approx(want[i, j], abs=1e-12) for i, j, d in got)


@pytest.mark.parametrize("side", [(1,), (2,), (1, 2, 4, 8, 16)])
@pytest.mark.parametrize("axes", [1, 2, 3])
def test_full_cells_meet_by_tiles(spark, monkeypatch, axes, side):
    monkeypatch.setattr(tiles, "SIDES", side)
    monkeypatch.setattr(tiles, "TILE_ROWS", 40)  # so that tiles are dealt again
    rng = np.random.default_rng(7)
    vec = vectors(rng, 500, 3)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vec)], "id long, vec array<double>")
    got = api.grid_hash_join(df, None, JoinSpec(eps=0.26, dim=3, block_pairs=0, block_mates=0), axes=axes)
    # before, each row was shuffled once for every cell around its own
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" not in plan and "MapInArrow" in plan
    rows = got.collect()
    want = brute(np.arange(500), vec, 0.26, math.inf)
    assert len(rows) == len(want) and {(r["r_id"], r["s_id"]): r["dist"] for r in rows} == want


def test_one_spot_and_no_rows(spark):
    spec = JoinSpec(eps=0.1, dim=2, block_pairs=0, block_mates=0)
    df = spark.range(60).selectExpr("id", "array(0.5D, -1D) AS vec")
    got = [tuple(r) for r in api.grid_hash_join(df, None, spec).collect()]
    assert sorted(got) == [(i, j, 0.0) for i in range(60) for j in range(i + 1, 60)]
    assert api.grid_hash_join(df.limit(0), None, spec).collect() == []


def test_rounding_is_that_of_spark(spark):
    from pyspark.sql import functions as F

    odd = [None, math.nan, math.inf, -math.inf, 0.0, -0.0, 5e-7, -5e-7, 4.9999999e-7, 1.0000005, 0.1234565, 999999.9999995, 1e6, 1e19, -1e300]
    df = spark.createDataFrame([(x,) for x in odd], "x double").unionByName(spark.range(100_000).select(F.rand(1).alias("x")))
    df = df.unionByName(spark.range(100_000).select(((F.col("id") + 0.5) / 1e6).alias("x")))
    assert df.filter(~F.round("x", 6).eqNullSafe(round_6(F.col("x")))).collect() == []


POLICIES = [SplitPolicy(), SplitPolicy.none(), SplitPolicy.both(1, 1), SplitPolicy.lines(2), SplitPolicy.levels(0)]


@pytest.mark.parametrize("policy", POLICIES)
@pytest.mark.parametrize("dim,p", [(1, math.inf), (3, 2), (4, math.inf), (5, 1)])
def test_fragments_meet_in_tiles(spark, monkeypatch, policy, dim, p):
    monkeypatch.setattr(tiles, "TILE_ROWS", 90)
    monkeypatch.setattr(tiles, "ASKS", 30)
    monkeypatch.setattr(tiles, "CHUNK", 70)
    rng = np.random.default_rng(dim)
    vec = vectors(rng, 300, dim)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vec)], "id long, vec array<double>")
    got = api.rqj(df, None, JoinSpec(eps=0.21, dim=dim, p=p, policy=policy, dealt_rows=0))
    # before, fragments were stored and shuffled
    assert "fragments-" not in got._jdf.queryExecution().toString()
    rows = got.collect()
    want = brute(np.arange(300), vec, 0.21, p)
    assert len(rows) == len(want) and {(r["r_id"], r["s_id"]) for r in rows} == set(want)
    assert all(r["dist"] == pytest.approx(want[r["r_id"], r["s_id"]], abs=1e-12) for r in rows)
