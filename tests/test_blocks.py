"""Hot cells met by blocks: every method against brute force, with blocks forced on small sets."""

import math

import numpy as np
import pytest

from spacejoin.plans import api
from spacejoin.plans.spec import JoinSpec, SplitPolicy

FORCED = {"block_pairs": -1, "block_mates": 0, "zone_rows": 100, "salts": 3}


def _set(spark, n, dim, seed, first=0):
    rng = np.random.default_rng(seed)
    x = np.round(rng.normal(0.5, 0.15, (n, dim)), 3)
    x[n // 2 : n // 2 + 20] = x[0]  # copies, all in one zone
    return x, spark.createDataFrame([(first + i, v.tolist()) for i, v in enumerate(x)], "id long, vec array<double>")


def _brute(x, y, eps, p, one_set):
    gap = np.abs(x[:, None, :] - y[None, :, :])
    near = (gap <= eps).all(axis=2)
    if not math.isinf(p):
        near &= (gap**p).sum(axis=2) ** (1 / p) <= eps * (1 - 1e-12)
    found = set(zip(*(i.tolist() for i in np.nonzero(near)), strict=True))
    return {(i, j) for i, j in found if i < j} if one_set else {(i, 1000 + j) for i, j in found}


CASES = {
    "rqj": (api.rqj, {"policy": SplitPolicy.both(2, 2)}),
    "rqj_k1": (api.rqj, {"policy": SplitPolicy.lines(1)}),
    "rqj_msl0": (api.rqj, {"policy": SplitPolicy.levels(0)}),
    "hash": (api.rqj, {"policy": SplitPolicy.both(2, 2), "dedup": "hash"}),
    "binary": (api.rqj, {"policy": SplitPolicy.levels(3), "partitioning": "binary"}),
    "l1": (api.rqj, {"p": 1.0}),
    "lp3": (api.rqj, {"p": 3.0}),
    "sweep": (api.sweep_join, {"policy": SplitPolicy.both(3, 0)}),
    "lfj": (api.level_file_join, {}),
    "zcj": (api.z_cover_join, {"cover_levels": 2}),
    "nlj": (api.nested_loop_join, {}),
}


@pytest.mark.parametrize("one_set", [True, False])
@pytest.mark.parametrize("case", CASES)
def test_blocks_equal_brute_force(spark, case, one_set):
    join, options = CASES[case]
    x, r = _set(spark, 300, 3, 1)
    y, s = _set(spark, 200, 3, 2, 1000)
    spec = JoinSpec(eps=0.0507, dim=3, **options, **FORCED)
    got = [tuple(t) for t in join(r, None if one_set else s, spec).select("r_id", "s_id").collect()]
    assert len(got) == len(set(got))
    assert set(got) == _brute(x, x if one_set else y, 0.0507, spec.p, one_set)


def test_hot_cells_are_not_broadcast_or_salted(spark):
    """Failed before: shallow rows went to the driver and to every executor, or were repeated once a salt."""
    _, r = _set(spark, 300, 3, 1)
    plan = api.level_file_join(r, None, JoinSpec(eps=0.05, dim=3, **FORCED))._jdf.queryExecution().toString()
    assert "Broadcast" not in plan and "salt" not in plan and "MapInArrow" in plan


@pytest.mark.parametrize("one_set", [True, False])
def test_boxes_by_blocks(spark, one_set):
    rng = np.random.default_rng(3)

    def boxes(n, first):
        lo = rng.random((n, 2))
        hi = lo + rng.random((n, 2)) ** 4  # a few long ones
        rows = [(first + i, a.tolist(), b.tolist()) for i, (a, b) in enumerate(zip(lo, hi, strict=True))]
        return lo, hi, spark.createDataFrame(rows, "id long, lo array<double>, hi array<double>")

    a, b, r = boxes(150, 0)
    c, d, s = (a, b, None) if one_set else boxes(100, 1000)
    got = [tuple(t) for t in api.intersection_join(r, s, JoinSpec(eps=0.0, dim=2, max_level=8, policy=SplitPolicy.both(3, 0), **FORCED)).collect()]
    touch = ((a[:, None] <= d[None]) & (c[None] <= b[:, None])).all(axis=2)
    found = set(zip(*(i.tolist() for i in np.nonzero(touch)), strict=True))
    assert len(got) == len(set(got))
    assert set(got) == ({(i, j) for i, j in found if i < j} if one_set else {(i, 1000 + j) for i, j in found})


def test_few_rows_that_all_others_probe_are_hot(spark):
    """Failed before: a deep level counted by its own rows alone, and met all deeper fragments pair by pair."""
    from spacejoin.operators import prefix

    rows = [(i, "1", 1) for i in range(10)] + [(100 + i, f"1{i % 8}", 2) for i in range(200)]
    build = spark.createDataFrame(rows, "id long, code string, level int")
    probe = prefix._probe(build, "r", [1, 2], 1, strict=False)
    spec = JoinSpec(eps=0.1, dim=3, block_pairs=1000, block_mates=8)
    assert sorted(prefix.hot_levels(build, {1: 10, 2: 200}, spec, prefix.Cut(1, True, 3), 210, probe)) == [1, 2]


def test_fragments_of_one_set_are_dealt_once_for_all_levels(spark):
    """Failed before: each box was repeated for every level that it asks, with all its columns, and so filled the disk."""
    rows = [(i, [i / 40, i / 90], [i / 40 + 0.01 * i, i / 90 + 0.1]) for i in range(40)]
    boxes = spark.createDataFrame(rows, "id long, lo array<double>, hi array<double>")
    vectors = boxes.selectExpr("id", "lo AS vec")
    for pairs in (
        api.intersection_join(boxes, None, JoinSpec(eps=0.0, dim=2, max_level=8, policy=SplitPolicy.both(3, 0), **FORCED)),
        api.rqj(vectors, None, JoinSpec(eps=0.05, dim=2, policy=SplitPolicy.both(2, 2), **FORCED)),
        api.rqj(vectors, None, JoinSpec(eps=0.05, dim=2, policy=SplitPolicy.levels(3), partitioning="binary", **FORCED)),
        api.z_cover_join(vectors, None, JoinSpec(eps=0.05, dim=2, cover_levels=2, **FORCED)),
    ):
        plan = pairs._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("Generate explode") == 1 and " Join " not in plan


def test_shallow_fragments_of_the_sweep_are_dealt_once(spark):
    """Failed before: the sweep's shallow pairs came with all columns of both rows, from rows repeated for every level."""
    _, vectors = _set(spark, 100, 2, 4)
    pairs = api.sweep_join(vectors, None, JoinSpec(eps=0.05, dim=2, policy=SplitPolicy.both(3, 0), **FORCED))
    plan = pairs._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Generate explode") == 1 and " Join " not in plan and "r_vec" not in plan


@pytest.mark.parametrize("run_cost", [0, 10**9])
def test_nest_by_cells_and_at_once(monkeypatch, run_cost):
    """New with the join of nested fragments: both ways within a zone, with deep rows that are stored there and ask elsewhere."""
    import pyarrow as pa

    from spacejoin.operators import blocks

    monkeypatch.setattr(blocks, "RUN_COST", run_cost)
    rng, n, bits, eps = np.random.default_rng(5), 400, 4, 0.1
    x = np.round(rng.random((n, 2)) * 0.99, 2)
    level = rng.integers(0, 4, n)
    cell = (x * 16).astype(int) >> (bits - level)[:, None]
    held, asks = rng.random(n) < 0.8, (rng.random(n) < 0.5) & (level < 3)
    columns = {"id": rng.permutation(n), "vec": list(x), "level": level, "cell": list(cell), "held": held, "asks": asks}
    nest = blocks._Nest([pa.RecordBatch.from_pydict(columns)], blocks.Near(2, (eps, eps)), (1, 0), None)
    got = [(i, j) for part in nest.pairs() for i, j in zip(part[0].tolist(), part[1].tolist(), strict=True)]
    ids, found = columns["id"], set()
    for i in np.flatnonzero(asks):
        for j in np.flatnonzero(held):
            inner = level[i] > level[j] or (level[i] == level[j] and ids[i] < ids[j])
            if inner and (cell[i] >> (level[i] - level[j]) == cell[j]).all() and (np.abs(x[i] - x[j]) <= eps).all():
                found.add((int(ids[i]), int(ids[j])))
    assert len(found) > 100 and len(got) == len(set(got)) and set(got) == found


@pytest.mark.parametrize("p", [1.0, 2.0, math.inf])
def test_nested_loop_of_one_set_is_decided_in_the_kernel(spark, p):
    """Only ids and distances come back from Python, for the same pairs and distances as by brute force."""
    x, r = _set(spark, 300, 3, 5)
    pairs = api.nested_loop_join(r, None, JoinSpec(eps=0.0505, dim=3, p=p, **FORCED))
    assert "r_vec" not in pairs._jdf.queryExecution().optimizedPlan().toString()
    got = {(a.r_id, a.s_id): a.dist for a in pairs.collect()}
    assert got.keys() == _brute(x, x, 0.0505, p, True)
    for (i, j), dist in got.items():
        gap = np.abs(x[i] - x[j])
        assert dist == pytest.approx(gap.max() if math.isinf(p) else (gap**p).sum() ** (1 / p))
