"""The join engine: worked example, properties, edge cases, every method against the definition."""

import math
import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from spacejoin.operators import adaptive, fractal, geometry, quantise, sweep
from spacejoin.operators.replicate import binary_codes, cell_coordinates, quad_codes, replicate, replicate_sql, split_binary, split_boxes
from spacejoin.plans import api, measures
from spacejoin.plans.spec import JoinSpec, SplitPolicy, level_cap
from spacejoin.sources import io

POLICIES = [
    SplitPolicy.none(),
    SplitPolicy.lines(1),
    SplitPolicy.both(2, 2),
    SplitPolicy.both(3, 0),
    SplitPolicy.levels(1),
    SplitPolicy.custom(lambda level, hits: (hits <= 2) & (level != 1)),
]


def vectors(spark, rows):
    return spark.createDataFrame([(i, list(map(float, v))) for i, v in rows], "id long, vec array<double>")


def brute(r, s, eps, p=math.inf):
    out = set()
    for i, x in r:
        for j, y in s if s is not None else r:
            gaps = [abs(a - b) for a, b in zip(x, y, strict=True)]
            d = max(gaps) if math.isinf(p) else sum(g**p for g in gaps) ** (1 / p)
            if d <= eps and (s is not None or i < j):
                out.add((i, j))
    return out


def found(df):
    rows = [(r["r_id"], r["s_id"]) for r in df.collect()]
    assert len(rows) == len(set(rows)), "a pair came twice"
    return set(rows)


def points(seed, n, d, ties=False):
    rng = random.Random(seed)
    draw = (lambda: rng.randrange(9) / 8) if ties else rng.random
    return [(i, [draw() for _ in range(d)]) for i in range(n)]


def test_worked_example():
    """A cube over two level-1 cells and one over the centre: two hits, one reported."""
    bits = 3
    x = split_boxes(np.array([[5, 3]]), np.array([[6, 4]]), bits, SplitPolicy.lines(1))
    y = split_boxes(np.array([[3, 3]]), np.array([[5, 4]]), bits, SplitPolicy.none())
    cx, cy = quad_codes(x[2], x[1], bits).to_pylist(), quad_codes(y[2], y[1], bits).to_pylist()
    assert cy == [""] and {c[0] for c in cx} == {"2", "3"}
    low = np.maximum([5, 3], [3, 3])
    cells = cell_coordinates(x[2], x[1], bits, "quad")
    hits = [((low >> (bits - level)) == cell).all() for level, cell in zip(x[1], cells, strict=True)]
    assert sum(hits) == 1


@pytest.mark.parametrize("policy", POLICIES)
def test_fragments_tile_the_box(policy):
    rng = np.random.default_rng(1)
    bits, dim = 5, 3
    a = rng.integers(0, 32, (40, dim))
    b = np.minimum(a + rng.integers(0, 6, (40, dim)), 31)
    row, level, fa, fb = split_boxes(a, b, bits, policy)
    for i in range(len(a)):
        mine = row == i
        assert (fb[mine] - fa[mine] + 1).prod(axis=1).sum() == (b[i] - a[i] + 1).prod()
    # a fragment lies in its cell, and cells of one box are disjoint
    assert ((fa >> (bits - level)[:, None]) == (fb >> (bits - level)[:, None])).all()
    codes = quad_codes(fa, level, bits).to_pylist()
    for i in range(len(a)):
        own = [codes[k] for k in np.flatnonzero(row == i)]
        assert not any(x != y and y.startswith(x) for x in own for y in own)


def test_binary_partitioning_and_cover():
    rng = np.random.default_rng(2)
    a = rng.integers(0, 16, (30, 2))
    b = np.minimum(a + rng.integers(0, 5, (30, 2)), 15)
    for policy, steps in ((SplitPolicy.levels(3), None), (SplitPolicy(max_lines=None, cover=True), None), (SplitPolicy(max_lines=None, cover=True), 5)):
        row, level, fa, fb = split_binary(a, b, 4, policy, steps)
        for i in range(len(a)):
            mine = row == i
            assert (fb[mine] - fa[mine] + 1).prod(axis=1).sum() == (b[i] - a[i] + 1).prod()
        codes = binary_codes(fa, level, 4).to_pylist()
        assert [len(c) for c in codes] == level.tolist()
    full = split_binary(np.array([[0, 0]]), np.array([[15, 15]]), 4, SplitPolicy(max_lines=None, cover=True))
    assert full[1].tolist() == [0]


def test_both_replication_paths_agree(spark):
    grid = geometry.make_grid(JoinSpec(eps=0.05, dim=3, mode="unit", max_level=5), None)
    df = geometry.grid_vectors(vectors(spark, points(3, 60, 3)), grid)
    for policy in POLICIES[:5]:
        cols = ("id", "code", "level", "cell", "fa", "fb")
        x = replicate(df, 3, 5, policy, corners=True).select(*cols).collect()
        y = replicate_sql(df, 3, 5, policy).select(*cols).collect()
        assert sorted(map(repr, x)) == sorted(map(repr, y))


def test_policy_in_sql_and_guard():
    assert "hits <= 2" in SplitPolicy.both(2, 1).sql("level", "hits")
    with pytest.raises(ValueError):
        POLICIES[5].sql("level", "hits")
    assert not SplitPolicy.levels(9).allows(np.array([0]), np.array([13]))[0]
    with pytest.raises(ValueError):
        JoinSpec(eps=0.1, dim=2, p=0.5)


@pytest.mark.parametrize("seed,d,eps,ties", [(1, 2, 0.06, False), (2, 4, 0.2, False), (3, 3, 0.125, True)])
def test_every_method_equals_the_definition(spark, seed, d, eps, ties):
    rows = points(seed, 90, d, ties)
    df = vectors(spark, rows)
    for p in (math.inf, 2.0):
        want = brute(rows, None, eps, p)
        spec = JoinSpec(eps=eps, dim=d, p=p, policy=SplitPolicy.both(2, 2))
        for method in ("rqj", "sweep", "lfj", "zcj", "ghj", "band", "nlj"):
            assert found(api.self_join(df, spec, method)) == want, method
    assert len(found(api.self_join(df, spec, ordered=True))) == 2 * len(want)


def test_two_sets_policies_and_dedup(spark):
    r, s = points(5, 70, 3), [(i + 1000, v) for i, v in points(6, 60, 3)]
    x, y = vectors(spark, r), vectors(spark, s)
    want = brute(r, s, 0.12)
    for policy in POLICIES:
        assert found(api.similarity_join(x, y, JoinSpec(eps=0.12, dim=3, policy=policy))) == want
    for change in ({"dedup": "hash"}, {"dedup": "sort"}, {"dedup": "refcode"}, {"reference": "upper"}, {"reference": "centre"}, {"broadcast_rows": 0}, {"mode": "uniform"}, {"mode": "unit"}):
        assert found(api.similarity_join(x, y, JoinSpec(eps=0.12, dim=3, policy=SplitPolicy.both(2, 2)).with_(**change))) == want
    assert found(api.similarity_join(x, y, JoinSpec(eps=0.12, dim=3), "sweep")) == want
    twice = api.rqj(x, y, JoinSpec(eps=0.12, dim=3, policy=SplitPolicy.both(3, 2), dedup="none"))
    assert twice.count() > len(want) and twice.distinct().count() == len(want)


def test_edges_twins_and_dirty_rows(spark):
    spec = JoinSpec(eps=0.25, dim=2, policy=SplitPolicy.both(2, 2))
    rows = [(1, [0.0, 0.0]), (2, [0.25, 0.0]), (3, [0.5, 0.25]), (4, [0.5, 0.25]), (5, [1.0, 1.0]), (6, [1 - 2**-53, 0.75])]
    assert found(api.rqj(vectors(spark, rows), None, spec)) == brute(rows, None, 0.25)
    dirty = spark.createDataFrame(
        [(1, [0.0, 0.0], 9), (2, None, 9), (3, [1.0], 9), (4, [math.nan, 0.0], 9), (5, [math.inf, 0.0], 9), (None, [0.0, 0.0], 9), (6, [0.1, 0.1], 9)],
        "id long, vec array<double>, code int",
    )
    assert found(api.rqj(dirty, None, spec)) == {(1, 6)}
    assert sorted(r["reason"] for r in geometry.rejects(dirty, 2).collect()) == ["infinite", "no id", "no vector", "not a number", "wrong dimension"]
    none = vectors(spark, [])
    for method in ("rqj", "sweep", "lfj", "ghj"):
        assert api.self_join(none, spec, method).count() == 0
        assert api.similarity_join(none, dirty, spec, method).count() == 0
        assert api.similarity_join(dirty, none, spec, method).count() == 0
    assert found(api.rqj(vectors(spark, rows), None, spec.with_(eps=3.0))) == brute(rows, None, 3.0)
    assert found(api.rqj(vectors(spark, rows), None, spec.with_(eps=0.0))) == {(3, 4)}


def test_hot_cell(spark):
    rows = [(i, [0.3, 0.3]) for i in range(120)] + points(8, 0, 2) + [(500 + i, [i / 50, 0.9]) for i in range(50)]
    assert found(api.rqj(vectors(spark, rows), None, JoinSpec(eps=0.01, dim=2))) == brute(rows, None, 0.01)


def test_boxes(spark):
    rng = random.Random(4)
    rows = []
    for i in range(60):
        lo = [rng.uniform(-50, 50), rng.uniform(0, 1)]
        rows.append((i, lo, [lo[0] + rng.choice([0, 0.5, 20]), lo[1] + rng.choice([0, 0.1])]))
    rows.append((99, [-60.0, -1.0], [60.0, 2.0]))
    df = spark.createDataFrame(rows, "id long, lo array<double>, hi array<double>")
    touch = lambda a, b: all(a[1][k] <= b[2][k] and b[1][k] <= a[2][k] for k in range(2))
    want = {(a[0], b[0]) for a in rows for b in rows if a[0] < b[0] and touch(a, b)}
    for policy in (SplitPolicy.none(), SplitPolicy.both(2, 3)):
        spec = JoinSpec(eps=0.0, dim=2, max_level=8, policy=policy)
        assert found(api.intersection_join(df, None, spec)) == want
        both = found(api.intersection_join(df, df, spec))
        assert {p for p in both if p[0] < p[1]} == want


def test_domain_mapping():
    assert geometry.mapped_threshold(0.1) == pytest.approx(0.09)
    assert level_cap(0.25) == 1 and level_cap(1e-4) == 13


def test_map_to_unit_keeps_pairs(spark):
    rows = points(12, 40, 2)
    moved = geometry.map_to_unit(vectors(spark, rows), 0.1).collect()
    shifted = [(r["id"], r["vec"]) for r in moved]
    assert all(0.05 <= v <= 0.95 for _, x in shifted for v in x)
    assert brute(shifted, None, geometry.mapped_threshold(0.1) * (1 + 1e-12)) == brute(rows, None, 0.1)


def test_plan_has_no_product_and_no_shuffle_behind_the_join(spark):
    df = vectors(spark, points(1, 50, 3))
    plan = api.rqj(df, None, JoinSpec(eps=0.05, dim=3, policy=SplitPolicy.both(2, 2)))._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    top = plan[: plan.index("Join")]
    assert "Exchange" not in top


def test_sweep_counts_and_runs(spark):
    df = vectors(spark, points(2, 80, 2))
    row = api.sweep_join(df, None, JoinSpec(eps=0.02, dim=2), counters=True).first()
    assert row["peak_stack"] >= 1 and row["tests"] >= row["pairs"]
    rng = random.Random(1)
    runs = sweep.run_lengths((rng.random() for _ in range(20_000)), 200)
    assert sum(runs) == 20_000 and 1.7 < np.mean(runs[1:-1]) / 200 < 2.3


def test_observed_distance_computations(spark):
    rows = points(3, 70, 2)
    for policy in (SplitPolicy.none(), SplitPolicy.both(2, 2)):
        p = api.prepare(vectors(spark, rows), None, JoinSpec(eps=0.05, dim=2, policy=policy))
        f = [(r["id"], r["code"], r["level"]) for r in p.r.collect()]
        want = sum(1 for x in f for y in f if x[0] != y[0] and x[1].startswith(y[1]) and (x[2] > y[2] or x[0] < y[0]))
        assert measures.observed_dc(p).first()["dc"] == want
    r, s = vectors(spark, rows), vectors(spark, [(i + 500, v) for i, v in points(4, 50, 2)])
    p = api.prepare(r, s, JoinSpec(eps=0.05, dim=2, policy=SplitPolicy.both(2, 2)))
    assert measures.observed_dc(p).first()["dc"] == api.candidates(p, overlap=False).count()


def test_adaptive_quantised_fractal(spark):
    rows = points(5, 150, 4)
    df = vectors(spark, rows)
    choice = adaptive.choose_policy(df, JoinSpec(eps=0.02, dim=4), max_replication=1.5, grid=((0, 0), (2, 0)))
    assert choice.report[1][2] <= 1.5 and choice.policy == SplitPolicy.both(2, 0)
    assert found(quantise.rqj_late(df, JoinSpec(eps=0.1, dim=4, policy=SplitPolicy.both(2, 2)))) == brute(rows, None, 0.1)
    line = vectors(spark, [(i, [i / 2000, i / 2000]) for i in range(2000)])
    counts = fractal.box_counts(line, 2, [1, 2, 3, 4], geometry.data_bounds(line, 2))
    assert fractal.dimension(counts, 2).first()["d2"] == pytest.approx(1.0, abs=0.05)
    assert fractal.dimension(counts, 0).first()["d0"] == pytest.approx(1.0, abs=0.05)


def test_fragments_table_and_formats(spark, tmp_path):
    df = vectors(spark, points(1, 20, 3))
    for fmt in ("parquet", "orc", "json", "csv", "text"):
        io.write_vectors(df, str(tmp_path / fmt), fmt)
        assert sorted(map(repr, io.read_vectors(spark, str(tmp_path / fmt), fmt).collect())) == sorted(map(repr, df.collect()))
    with pytest.raises(ValueError):
        df.withColumn("id", F.col("id").cast("string")).write.parquet(str(tmp_path / "v.parquet"))
        io.load(spark, str(tmp_path), "v", io.VECTORS)
    assert io.uniform_cubes(spark, 100, 4).count() == 100


def test_codes_are_ordered_prefix_first():
    a = np.array([[0, 0], [0, 0], [5, 6], [7, 7]])
    level = np.array([0, 2, 3, 3])
    codes = quad_codes(a, level, 3).to_pylist()
    assert codes == sorted(codes) and codes[0] == "" and isinstance(quad_codes(a, level, 3), pa.StringArray)
