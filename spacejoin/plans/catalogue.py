"""All registered queries of the join engine, each with the SQL that DuckDB answers alike, where there is one."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import codes, metrics, udfs
from ..operators import adaptive, fractal, geometry, quantise, refcell
from ..operators.replicate import replicate, replicate_sql
from ..sources import features as V
from ..sources import io
from ..sources.features import View
from . import api, measures, oracles
from . import costmodel as M
from .spec import JoinSpec, SplitPolicy
from .store import place

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
INF = math.inf


def add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle is not None:
        ORACLES[name] = oracle


def rounded(pairs: DataFrame) -> DataFrame:
    return pairs.select("r_id", "s_id", metrics.round_6(F.col("dist")).alias("dist"))


def _pairs(spark, sf_dir, view: View, other: View | None, spec: JoinSpec, join) -> DataFrame:
    return rounded(join(view.vectors(spark, sf_dir), None if other is None else other.vectors(spark, sf_dir), spec))


def add_join(name: str, view: View, eps, *, other: View | None = None, p: float = INF, join=api.rqj, oracle: str | None = None, **options) -> None:
    spec = JoinSpec(eps=eps, dim=view.dim, p=p, **options)
    add(name, partial(_pairs, view=view, other=other, spec=spec, join=join), oracle or oracles.pairs(view, other, eps, p))


# --- joins -----------------------------------------------------------------------

_2_2, _3_0, _3_2 = SplitPolicy.both(2, 2), SplitPolicy.both(3, 0), SplitPolicy.both(3, 2)
EMB4 = V.emb(4)

add_join("rqj_doc16_linf", V.DOC16, 1e-3, policy=_3_2)
add_join("rqj_doc16_e4", V.DOC16, 1e-4, policy=_3_2)
add_join("rqj_doc16_l2", V.DOC16, 5e-3, p=2.0, policy=_3_0)
add_join("rqj_doc16_l1", V.DOC16, 5e-3, p=1.0, policy=_3_0)
add_join("rqj_doc16_lp3", V.DOC16, 5e-3, p=3.0, policy=_3_0)
add_join("rqj_doc16_sample10", V.DOC16_10, 1e-2, policy=_3_0)
add_join("rqj_emb4", EMB4, 0.05)
add_join("rqj_emb2", V.emb(2), 0.01)
add_join("rqj_emb16", V.emb(16), 0.15, policy=SplitPolicy.lines(2))
add_join("rqj_emb64", V.emb(64), 0.3, policy=SplitPolicy.both(2, 0))
add_join("rqj_emb8", V.emb(8), 0.1, policy=SplitPolicy.lines(2))
add_join("rqj_line4", V.LINE4, 0.0199)
add_join("rqj_line4_sample10", V.LINE4_10, 0.0199)
add_join("rqj_u10", V.u10(), 0.1, policy=SplitPolicy.both(4, 0), mode="unit")
add_join("rqj_evt3", V.EVT3, (1 / 6, 1.0, 0.5))
add_join("rqj_bench_docs", V.BENCH16, 2e-2, other=V.DOC16, policy=_3_0)
add_join("rqj_cust_supp", V.CUST1, 5.0, other=V.SUPP1)
add_join("rqj_part2", V.PART2, 0.0199)


def _ordered(spark, sf_dir) -> DataFrame:
    return rounded(api.self_join(EMB4.vectors(spark, sf_dir), JoinSpec(eps=0.05, dim=4), ordered=True))


_both = oracles.pairs(EMB4, None, 0.05)
add("rqj_ordered_self", _ordered, f"WITH p AS ({_both}) SELECT r_id, s_id, dist FROM p UNION ALL SELECT s_id AS r_id, r_id AS s_id, dist FROM p")


def _boxes(spark, sf_dir, make, **options) -> DataFrame:
    return api.intersection_join(make(spark, sf_dir), None, JoinSpec(eps=0.0, dim=2, max_level=12, policy=_3_0, **options))


_ORDER_BOXES = (
    "SELECT o_orderkey AS id, cast(datediff('day', date '1970-01-01', cast(o_orderdate as date)) as double) AS l0, "
    "cast(datediff('day', date '1970-01-01', cast(o_orderdate as date)) as double) + 3 AS h0, "
    "o_totalprice - 100::double AS l1, o_totalprice + 100::double AS h1 FROM orders"
)
_EVENT_BOXES = (
    "SELECT event_id AS id, floor(epoch(ts)) AS l0, floor(epoch(ts)) + greatest(value, 0) AS h0, value - 0.5::double AS l1, "
    "value + 0.5::double AS h1 FROM events WHERE value IS NOT NULL"
)
_TOUCH = (
    "WITH b AS ({}) SELECT x.id AS r_id, y.id AS s_id FROM b x JOIN b y ON x.id < y.id AND x.l0 <= y.h0 AND y.l0 <= x.h0 "
    "AND x.l1 <= y.h1 AND y.l1 <= x.h1"
)
add("rqj_boxes_orders", partial(_boxes, make=V.order_boxes), _TOUCH.format(_ORDER_BOXES))
add("rqj_boxes_events", partial(_boxes, make=V.event_boxes), _TOUCH.format(_EVENT_BOXES))

for _name, _policy in {
    "k0": SplitPolicy.none(),
    "k1": SplitPolicy.lines(1),
    "k2": SplitPolicy.lines(2),
    "k3": SplitPolicy.lines(3),
    "msl0": SplitPolicy.levels(0),
    "msl2": SplitPolicy.levels(2),
    "both": SplitPolicy.both(2, 1),
    "custom": SplitPolicy.custom(lambda level, hits: (hits <= 2) & (level != 1)),
}.items():
    add_join(f"rqj_policy_{_name}", EMB4, 0.05, policy=_policy)


def _adaptive(r, s, spec: JoinSpec) -> DataFrame:
    choice = adaptive.choose_policy(r, spec, max_replication=2.0, grid=((0, 0), (2, 0), (2, 2)))
    return api.METHODS[choice.method](r, s, spec.with_(policy=choice.policy))


def _by_table_function(r, s, spec: JoinSpec) -> DataFrame:
    """Fragments by the SQL table function, prefixes met in SQL on the level's own length."""
    spark = r.sparkSession
    udfs.register(spark)
    grid = geometry.make_grid(spec, geometry.data_bounds(r, spec.dim))
    geometry.grid_vectors(geometry.clean(r, spec.dim), grid).createOrReplaceTempView("sj_boxes")
    cut = spark.sql(
        f"SELECT id, vec, a, f.code, f.level, f.fa FROM sj_boxes, LATERAL replicate_box(a, b, {grid.bits}, 2, 1) f"
    )
    cut.createOrReplaceTempView("sj_parts")
    return spark.sql(
        f"""SELECT least(x.id, y.id) AS r_id, greatest(x.id, y.id) AS s_id, linf_distance(x.vec, y.vec) AS dist
        FROM (SELECT *, explode(sequence(0, level)) AS at FROM sj_parts) x
        JOIN sj_parts y ON substring(x.code, 1, x.at) = y.code AND x.at = y.level
        WHERE x.id <> y.id AND (x.level > y.level OR x.id < y.id) AND linf_distance(x.vec, y.vec) <= {spec.eps!r}
        AND forall(sequence(0, {spec.dim - 1}), i ->
            shiftright(greatest(x.a[i], y.a[i]), {grid.bits} - x.level) = shiftright(x.fa[i], {grid.bits} - x.level))"""
    )


add_join("rqj_policy_adaptive", EMB4, 0.05, join=_adaptive)
add_join("rqj_binary_partition", EMB4, 0.05, policy=SplitPolicy.levels(3), partitioning="binary")
add_join("rqj_prefix_equijoin", EMB4, 0.03, policy=_2_2, broadcast_rows=0)
add_join("rqj_broadcast_shallow", EMB4, 0.03, policy=_2_2)
add_join("rqj_sweep", V.DOC16, 1e-3, policy=_2_2, join=api.sweep_join)
add_join("rqj_hybrid", EMB4, 0.05, policy=_3_0, join=api.sweep_join)
add_join("rqj_sweep_two_sets", V.BENCH16, 2e-2, other=V.DOC16, policy=_3_0, join=api.sweep_join)
add_join("rqj_sql_replication", EMB4, 0.05, policy=_2_2, join=partial(api.rqj, path="sql"))
add_join("rqj_sql_udtf", EMB4, 0.05, join=_by_table_function)
add_join("rqj_late_vectors", EMB4, 0.05, policy=_2_2, join=lambda r, s, spec: quantise.rqj_late(r, spec))
add_join("rqj_uniform_scaling", V.DOC16, 1e-3, policy=_2_2, mode="uniform")

add_join("lfj_doc16", V.DOC16, 1e-3, join=api.level_file_join)
add_join("lfj_emb4", EMB4, 0.05, join=api.level_file_join)


def _level_files(r, s, spec: JoinSpec) -> DataFrame:
    return api.level_file_join(r, s, spec, materialise=place(r.sparkSession, "level-files"))


add_join("lfj_files_doc16", V.DOC16, 1e-3, join=_level_files)
add_join("zcj_doc16", V.DOC16, 1e-2, join=api.z_cover_join, cover_levels=1)  # 16 halvings: each further level may double 16 times
add_join("zcj_emb4", EMB4, 0.05, join=api.z_cover_join)
for _n in (1, 2, 4):
    add_join(f"zcj_emb4_levels{_n}", EMB4, 0.05, join=api.z_cover_join, cover_levels=_n)
add_join("nlj_doc16", V.DOC16, 1e-3, join=api.nested_loop_join)
add_join("nlj_cust_supp", V.CUST1, 5.0, other=V.SUPP1, join=api.nested_loop_join)
add_join("ghj_doc16", V.DOC16, 1e-3, join=partial(api.grid_hash_join, axes=3))
add_join("ghj_line4", V.LINE4, 0.0199, join=partial(api.grid_hash_join, axes=2))
add_join("band_events", V.EVT2, (600.0, 1.0), join=api.band_join)

for _name, _options in {
    "hash": {"dedup": "hash"},
    "sort": {"dedup": "sort"},
    "refcell": {"dedup": "refcell"},
    "refcell_code": {"dedup": "refcode"},
    "refcell_upper": {"reference": "upper"},
    "refcell_centre": {"reference": "centre"},
}.items():
    add_join(f"dedup_{_name}", EMB4, 0.05, policy=_2_2, **_options)

# --- fragments, codes, measures ------------------------------------------------------

_ONE = "cast(1 as double)"
_TWO = "cast(2 as double)"


def _unit_emb(d: int) -> View:
    """The first axes moved into the unit cube."""
    e = V.emb(d)
    half = lambda axes: tuple(f"(cast({a} as double) + {_ONE}) / {_TWO}" for a in axes)
    return View(e.table, e.id, half(e.axes), "true", half(e.duck_axes))


UNIT4, U10, LINE4 = _unit_emb(4), V.u10(), V.LINE4


def _unit_spec(view: View, eps: float, bits: int, k: int = 0, msl: int | None = None) -> JoinSpec:
    return JoinSpec(eps=eps, dim=view.dim, mode="unit", max_level=bits, policy=SplitPolicy.both(k, bits if msl is None else msl))


def _gridded(spark, sf_dir, view: View, spec: JoinSpec) -> tuple[DataFrame, geometry.Grid]:
    grid = geometry.make_grid(spec, None)
    return geometry.grid_vectors(geometry.clean(view.vectors(spark, sf_dir), view.dim), grid), grid


def _min_cover(spark, sf_dir, view, eps, bits) -> DataFrame:
    df, _ = _gridded(spark, sf_dir, view, _unit_spec(view, eps, bits))
    a, b = F.col("a"), F.col("b")
    return df.select(
        "id",
        codes.min_cover(a, b, bits, (view.dim + 3) // 4).alias("code"),
        codes.min_cover_level(a, b, bits).cast("long").alias("level"),
    )


def _frag(spark, sf_dir, view, eps, bits, k, msl, path="arrow") -> DataFrame:
    spec = _unit_spec(view, eps, bits, k, msl)
    df, grid = _gridded(spark, sf_dir, view, spec)
    cut = replicate_sql if path == "sql" else replicate
    return cut(df.select("id", "a", "b"), view.dim, grid.bits, spec.policy).select("id", "code", F.col("level").cast("long"))


def add_fragments(name: str, view: View, eps: float, bits: int, k: int, msl: int | None, path: str = "arrow") -> None:
    add(name, partial(_frag, view=view, eps=eps, bits=bits, k=k, msl=msl, path=path), oracles.fragments(view, eps, bits, k, msl))


add("codes_mincover_emb4", partial(_min_cover, view=UNIT4, eps=0.03, bits=5), oracles.min_cover_codes(UNIT4, 0.03, 5))
add("codes_mincover_doc16", partial(_min_cover, view=V.DOC16, eps=1e-3, bits=6), oracles.min_cover_codes(V.DOC16, 1e-3, 6))
add("codes_mincover_u10", partial(_min_cover, view=U10, eps=0.01, bits=6), oracles.min_cover_codes(U10, 0.01, 6))
add("codes_mincover_line4", partial(_min_cover, view=LINE4, eps=0.01, bits=6), oracles.min_cover_codes(LINE4, 0.01, 6))


def _binary_cover(spark, sf_dir) -> DataFrame:
    """Smallest cells of the binary partitioning, axes in turn: the leading digits both corners share."""
    df, grid = _gridded(spark, sf_dir, UNIT4, _unit_spec(UNIT4, 0.03, 5))
    steps = range(grid.bits * UNIT4.dim)
    full = [F.concat(*[codes.binary_digit(F.col(c), i, grid.bits, UNIT4.dim) for i in steps]) for c in ("a", "b")]
    level = F.coalesce(*[F.when(codes.binary_digit(F.col("a"), i, grid.bits, 4) != codes.binary_digit(F.col("b"), i, grid.bits, 4), i) for i in steps], F.lit(len(steps)))
    return df.select("id", F.substring(full[0], F.lit(1), level).alias("code"), level.cast("long").alias("level"))


def _binary_sql(bits: int = 5, dim: int = 4) -> str:
    digit = lambda c, i: f"(({c}{i % dim} >> {bits - 1 - i // dim}) & 1)"
    code = " || ".join(f"cast({digit('a', i)} as varchar)" for i in range(bits * dim))
    level = "CASE " + " ".join(f"WHEN {digit('a', i)} <> {digit('b', i)} THEN {i}" for i in range(bits * dim)) + f" ELSE {bits * dim} END"
    return f"SELECT id, substring({code}, 1, {level}) AS code, cast({level} as bigint) AS level FROM ({oracles.grid_corners(UNIT4, 0.03, bits)})"


add("codes_binary_emb4", _binary_cover, _binary_sql())


def _point_codes(spark, sf_dir) -> DataFrame:
    df = U10.vectors(spark, sf_dir)
    steps = F.transform("vec", lambda v: F.floor(v * F.lit(32.0)).cast("int"))
    return df.select("id", codes.point_code(steps, 5, 5, 3).alias("code"))


add(
    "codes_points_u10",
    _point_codes,
    "SELECT id, " + " || ".join(oracles._digits(10, level, 5) for level in range(5)) + " AS code FROM (SELECT id, "
    + ", ".join(f"cast(floor(v{i} * 32) as bigint) AS a{i}" for i in range(10)) + f" FROM ({U10.duck()}))",
)
add_fragments("fragments_emb4_k1_msl0", UNIT4, 0.03, 5, 1, 0)
add_fragments("fragments_emb4_k2_msl2", UNIT4, 0.03, 5, 2, 2)
add_fragments("fragments_emb4_k2_msl2_sql", UNIT4, 0.03, 5, 2, 2, "sql")
add_fragments("fragments_line4_k2_msl0", LINE4, 0.01, 6, 2, 0)


def _hist(spark, sf_dir, view, eps, bits, k, msl) -> DataFrame:
    h = measures.level_histogram(_frag(spark, sf_dir, view, eps, bits, k, msl))
    return h.select("level", "n", F.round("share", 6).alias("share"))


def add_histogram(name: str, view: View, eps: float, bits: int, k: int, msl: int) -> None:
    inner = oracles.fragments(view, eps, bits, k, msl)
    add(
        name,
        partial(_hist, view=view, eps=eps, bits=bits, k=k, msl=msl),
        f"SELECT level, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM ({inner}) GROUP BY level",
    )


add_histogram("level_hist_u10", U10, 1e-2, 6, 0, 0)
add_histogram("level_hist_u10_k3", U10, 1e-2, 6, 3, 0)
add_histogram("level_hist_doc16", V.DOC16, 1e-3, 6, 2, 2)
add_histogram("level_hist_emb4", UNIT4, 0.03, 5, 2, 2)


def _rates(spark, sf_dir) -> DataFrame:
    out = None
    for k, msl in ((0, 0), (1, 0), (2, 0), (2, 2)):
        f = _frag(spark, sf_dir, UNIT4, 0.03, 5, k, msl)
        row = measures.replication(f).select(F.lit(k).cast("long").alias("k"), F.lit(msl).cast("long").alias("msl"), "objects", "fragments", F.round("factor", 6).alias("factor"))
        out = row if out is None else out.unionByName(row)
    return out


add(
    "replication_rates",
    _rates,
    " UNION ALL ".join(
        f"SELECT cast({k} as bigint) AS k, cast({msl} as bigint) AS msl, count(distinct id) AS objects, count(*) AS fragments, "
        f"round(count(*) / count(distinct id), 6) AS factor FROM ({oracles.fragments(UNIT4, 0.03, 5, k, msl)})"
        for k, msl in ((0, 0), (1, 0), (2, 0), (2, 2))
    ),
)


def _prepared(spark, sf_dir, view: View, spec: JoinSpec) -> api.Prepared:
    return api.prepare(view.vectors(spark, sf_dir), None, spec)


_NESTED = "FROM f x JOIN f y ON starts_with(x.code, y.code) AND x.id <> y.id AND (x.level > y.level OR x.id < y.id)"


def _dc(spark, sf_dir, k, msl) -> DataFrame:
    return measures.observed_dc(_prepared(spark, sf_dir, UNIT4, _unit_spec(UNIT4, 0.03, 5, k, msl)))


for _k, _msl in ((0, 0), (2, 0), (2, 2)):
    add(
        f"dc_observed_emb4_k{_k}_msl{_msl}",
        partial(_dc, k=_k, msl=_msl),
        f"WITH f AS ({oracles.fragments(UNIT4, 0.03, 5, _k, _msl)}) SELECT count(*) AS dc {_NESTED}",
    )


def _dc_eq(spark, sf_dir) -> DataFrame:
    h = measures.level_histogram(_frag(spark, sf_dir, U10, 1e-2, 6, 3, 0))
    return measures.dc_from_levels(h, h, 2.0**10).select(F.round("dc", 2).alias("dc"))


add(
    "dc_from_levels_u10",
    _dc_eq,
    f"WITH h AS (SELECT level, count(*) AS n FROM ({oracles.fragments(U10, 1e-2, 6, 3, 0)}) GROUP BY level) "
    "SELECT round(sum(x.n * y.n * pow(1024.0::double, -least(x.level, y.level))), 2) AS dc FROM h x, h y",
)


def _by_k(spark, sf_dir, what: str) -> DataFrame:
    out = None
    for k in range(4):
        h = measures.level_histogram(_frag(spark, sf_dir, U10, 1e-2, 6, k, 0))
        value = measures.memory_from_levels(h, 2.0**10) if what == "memory" else measures.dc_from_levels(h, h, 2.0**10)
        row = value.select(F.lit(k).cast("long").alias("k"), F.round(value.columns[0], 6 if what == "memory" else 2).alias(what))
        out = row if out is None else out.unionByName(row)
    return out


add("memory_by_k", partial(_by_k, what="memory"), " UNION ALL ".join(
    f"SELECT cast({k} as bigint) AS k, round(sum(n * pow(1024.0::double, -level)) / sum(n), 6) AS memory FROM "
    f"(SELECT level, count(*) AS n FROM ({oracles.fragments(U10, 1e-2, 6, k, 0)}) GROUP BY level)" for k in range(4)
))
add("improvement_by_k", partial(_by_k, what="dc"), " UNION ALL ".join(
    f"SELECT cast({k} as bigint) AS k, round(sum(x.n * y.n * pow(1024.0::double, -least(x.level, y.level))), 2) AS dc FROM "
    + ", ".join(f"(SELECT level, count(*) AS n FROM ({oracles.fragments(U10, 1e-2, 6, k, 0)}) GROUP BY level) {v}" for v in "xy") for k in range(4)
))


def _observed(spark, sf_dir, eps: float, bits: int, msl: int) -> DataFrame:
    """Improvement over k = 0, replication and memory of cubes that were really cut, by their level counts."""
    hists = [measures.level_histogram(_frag(spark, sf_dir, U10, eps, bits, k, msl)).withColumn("k", F.lit(k).cast("long")) for k in range(4)]
    h = reduce(DataFrame.unionByName, hists).select("k", "level", "n")
    y = h.select("k", F.col("level").alias("j"), F.col("n").alias("m"))
    children = F.lit(2.0**10)
    each = F.col("n") * F.col("m") * F.pow(children, -F.least("level", "j").cast("double"))
    dc = h.join(y, "k").groupBy("k").agg(F.sum(each).alias("dc"))
    size = h.groupBy("k").agg(F.sum("n").alias("fragments"), F.sum(F.col("n") * F.pow(children, -F.col("level").cast("double"))).alias("residents"))
    plain = dc.filter("k = 0").select(F.col("dc").alias("plain"))
    return dc.join(size, "k").join(F.broadcast(plain)).select(
        "k", F.round(F.col("plain") / F.col("dc"), 6).alias("improvement"), "fragments", F.round("residents", 6).alias("residents")
    )


for _eps, _bits in ((1e-4, 13), (1e-3, 9), (1e-2, 6), (1e-1, 3)):
    for _msl in (0, 2):
        _cuts = " UNION ALL ".join(
            f"SELECT cast({k} as bigint) AS k, level, count(*) AS n FROM ({oracles.fragments(U10, _eps, _bits, k, _msl)}) GROUP BY level" for k in range(4)
        )
        add(
            f"improvement_observed_e{round(-math.log10(_eps))}_msl{_msl}",
            partial(_observed, eps=_eps, bits=_bits, msl=_msl),
            f"WITH h AS ({_cuts}), dc AS (SELECT x.k, sum(x.n * y.n * pow(1024.0::double, -least(x.level, y.level))) AS dc FROM h x JOIN h y ON x.k = y.k GROUP BY x.k) "
            "SELECT dc.k, round((SELECT dc FROM dc WHERE k = 0) / dc, 6) AS improvement, cast(sum(n) as bigint) AS fragments, "
            "round(sum(n * pow(1024.0::double, -level)), 6) AS residents FROM dc JOIN h ON h.k = dc.k GROUP BY dc.k, dc.dc",
        )


def _by_lines(spark, sf_dir, view: View, eps: float, bits: int) -> DataFrame:
    """Pairs found and nested fragment pairs met, for each number of lines that may be split."""
    out = None
    for k in range(5):
        spec = _unit_spec(view, eps, bits, k, 2)
        p = _prepared(spark, sf_dir, view, spec)
        inside, _ = api._near(spec)
        found = api.candidates(p).filter(api._once(spec, p.grid.bits, "r") & inside).agg(F.count(F.lit(1)).alias("pairs"))
        # nested pairs are counted by cell, not built; only those that may be near are
        row = found.join(measures.observed_dc(p)).select(F.lit(k).cast("long").alias("k"), "pairs", "dc")
        out = row if out is None else out.unionByName(row)
    return out


def add_by_lines(name: str, view: View, eps: float, bits: int) -> None:
    found = oracles.pairs(view, None, eps)
    add(
        name,
        partial(_by_lines, view=view, eps=eps, bits=bits),
        " UNION ALL ".join(
            f"SELECT cast({k} as bigint) AS k, (SELECT count(*) FROM ({found})) AS pairs, (WITH f AS ({oracles.fragments(view, eps, bits, k, 2)}) "
            f"SELECT count(*) {_NESTED}) AS dc" for k in range(5)
        ),
    )


add_by_lines("runtime_by_k_doc16_e3", V.DOC16, 1e-3, 6)
add_by_lines("runtime_by_k_doc16_e4", V.DOC16, 1e-4, 6)
add_by_lines("runtime_by_k_emb4", UNIT4, 0.03, 5)
add_by_lines("runtime_by_k_line4_sample10", V.LINE4_10, 0.0199, 5)


def _dedup_overhead(spark, sf_dir) -> DataFrame:
    """Share of the run time that each way to report pairs once takes, beside none."""
    v = EMB4.vectors(spark, sf_dir)
    run = lambda dedup: api.rqj(v, None, JoinSpec(eps=0.05, dim=4, policy=_2_2, dedup=dedup))
    rows = [(x, measures.dedup_overhead(run(x), run("none"))) for x in ("refcell", "hash", "sort")]
    return spark.createDataFrame(rows, "dedup string, share double")


add("dedup_overhead_emb4", _dedup_overhead)


def _z_multiplicity(spark, sf_dir) -> DataFrame:
    """The z-cover without any dedup: hits and pairs."""
    spec = JoinSpec(eps=0.05, dim=4, dedup="none", policy=SplitPolicy(max_lines=None, cover=True), partitioning="binary")
    hits = api.rqj(EMB4.vectors(spark, sf_dir), None, spec)
    return hits.agg(F.count(F.lit(1)).alias("hits"), F.countDistinct("r_id", "s_id").alias("pairs"))


add("zcj_multiplicity_emb4", _z_multiplicity)


def _multiplicity(spark, sf_dir) -> DataFrame:
    """Hits without any dedup, and pairs."""
    p = _prepared(spark, sf_dir, UNIT4, _unit_spec(UNIT4, 0.03, 5, 2, 2))
    hits = api.candidates(p).filter(metrics.within(F.col("r_vec"), F.col("s_vec"), p.spec.eps_axes, 4))
    pair = F.struct(F.least("r_id", "s_id"), F.greatest("r_id", "s_id"))
    return hits.agg(F.count(F.lit(1)).alias("hits"), F.countDistinct(pair).alias("pairs"))


_near4 = " AND ".join(f"abs(p.v{i} - q.v{i}) <= 0.03" for i in range(4))
add(
    "dedup_none_multiplicity",
    _multiplicity,
    f"WITH f AS ({oracles.fragments(UNIT4, 0.03, 5, 2, 2)}), v AS ({UNIT4.duck()}) SELECT count(*) AS hits, "
    f"count(distinct (least(x.id, y.id), greatest(x.id, y.id))) AS pairs {_NESTED} JOIN v p ON p.id = x.id JOIN v q ON q.id = y.id WHERE {_near4}",
)


def _exactly_once(spark, sf_dir) -> DataFrame:
    """Pairs reported other than once, over several policies: none."""
    out = None
    for k, msl in ((1, 0), (2, 2), (3, 1)):
        pairs = api.rqj(EMB4.vectors(spark, sf_dir), None, JoinSpec(eps=0.05, dim=4, policy=SplitPolicy.both(k, msl)))
        some = pairs.groupBy("r_id", "s_id").count().filter("count <> 1").select("r_id", "s_id")
        out = some if out is None else out.union(some)
    return out.agg(F.count(F.lit(1)).alias("wrong"))


def _dedup_ratio(spark, sf_dir) -> DataFrame:
    """Axis hits over all fragment pairs, and those the reference cell keeps."""
    s = measures.axis_hits(_prepared(spark, sf_dir, V.DOC16, _unit_spec(V.DOC16, 5e-3, 6, 3, 0)))
    return s.select("hits", "kept", F.round(F.col("hits") / F.col("kept"), 6).alias("ratio"))


_near16 = " AND ".join(f"abs(p.v{i} - q.v{i}) <= 0.005" for i in range(16))
add(
    "dedup_ratio_doc16",
    _dedup_ratio,
    f"WITH f AS ({oracles.fragments(V.DOC16, 5e-3, 6, 3, 0)}), v AS ({V.DOC16.duck()}), n AS (SELECT p.id AS r, q.id AS s FROM v p JOIN v q ON p.id < q.id AND {_near16}), "
    "h AS (SELECT count(*) AS hits, count(distinct (r, s)) AS kept FROM n JOIN f x ON x.id = n.r JOIN f y ON y.id = n.s WHERE starts_with(x.code, y.code) OR starts_with(y.code, x.code)) "
    "SELECT hits, kept, round(hits / kept, 6) AS ratio FROM h",
)
add("exactly_once_check", _exactly_once, "SELECT cast(0 as bigint) AS wrong")


def _cells_nested(spark, sf_dir) -> DataFrame:
    """Pairs of different cells whose boxes overlap, and those of them whose codes are nested: as many.

    Cells are compared by their corners, inside each box of the first level that they reach.
    """
    spec = _unit_spec(UNIT4, 0.03, 5, 2, 2)
    df, grid = _gridded(spark, sf_dir, UNIT4, spec)
    f = replicate(df.select("id", "a", "b"), 4, grid.bits, spec.policy).select("code", "level", "cell").distinct()
    low = [F.call_function("shiftleft", F.col("cell")[i], F.lit(grid.bits) - F.col("level")) for i in range(4)]
    size = F.call_function("shiftleft", F.lit(1), F.lit(grid.bits) - F.col("level"))
    half = 1 << (grid.bits - 1)
    f = f.select("code", *[x.alias(f"l{i}") for i, x in enumerate(low)], *[(x + size - 1).alias(f"h{i}") for i, x in enumerate(low)])
    for i in range(4):
        f = f.withColumn(f"t{i}", F.explode(F.sequence(F.floor(F.col(f"l{i}") / half), F.floor(F.col(f"h{i}") / half))))
    top = [f"t{i}" for i in range(4)]
    y = f.select(*top, *[F.col(c).alias(f"y_{c}") for c in f.columns if c not in top])
    meet = F.col("code") < F.col("y_code")
    for i in range(4):
        meet = meet & (F.col(f"l{i}") <= F.col(f"y_h{i}")) & (F.col(f"y_l{i}") <= F.col(f"h{i}"))
    pairs = f.join(y, top).filter(meet).select("code", "y_code").distinct()
    return pairs.agg(F.count(F.lit(1)).alias("overlapping"), F.count(F.when(F.col("y_code").startswith(F.col("code")), 1)).alias("nested"))


_CELLS = f"SELECT DISTINCT code FROM ({oracles.fragments(UNIT4, 0.03, 5, 2, 2)})"
add(
    "cells_nested",
    _cells_nested,
    f"WITH f AS ({_CELLS}) SELECT count(*) AS overlapping, count(*) AS nested FROM f x JOIN f y ON starts_with(y.code, x.code) AND x.code <> y.code",
)


def _code_order(spark, sf_dir) -> DataFrame:
    """Position of each object in code order within its top cell."""
    f = _min_cover(spark, sf_dir, UNIT4, 0.03, 5).withColumn("top", F.substring("code", 1, 1))
    order = Window.partitionBy("top").orderBy("code", "id")
    return f.select("id", "code", F.row_number().over(order).cast("long").alias("place"))


add(
    "codes_order",
    _code_order,
    f"SELECT id, code, row_number() OVER (PARTITION BY substring(code, 1, 1) ORDER BY code, id) AS place FROM ({oracles.min_cover_codes(UNIT4, 0.03, 5)})",
)


def _filter_stats(spark, sf_dir) -> DataFrame:
    s = measures.filter_stats(_prepared(spark, sf_dir, EMB4, JoinSpec(eps=0.05, dim=4, p=2.0, policy=_2_2)))
    return s.select(F.col("axis_hits_once"), F.col("results"))


add(
    "filter_stats_emb4",
    _filter_stats,
    f"SELECT (SELECT count(*) FROM ({oracles.pairs(EMB4, None, 0.05)})) AS axis_hits_once, "
    f"(SELECT count(*) FROM ({oracles.pairs(EMB4, None, 0.05, 2.0)})) AS results",
)
add("filter_stats_doc16", lambda spark, d: measures.filter_stats(_prepared(spark, d, V.DOC16, JoinSpec(eps=1e-3, dim=16, policy=_2_2))))
add("sweep_counters_emb4", lambda spark, d: api.sweep_join(EMB4.vectors(spark, d), None, JoinSpec(eps=0.05, dim=4), counters=True))


def _versus_uniform(spark, sf_dir) -> DataFrame:
    """Pairs found, and the logarithm of how many uniform and independent vectors would give."""
    v = V.DOC16.vectors(spark, sf_dir)
    found = api.rqj(v, None, JoinSpec(eps=1e-3, dim=16, policy=_3_2)).agg(F.count(F.lit(1)).alias("pairs"))
    n = v.count()
    expected = math.log10(M.expected_pairs_uniform(n, n, 1e-3, 16))
    return found.select("pairs", F.lit(n).cast("long").alias("n"), F.lit(round(expected, 6)).alias("log10_uniform"))


add(
    "result_vs_uniform",
    _versus_uniform,
    f"SELECT (SELECT count(*) FROM ({oracles.pairs(V.DOC16, None, 1e-3)})) AS pairs, n, "
    "round(2 * log10(n) + 16 * log10(2 * 0.001::double), 6) AS log10_uniform FROM (SELECT count(*) AS n FROM documents WHERE length(text) > 0)",
)


def _normalised(spark, sf_dir, mode) -> DataFrame:
    v = EMB4.vectors(spark, sf_dir)
    spec = JoinSpec(eps=0.05, dim=4, mode=mode)
    grid = geometry.make_grid(spec, None if mode == "unit" else geometry.data_bounds(v, 4))
    return v.select("id", *[F.round(F.lit(grid.offset[i]) + F.col("vec")[i] * F.lit(grid.scale[i]), 6).alias(f"x{i}") for i in range(4)])


_half = 0.05 / 2 * (1 + geometry.INFLATION) + 1e-15
_spans = [f"(max(v{i}) OVER () - min(v{i}) OVER () + {2 * _half!r})" for i in range(4)]
add("normalise_unit", partial(_normalised, mode="unit"), f"SELECT id, {', '.join(f'round(0.025::double + v{i} * 0.95::double, 6) AS x{i}' for i in range(4))} FROM ({EMB4.duck()})")
add("normalise_per_axis", partial(_normalised, mode="per_axis"), f"SELECT id, {', '.join(f'round((v{i} - (min(v{i}) OVER () - {_half!r})) / {_spans[i]}, 6) AS x{i}' for i in range(4))} FROM ({EMB4.duck()})")
add("normalise_uniform", partial(_normalised, mode="uniform"), f"SELECT id, {', '.join(f'round((v{i} - (min(v{i}) OVER () - {_half!r})) / greatest({", ".join(_spans)}), 6) AS x{i}' for i in range(4))} FROM ({EMB4.duck()})")


def _bounds_all(spark, sf_dir) -> DataFrame:
    rows = []
    for name, view in {"doc16": V.DOC16, "emb4": EMB4, "line4": LINE4}.items():
        low, high = geometry.data_bounds(view.vectors(spark, sf_dir), view.dim)
        rows += [(name, i, round(lo, 6), round(hi, 6)) for i, (lo, hi) in enumerate(zip(low, high, strict=True))]
    return spark.createDataFrame(rows, "view string, axis long, low double, high double")


add("bounds_all", _bounds_all, " UNION ALL ".join(
    f"SELECT '{n}' AS view, cast({i} as bigint) AS axis, round(min(v{i}), 6) AS low, round(max(v{i}), 6) AS high FROM ({v.duck()})"
    for n, v in {"doc16": V.DOC16, "emb4": EMB4, "line4": LINE4}.items() for i in range(v.dim)
))


def _dirty(spark, sf_dir) -> DataFrame:
    v = EMB4.vectors(spark, sf_dir)
    bad = v.select(
        F.col("id"),
        F.expr(
            "CASE id WHEN 0 THEN NULL WHEN 1 THEN slice(vec, 1, 3) WHEN 2 THEN array(vec[0], double('NaN'), vec[2], vec[3]) "
            "WHEN 3 THEN array(vec[0], vec[1], double('Infinity'), vec[3]) ELSE vec END"
        ).alias("vec"),
    )
    return geometry.rejects(bad, 4)


add("rejects_dirty", _dirty, "SELECT * FROM (VALUES (0::bigint, 'no vector'), (1, 'wrong dimension'), (2, 'not a number'), (3, 'infinite')) t(id, reason) WHERE id IN (SELECT vec_id FROM embeddings)")


def _boxcounts(spark, sf_dir, view) -> DataFrame:
    v = view.vectors(spark, sf_dir)
    return fractal.box_counts(v, view.dim, [1, 2, 3, 4, 5], geometry.data_bounds(v, view.dim))


def _box_sql(view: View) -> str:
    cells = lambda level: ", ".join(
        f"cast(floor((v{i} - lo{i}) / (greatest(hi{i} - lo{i}, 1e-12) * (1 + 1e-9)) * {2**level}.0) as bigint)" for i in range(view.dim)
    )
    limits = ", ".join(f"min(v{i}) AS lo{i}, max(v{i}) AS hi{i}" for i in range(view.dim))
    return f"WITH v AS ({view.duck()}), m AS (SELECT {limits} FROM v) " + " UNION ALL ".join(
        f"SELECT cast({level} as bigint) AS level, count(*) AS cells, cast(sum(n * n) as bigint) AS s2 FROM (SELECT count(*) AS n FROM v, m GROUP BY {cells(level)})"
        for level in (1, 2, 3, 4, 5)
    )


add("box_counts_emb4", partial(_boxcounts, view=EMB4), _box_sql(EMB4))
add("box_counts_doc16", partial(_boxcounts, view=V.DOC16), _box_sql(V.DOC16))
for _q in (0, 2):
    _y = "log2(cells)" if _q == 0 else "-log2(s2)"
    add(
        f"fractal_d{_q}_doc16",
        lambda spark, d, q=_q: fractal.dimension(_boxcounts(spark, d, V.DOC16), q).select(F.round(f"d{q}", 6).alias(f"d{q}")),
        f"SELECT round(regr_slope({_y}, level), 6) AS d{_q} FROM ({_box_sql(V.DOC16)})",
    )

# --- cost model ------------------------------------------------------------------------

_GRID = [(eps, level) for eps in (1e-4, 1e-3, 1e-2, 1e-1) for level in range(M.deepest_level(eps))]
_GRID_SQL = "(VALUES " + ", ".join(f"({e!r}::double, {level}::bigint)" for e, level in _GRID) + ") g(eps, level)"
_D = 10
_PAX = "(pow(2, level) * eps / (1 - pow(2, level) * eps))"


def _table(spark, rows, schema) -> DataFrame:
    return M.as_frame(spark, rows, schema)


def _comb(q: str) -> str:
    return f"(factorial({_D})::double / (factorial({q}) * factorial({_D} - {q})))"


# objects of the model: orders, a cube each, whose edge goes by the order's price
_EDGES = "CASE WHEN o_totalprice < 20000 THEN 0.0001 WHEN o_totalprice < 50000 THEN 0.001 WHEN o_totalprice < 100000 THEN 0.01 ELSE 0.1 END"
_OBJECTS_SQL = f"(SELECT cast({_EDGES} as double) AS eps, count(*) AS objects FROM orders GROUP BY ALL)"


def _objects(spark, sf_dir) -> DataFrame:
    """eps, objects: at most four rows."""
    edge = F.expr(f"cast({_EDGES} as double)").alias("eps")
    return io.load(spark, sf_dir, "orders").groupBy(edge).agg(F.count(F.lit(1)).alias("objects"))


def add_model(name: str, model: Callable[[SparkSession, str], DataFrame], sql: str, share: str, eps: float | None = None, total: bool = True) -> None:
    """The rows of a model, of all edges or of one ``eps``, with the orders that have the edge and ``share`` of them (``total``), or one of their chances in it."""
    known = (lambda df: df) if eps is None else (lambda df: df.withColumn("eps", F.lit(eps)))
    expected = f"round({share} * objects, 2) AS expected"

    def run(spark, sf_dir) -> DataFrame:
        rows = known(model(spark, sf_dir)).join(F.broadcast(_objects(spark, sf_dir)), "eps")
        return rows.select("*", F.expr(expected)) if total else rows

    of = "m.eps" if eps is None else f"{eps!r}::double AS eps"
    at = "m.eps" if eps is None else f"{eps!r}::double"
    rest = "m.*" if eps is None else f"m.*, {of}"
    add(name, run, f"SELECT *{', ' + expected if total else ''} FROM (SELECT {rest}, o.objects FROM ({sql}) m JOIN {_OBJECTS_SQL} o ON o.eps = {at})")


add(
    "p_hit_curve",
    lambda spark, d: _table(spark, [(e, i, round(M.p_hit(i, e, _D), 9)) for e, i in _GRID], "eps double, level long, p double"),
    f"SELECT eps, level, round(1 - pow((1 - 2 * pow(2, level) * eps) / (1 - pow(2, level) * eps), {_D}), 9) AS p FROM {_GRID_SQL}",
)
add_model(
    "hits_binomial",
    lambda spark, d: _table(spark, [(e, i, q, round(M.p_hits(q, i, e, _D), 9)) for e, i in _GRID for q in range(_D + 1)], "eps double, level long, q long, p double"),
    f"SELECT eps, level, q, round({_comb('cast(q as int)')} * pow({_PAX}, q) * pow(1 - {_PAX}, {_D} - q), 9) AS p FROM {_GRID_SQL}, range({_D + 1}) r(q)",
    "p",
)
add(
    "tail_exact",
    lambda spark, d: _table(spark, [(e, i, k, round(M.p_tail(k, i, e, _D), 8)) for e, i in _GRID for k in range(5)], "eps double, level long, k long, p double"),
    f"SELECT eps, level, k, round(sum({_comb('cast(q as int)')} * pow({_PAX}, q) * pow(1 - {_PAX}, {_D} - q)), 8) AS p "
    f"FROM {_GRID_SQL}, range(5) r(k), range({_D + 1}) s(q) WHERE q > k GROUP BY eps, level, k",
)
add(
    "tail_poisson",
    lambda spark, d: _table(spark, [(e, i, k, round(M.p_tail_poisson(k, i, e, _D)[2], 8), M.p_tail_poisson(k, i, e, _D)[0] >= 1) for e, i in _GRID for k in range(5)], "eps double, level long, k long, leading double, outside boolean"),
    f"SELECT eps, level, k, round(pow({_PAX} * {_D}, k + 1) / factorial(cast(k + 1 as int)), 8) AS leading, {_PAX} * {_D} >= 1 AS outside FROM {_GRID_SQL}, range(5) r(k)",
)
add_model(
    "level_probs_plain",
    lambda spark, d: _table(spark, [(i, round(c, 8)) for i, c in enumerate(M.level_probabilities(1e-2, _D))], "level long, share double"),
    f"WITH RECURSIVE t AS (SELECT 0::bigint AS level, 1 - pow((1 - 2 * 0.01::double) / (1 - 0.01::double), {_D}) AS share, 0::double AS before UNION ALL "
    f"SELECT level + 1, CASE WHEN level + 1 = {M.deepest_level(1e-2)} THEN 1 - before - share ELSE "
    f"(1 - pow((1 - 2 * pow(2, level + 1) * 0.01::double) / (1 - pow(2, level + 1) * 0.01::double), {_D})) * (1 - before - share) END, before + share "
    f"FROM t WHERE level < {M.deepest_level(1e-2)}) SELECT level, round(share, 8) AS share FROM t",
    "share",
    1e-2,
)

# chances by (eps, level): ``hits`` of exactly q lines; ``tails`` of more than k and the parts that k or fewer leave
_AXIS = "(pow(2, level) * eps / (1 - pow(2, level) * eps))"
_TAILS = (
    "eps_levels AS (SELECT eps, deepest, unnest(range(0, deepest)) AS level FROM (VALUES "
    + ", ".join(f"({e!r}::double, {M.deepest_level(e)}::bigint)" for e in (1e-4, 1e-3, 1e-2, 1e-1))
    + f") t(eps, deepest)), hits AS (SELECT eps, deepest, level, q, {_comb('cast(q as int)')} * pow({_AXIS}, q) * pow(1 - {_AXIS}, {_D} - q) AS p "
    f"FROM eps_levels, range({_D + 1}) r(q)), tails AS (SELECT eps, deepest, level, k, coalesce(sum(p) FILTER (q > k), 0) AS tail, "
    "sum(pow(2, q) * p) FILTER (q <= k) AS parts FROM hits, range(7) r(k) GROUP BY eps, deepest, level, k)"
)


def _levels_sql(msl: str, n: float) -> str:
    """(eps, msl, k, level, n): fragments per level by recursion over levels; k lines on levels up to msl, none below."""
    return (
        f"WITH RECURSIVE {_TAILS}, steps AS (SELECT m.msl, a.k, a.eps, a.deepest, a.level, b.tail, b.parts FROM (VALUES {msl}) m(msl), tails a "
        "JOIN tails b ON b.eps = a.eps AND b.level = a.level AND b.k = CASE WHEN a.level <= m.msl THEN a.k ELSE 0 END), "
        f"walk AS (SELECT eps, deepest, msl, k, 0::bigint AS level, {n!r}::double AS arriving FROM (SELECT DISTINCT eps, deepest, msl, k FROM steps) "
        "UNION ALL SELECT w.eps, w.deepest, w.msl, w.k, w.level + 1, w.arriving * s.parts FROM walk w JOIN steps s USING (eps, msl, k, level)), "
        "levels AS (SELECT w.eps, w.msl, w.k, w.level, w.arriving * coalesce(s.tail, 1) AS n FROM walk w LEFT JOIN steps s USING (eps, msl, k, level)) "
    )


add_model(
    "level_probs_policy",
    lambda spark, d: _table(spark, [(k, i, round(c, 8)) for k in range(4) for i, c in enumerate(M.level_probabilities(1e-2, _D, k))], "k long, level long, share double"),
    f"WITH RECURSIVE {_TAILS}, walk AS (SELECT k, 0::bigint AS level, 1::double AS left_over FROM range(4) r(k) UNION ALL "
    "SELECT w.k, w.level + 1, w.left_over - t.tail * w.left_over FROM walk w JOIN tails t ON t.eps = 0.01 AND t.k = w.k AND t.level = w.level) "
    "SELECT w.k, w.level, round(coalesce(t.tail, 1) * w.left_over, 8) AS share FROM walk w LEFT JOIN tails t ON t.eps = 0.01 AND t.k = w.k AND t.level = w.level",
    "share",
    1e-2,
)
for _msl in (0, 2):
    add_model(
        f"expected_levels_replicated_msl{_msl}",
        lambda spark, d, msl=_msl: _table(spark, [(k, i, round(c, 8)) for k in range(5) for i, c in enumerate(M.expected_level_counts_replicated(1.0, 1e-2, _D, k, msl))], "k long, level long, n double"),
        _levels_sql(f"({_msl}::bigint)", 1.0) + "SELECT k, level, round(n, 8) AS n FROM levels WHERE eps = 0.01 AND k < 5",
        "n",
        1e-2,
    )


def _model_grid(spark, sf_dir) -> DataFrame:
    rows = []
    for eps in (1e-4, 1e-3, 1e-2, 1e-1):
        for msl in (0, 2):
            for k in range(7):
                m = M.model_point(eps, _D, k, msl)
                logs = [round(math.log10(x), 6) for x in (m.improvement, m.memory, m.computations)]
                rows.append((eps, msl, k, round(m.replication, 6), *logs))
    return _table(spark, rows, "eps double, msl long, k long, replication double, log10_improvement double, log10_memory double, log10_dc double")


_GRID_MODEL = (
    _levels_sql("(0::bigint), (2)", 1.0)
    + f", dc AS (SELECT eps, msl, k, sum(x.n * y.n * pow(2::double, -{_D} * least(x.level, y.level))) AS dc FROM levels x JOIN levels y USING (eps, msl, k) GROUP BY ALL), "
    f"one AS (SELECT eps, msl, k, sum(n) AS replication, sum(n * pow(2::double, -{_D} * level)) AS memory FROM levels GROUP BY ALL) "
)
add_model(
    "dc_model_grid",
    _model_grid,
    _GRID_MODEL + "SELECT eps, msl, k, round(replication, 6) AS replication, round(log10(z.dc / dc.dc), 6) AS log10_improvement, round(log10(memory), 6) AS log10_memory, "
    "round(log10(dc.dc), 6) AS log10_dc FROM dc JOIN one USING (eps, msl, k) JOIN (SELECT eps, msl, dc FROM dc WHERE k = 0) z USING (eps, msl)",
    "replication",
)
add(
    "memory_model_grid",
    lambda spark, d: _model_grid(spark, d).select("eps", "msl", "k", "log10_memory"),
    _GRID_MODEL + "SELECT eps, msl, k, round(log10(memory), 6) AS log10_memory FROM one",
)
_SHARES = M.level_probabilities(1e-4, _D)
_BUFFERS = (10, 50, 100, 500, 1000, 2000, 5000)
_TEXT_PAGE = 4096


def _text_pages(spark, sf_dir) -> int:
    """Pages that hold the texts of ``documents``."""
    size = io.load(spark, sf_dir, "documents").agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return -(-size // _TEXT_PAGE)


def _level_pages(pages: int) -> list[float]:
    return [pages * s for s in _SHARES]


def _merge_sql(pages: str) -> str:
    return f"CASE WHEN {pages} <= b THEN 0 ELSE ceil(ln({pages} / b) / ln(b - 1) - 1e-12) END"


_BUFFER_SQL = "(VALUES " + ", ".join(f"({b}::double)" for b in _BUFFERS) + ") t(b)"
_LF_SQL = "8 * n + 4 * (" + " + ".join(f"({_merge_sql(f'(n * {x!r}::double)')}) * (n * {x!r}::double)" for x in _SHARES) + ")"
_RQ_SQL = f"4 * n + 4 * greatest({_merge_sql('n')} - 1, 0) * n"
_TEXT_SQL = f"(SELECT ceil(coalesce(sum(strlen(text)), 0) / {_TEXT_PAGE}.0)::double AS n FROM documents)"


def _io_curve(spark, sf_dir, cost: Callable[[int, int], float], name: str, digits: int) -> DataFrame:
    """A self-join of pages as many as the texts fill, at several buffers."""
    n = _text_pages(spark, sf_dir)
    return _table(spark, [(float(b), n, round(float(cost(n, b)), digits)) for b in _BUFFERS], f"buffer double, held long, {name} double")


for _name, _cost, _value, _digits, _sql in (
    ("levelfile", lambda n, b: M.io_levelfile(_level_pages(n), _level_pages(n), b), "pages", 2, _LF_SQL),
    ("rqj", lambda n, b: M.io_rqj(n, n, b)[0], "pages", 2, _RQ_SQL),
    ("improvement", lambda n, b: M.io_levelfile(_level_pages(n), _level_pages(n), b) / M.io_rqj(n, n, b)[0], "gain", 6, f"({_LF_SQL}) / ({_RQ_SQL})"),
):
    add(
        f"io_{_name}_curve",
        partial(_io_curve, cost=_cost, name=_value, digits=_digits),
        f"SELECT b AS buffer, cast(n as bigint) AS held, round({_sql}, {_digits}) AS {_value} FROM {_BUFFER_SQL}, {_TEXT_SQL}",
    )

_ROW_BYTES, _PAGE = 40, 4096


def _io_tables(spark, sf_dir) -> DataFrame:
    """Pages of a join of ``lineitem`` with ``orders``, at buffers of a share of their pages."""
    r, s = (-(-io.load(spark, sf_dir, t).count() * _ROW_BYTES // _PAGE) for t in ("lineitem", "orders"))
    rows = []
    for share in (0.001, 0.005, 0.01, 0.05, 0.1, 0.2, 0.5):
        b = max(3, int(share * (r + s)))
        pages = [[n * x for x in _SHARES] for n in (r, s)]
        lf, rq = M.io_levelfile(*pages, b), float(M.io_rqj(r, s, b)[0])
        rows.append((share, r, s, b, round(lf, 2), round(rq, 2), round(lf / rq, 6)))
    return _table(spark, rows, "share double, r_pages long, s_pages long, buffer long, levelfile double, rqj double, gain double")


def _io_tables_sql() -> str:
    lf = " + ".join(f"({_merge_sql(f'({n} * {x!r}::double)')}) * ({n} * {x!r}::double)" for n in ("r", "s") for x in _SHARES)
    rq = " + ".join(f"greatest({_merge_sql(n)} - 1, 0) * {n}" for n in ("r", "s"))
    return (
        f"WITH n AS (SELECT ceil((SELECT count(*) FROM lineitem) * {_ROW_BYTES} / {_PAGE}.0) AS r, ceil((SELECT count(*) FROM orders) * {_ROW_BYTES} / {_PAGE}.0) AS s), "
        "t AS (SELECT share, r, s, greatest(3, floor(share * (r + s))) AS b FROM n, (VALUES (0.001::double), (0.005), (0.01), (0.05), (0.1), (0.2), (0.5)) v(share)), "
        f"c AS (SELECT *, 4 * (r + s) + 2 * ({lf}) AS lf, 2 * (r + s) + 2 * ({rq}) AS rq FROM t) "
        "SELECT share, cast(r as bigint) AS r_pages, cast(s as bigint) AS s_pages, cast(b as bigint) AS buffer, round(lf, 2) AS levelfile, round(rq, 2) AS rqj, round(lf / rq, 6) AS gain FROM c"
    )


add("io_lineitem_orders", _io_tables, _io_tables_sql())


def _sortable(spark, sf_dir) -> DataFrame:
    """Most pages that memory sorts with one merge, and whether the texts of ``documents`` are among them."""
    n = _text_pages(spark, sf_dir)
    rows = [(m, M.max_sortable(m), n, n <= M.max_sortable(m)) for m in (64, 128, 256, 512, 1024, 2560)]
    return _table(spark, rows, "memory_pages long, data_pages long, held long, fits boolean")


add(
    "max_sortable_curve",
    _sortable,
    "SELECT m AS memory_pages, (m // 3 - 1) * 2 * m AS data_pages, cast(n as bigint) AS held, n <= (m // 3 - 1) * 2 * m AS fits "
    f"FROM (VALUES (64::bigint), (128), (256), (512), (1024), (2560)) t(m), {_TEXT_SQL}",
)


def _volume_edges(spark, sf_dir) -> DataFrame:
    """Edge of the cube that an order's price takes of a volume of a million: mean, least and largest by dimension."""
    part = io.load(spark, sf_dir, "orders").filter("o_totalprice > 0").select((F.col("o_totalprice").cast("double") / 1e6).alias("v"))
    edges = part.select(F.explode(F.array(*[F.lit(d).cast("long") for d in range(1, 65)])).alias("d"), "v").withColumn("eps", F.pow("v", 1.0 / F.col("d")))
    return edges.groupBy("d").agg(F.count(F.lit(1)).alias("n"), *[F.round(f("eps"), 6).alias(x) for x, f in (("eps", F.avg), ("least", F.min), ("largest", F.max))])


add(
    "eps_for_volume_curve",
    _volume_edges,
    "SELECT d, count(*) AS n, round(avg(pow(v, 1.0::double / d)), 6) AS eps, round(min(pow(v, 1.0::double / d)), 6) AS least, round(max(pow(v, 1.0::double / d)), 6) AS largest "
    "FROM (SELECT cast(o_totalprice as double) / 1e6::double AS v FROM orders WHERE o_totalprice > 0), range(1, 65) r(d) GROUP BY d",
)


def _model_vs_sim(spark, sf_dir) -> DataFrame:
    rows = U10.vectors(spark, sf_dir)
    n = rows.count()
    hist = measures.level_histogram(_frag(spark, sf_dir, U10, 1e-3, 9, 0, 0))
    error = measures.model_error(hist, M.expected_level_counts_replicated(n, 1e-3, _D, 0), n)
    return error.select("level", *(F.round(c, 6).alias(c) for c in ("observed", "model", "error")))


add(
    "model_vs_sim_levels",
    _model_vs_sim,
    _levels_sql("(0::bigint)", 1.0) + f", h AS (SELECT level, count(*) / sum(count(*)) OVER () AS share FROM ({oracles.fragments(U10, 1e-3, 9, 0, 0)}) GROUP BY level) "
    "SELECT m.level, round(coalesce(share, 0), 6) AS observed, round(n, 6) AS model, round(abs(coalesce(share, 0) - n), 6) AS error "
    "FROM (SELECT level, n FROM levels WHERE eps = 0.001 AND k = 0) m LEFT JOIN h ON h.level = m.level",
)

# --- what results are used for ---------------------------------------------------------

_JOINED = oracles.pairs(EMB4, None, 0.05)


def _emb_pairs(spark, sf_dir) -> DataFrame:
    return rounded(api.rqj(EMB4.vectors(spark, sf_dir), None, JoinSpec(eps=0.05, dim=4)))


def _both_ways(pairs: DataFrame) -> DataFrame:
    return pairs.unionByName(pairs.select(F.col("s_id").alias("r_id"), F.col("r_id").alias("s_id"), "dist"))


_BOTH_SQL = f"WITH p AS ({_JOINED}), q AS (SELECT r_id, s_id, dist FROM p UNION ALL SELECT s_id, r_id, dist FROM p) "
add("neighbours_semi", lambda spark, d: EMB4.vectors(spark, d).select("id").join(_both_ways(_emb_pairs(spark, d)).select(F.col("r_id").alias("id")), "id", "left_semi"), _BOTH_SQL + "SELECT DISTINCT r_id AS id FROM q")
add("isolated_anti", lambda spark, d: EMB4.vectors(spark, d).select("id").join(_both_ways(_emb_pairs(spark, d)).select(F.col("r_id").alias("id")), "id", "left_anti"), _BOTH_SQL + "SELECT vec_id AS id FROM embeddings WHERE vec_id NOT IN (SELECT r_id FROM q)")
add("closest_pairs_topk", lambda spark, d: _emb_pairs(spark, d).orderBy("dist", "r_id", "s_id").limit(20), f"SELECT * FROM ({_JOINED}) ORDER BY dist, r_id, s_id LIMIT 20")


def _knn(spark, sf_dir) -> DataFrame:
    order = Window.partitionBy("r_id").orderBy("dist", "s_id")
    return _both_ways(_emb_pairs(spark, sf_dir)).withColumn("nth", F.row_number().over(order).cast("long")).filter("nth <= 3")


add("knn_within_eps", _knn, _BOTH_SQL + "SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY r_id ORDER BY dist, s_id) AS nth FROM q) WHERE nth <= 3")
add("degree_histogram", lambda spark, d: _both_ways(_emb_pairs(spark, d)).groupBy("r_id").count().groupBy(F.col("count").alias("degree")).agg(F.count(F.lit(1)).alias("n")), _BOTH_SQL + "SELECT degree, count(*) AS n FROM (SELECT count(*) AS degree FROM q GROUP BY r_id) GROUP BY degree")


def _by_lang(spark, sf_dir) -> DataFrame:
    pairs = api.rqj(V.DOC16.vectors(spark, sf_dir), None, JoinSpec(eps=5e-3, dim=16, policy=_3_0))
    docs = io.load(spark, sf_dir, "documents").select("doc_id", "lang", "source")
    rows = pairs.join(docs, F.col("r_id") == F.col("doc_id"))
    return rows.cube("lang", "source").agg(F.count(F.lit(1)).alias("pairs"))


add("pairs_by_lang_cube", _by_lang, f"SELECT lang, source, count(*) AS pairs FROM ({oracles.pairs(V.DOC16, None, 5e-3)}) JOIN documents ON r_id = doc_id GROUP BY CUBE (lang, source)")


def _groups(spark, sf_dir) -> DataFrame:
    """Connected groups of documents by rounds of smallest labels; each round is an aggregation and a join."""
    folder = place(spark, "groups")
    links = _both_ways(rounded(api.rqj(V.DOC16.vectors(spark, sf_dir), None, JoinSpec(eps=1e-3, dim=16, policy=_2_2))))
    links.select("r_id", "s_id").write.parquet(f"{folder}/links")
    links = spark.read.parquet(f"{folder}/links")
    labels, step = links.select(F.col("r_id").alias("id")).distinct().withColumn("label", F.col("id")), 0
    while True:
        step += 1
        near = links.join(labels, F.col("s_id") == F.col("id")).groupBy("r_id").agg(F.min("label").alias("low"))
        moved = labels.join(near, F.col("id") == F.col("r_id")).select("id", F.least("label", "low").alias("label"), (F.col("low") < F.col("label")).alias("moved"))
        moved.write.parquet(f"{folder}/{step}")
        moved = spark.read.schema(moved.schema).parquet(f"{folder}/{step}")
        labels = moved.select("id", "label")
        if moved.filter("moved").isEmpty():
            return labels.groupBy(F.col("label").alias("group_id")).agg(F.count(F.lit(1)).alias("members"))


add(
    "duplicate_groups",
    _groups,
    f"WITH RECURSIVE p AS ({oracles.pairs(V.DOC16, None, 1e-3)}), q AS (SELECT r_id, s_id FROM p UNION ALL SELECT s_id, r_id FROM p), "
    "reach AS (SELECT r_id AS id, r_id AS other FROM q UNION SELECT reach.id, q.s_id FROM reach JOIN q ON q.r_id = reach.other) "
    "SELECT group_id, count(*) AS members FROM (SELECT id, min(other) AS group_id FROM reach GROUP BY id) GROUP BY group_id",
)
add(
    "contamination_by_source",
    lambda spark, d: api.rqj(V.BENCH16.vectors(spark, d), V.DOC16.vectors(spark, d), JoinSpec(eps=3e-2, dim=16, policy=_3_0))
    .join(io.load(spark, d, "documents"), F.col("s_id") == F.col("doc_id"))
    .groupBy("source")
    .agg(F.countDistinct("r_id").alias("items"), F.countDistinct("s_id").alias("docs")),
    f"SELECT source, count(distinct r_id) AS items, count(distinct s_id) AS docs FROM ({oracles.pairs(V.BENCH16, V.DOC16, 3e-2)}) JOIN documents ON s_id = doc_id GROUP BY source",
)
