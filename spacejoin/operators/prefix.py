"""Joins of fragments on "one code is a prefix of the other", as equi-joins.

Each fragment of the probing side is repeated once per occupied level of the
other side and meets it on the full prefix. Codes of shallow levels are few and
hot (level 0 has one for everything), so those levels are joined apart: by
broadcast where the level histogram proves them small, else salted, never by a
product.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.spec import JoinSpec
from .blocks import Exact, Near, block_join, find_zones


def level_counts(fragments: DataFrame) -> dict[int, int]:
    """Fragments per level: at most a few dozen rows."""
    return {r["level"]: r["n"] for r in fragments.groupBy("level").agg(F.count(F.lit(1)).alias("n")).collect()}


@dataclass(frozen=True)
class Cut:
    """Levels below ``level`` are shallow; ``small`` tells whether they may be broadcast, ``salts`` how they are dealt else."""

    level: int
    small: bool
    salts: int


def choose_cut(counts: dict[int, int], spec: JoinSpec, width_bits: int, others: int | None = None) -> Cut:
    """Shallow levels hold so few cells that a shuffle by cell would not spread. ``others``: fragments that probe."""
    few_cells = max(1, -(-10 // max(1, width_bits)))  # levels with under about a thousand cells
    shallow = sum(n for level, n in counts.items() if level < few_cells)
    # a row: the vector, two corners and a cell of the grid, and the code
    width = spec.dim * (8 + 3 * 4) + 100
    small = shallow <= spec.broadcast_rows and shallow * width <= spec.broadcast_bytes
    pairs = shallow * (sum(counts.values()) if others is None else others)
    return Cut(few_cells, small, min(100_000, max(spec.salts, -(-pairs // spec.pairs_a_task))))


def codesort(fragments: DataFrame, cut: int, width: int) -> DataFrame:
    """Fragments dealt out by their prefix at ``cut`` and sorted by code, no level files."""
    pfx = F.substring("code", 1, cut * width)
    return fragments.withColumn("pfx", pfx).repartition("pfx").sortWithinPartitions("pfx", "code", "id")


def _sided(fragments: DataFrame, side: str) -> DataFrame:
    return fragments.select(*[F.col(c).alias(f"{side}_{c}") for c in fragments.columns])


def _probe(fragments: DataFrame, side: str, levels: list[int], width: int, strict: bool) -> DataFrame:
    """One row per fragment and level at which it can meet the other side, with the prefix as ``key``."""
    own = F.col(f"{side}_level")
    wanted = F.filter(F.array(*[F.lit(v) for v in levels]), lambda v: (own > v) if strict else (own >= v))
    rows = _sided(fragments, side).withColumn("at", F.explode(wanted))
    return rows.withColumn("key", F.substring(F.col(f"{side}_code"), F.lit(1), F.col("at") * width))


def cells(fragments: DataFrame) -> DataFrame:
    """Rows per cell: far fewer than fragments where many are alike, so levels are told from them."""
    return fragments.groupBy("level", "code").agg(F.count(F.lit(1)).alias("rows"))


def hot_levels(build: DataFrame, counts: dict[int, int], spec: JoinSpec, cut: Cut, others: int, probe: DataFrame) -> list[int]:
    """Levels whose cells meet so much that they go by blocks: shallow ones together, deep ones by the pairs in their cells.

    A level of few rows may be hot as well, as all deeper fragments probe it. ``probe``: probing rows, or cells with their ``rows``.
    """
    shallow = [level for level in counts if level < cut.level]
    hot = shallow if sum(counts[level] for level in shallow) * others > spec.block_pairs else []
    deep = [level for level, n in counts.items() if level >= cut.level and n * others > spec.block_pairs]
    if deep:
        own = build.filter(F.col("level").isin(deep)).groupBy(F.col("level").alias("at"), F.col("code").alias("key")).agg(F.count(F.lit(1)).alias("n"))
        rows = F.sum("rows") if "rows" in probe.columns else F.count(F.lit(1))
        asking = probe.filter(F.col("at").isin(deep)).groupBy("at", "key").agg(rows.alias("m"))
        met = own.join(asking, ["at", "key"]).groupBy("at").agg(F.sum(F.col("n") * F.col("m")).alias("pairs"), F.sum("m").alias("asked")).collect()
        hot = [*hot, *(r["at"] for r in met if r["pairs"] > spec.block_pairs and r["pairs"] >= spec.block_mates * r["asked"])]
    return hot


def _meet(
    probe: DataFrame, build: DataFrame, build_side: str, condition: Column, spec: JoinSpec, counts: dict[int, int], others: int | None = None, near: Near | None = None,
    exact: Exact | None = None, done: Callable[[DataFrame], DataFrame] | None = None,
) -> DataFrame:
    """``counts``: levels of ``build``; ``others``: rows that probe another set. ``near`` must follow from what the caller still tests.

    ``exact``, ``done``: the last test, as blocks and other pairs go through it; then r_id, s_id and, of vectors, dist are left.
    """
    bits = 1 if spec.partitioning == "binary" else spec.dim
    cut = choose_cut(counts, spec, bits, others)
    level, code, probe_side = F.col(f"{build_side}_level"), F.col(f"{build_side}_code"), "s" if build_side == "r" else "r"
    blocks = None
    if near is not None:
        plain = lambda df, side: df.toDF(*[c.removeprefix(f"{side}_") for c in df.columns])
        asked = probe if others is not None else _probe(cells(plain(build, build_side)), probe_side, sorted(counts), spec.digit_width, strict=False)
        asked = asked if others is not None else asked.withColumnRenamed(f"{probe_side}_rows", "rows")
        hot = hot_levels(plain(build, build_side), counts, spec, cut, sum(counts.values()) if others is None else others, asked)
        if hot and exact is not None:
            f = plain(build, build_side)
            zones = find_zones(f.filter(F.col("level").isin(hot)), f.filter(F.col("level") >= min(hot)), near, spec.zone_rows, spec.salts)
            blocks = block_join(f, f, near, zones, (probe_side, build_side), True, replace(exact, hot=tuple(hot)))
        elif hot:
            held = plain(build.filter(level.isin(hot)), build_side).withColumn("key", F.col("code"))
            asking = plain(probe.filter(F.col("at").isin(hot)), probe_side)
            zones = find_zones(held, asking, near, spec.zone_rows, spec.salts)
            blocks = block_join(asking, held, near, zones, (probe_side, build_side), others is None).filter(condition)
        if hot:
            counts = {k: v for k, v in counts.items() if k not in hot}
            if not counts:
                return blocks
            build, probe = build.filter(~level.isin(hot)), probe.filter(~F.col("at").isin(hot))
            cut = choose_cut(counts, spec, bits, others)
    deep_build, deep_probe = build.filter(level >= cut.level), probe.filter(F.col("at") >= cut.level)
    done = done or (lambda df: df)
    deep = done(deep_probe.join(deep_build, (F.col("key") == code) & condition))
    if blocks is not None:
        deep = deep.drop("key", "at").unionByName(blocks)
        if all(k >= cut.level for k in counts):
            return deep
    flat_build, flat_probe = build.filter(level < cut.level), probe.filter(F.col("at") < cut.level)
    # the length of a prefix is part of the key: level 0 and an empty code are one and the same
    if cut.small:
        flat = flat_probe.join(F.broadcast(flat_build), (F.col("key") == code) & condition)
    else:
        salt = F.pmod(F.xxhash64(F.col(f"{probe_side}_id")), F.lit(cut.salts))
        salted = flat_build.withColumn("b_salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(cut.salts - 1).cast("long"))))
        flat = flat_probe.withColumn("p_salt", salt).join(
            salted, (F.col("key") == code) & (F.col("p_salt") == F.col("b_salt")) & condition
        ).drop("p_salt", "b_salt")
    flat = done(flat)
    return deep.unionByName(flat if blocks is None else flat.drop("key", "at"))


def prefix_join(
    fr: DataFrame, fs: DataFrame, spec: JoinSpec, counts_r: dict[int, int], counts_s: dict[int, int], condition: Column, near: Near | None = None
) -> DataFrame:
    """Pairs of an R and an S fragment with nested cells; columns r_* and s_*, ``deeper`` in 'r', 's'.

    First R probes S at levels up to its own, then S probes R at levels above its
    own, so fragments of one cell meet once. ``condition`` sees r_* and s_* and runs
    inside the join. ``near``: see ``_meet``.
    """
    w = spec.digit_width
    parts = []
    if counts_s:
        probe = _probe(fr, "r", sorted(counts_s), w, strict=False)
        parts.append(_meet(probe, _sided(fs, "s"), "s", condition, spec, counts_s, sum(counts_r.values()), near).withColumn("deeper", F.lit("r")))
    if counts_r:
        probe = _probe(fs, "s", sorted(counts_r), w, strict=True)
        parts.append(_meet(probe, _sided(fr, "r"), "r", condition, spec, counts_r, sum(counts_s.values()), near).withColumn("deeper", F.lit("s")))
    if not parts:
        return fr.limit(0).transform(_sided, "r").crossJoin(_sided(fs, "s").limit(0)).withColumn("deeper", F.lit("r"))
    parts = [p.drop("key", "at") for p in parts]
    return parts[0] if len(parts) == 1 else parts[0].unionByName(parts[1])


def prefix_self_join(
    f: DataFrame, spec: JoinSpec, counts: dict[int, int], condition: Column, near: Near | None = None, exact: Exact | None = None, done: Callable[[DataFrame], DataFrame] | None = None
) -> DataFrame:
    """The same within one set: each unordered pair of nested fragments of different ids once, the deeper as R. ``exact``, ``done``: see ``_meet``."""
    apart = F.when(F.col("r_level") == F.col("s_level"), F.col("r_id") < F.col("s_id")).otherwise(F.col("r_id") != F.col("s_id"))
    probe = _probe(f, "r", sorted(counts) or [0], spec.digit_width, strict=False)
    met = _meet(probe, _sided(f, "s"), "s", apart & condition, spec, counts, near=near, exact=exact, done=done)
    if exact is not None:
        return met
    return met.withColumn("deeper", F.lit("r")).drop("key", "at")
