"""Packing documents into token sequences: shortest-pack-first over the length histogram.

A document is its ids plus one end id. Longer ones are cut into full sequences
and a rest, so every piece has a length of 1 to ``limit``. The histogram of piece
lengths (``limit`` numbers, whatever the corpus) goes to the driver, which places
lengths longest first, each into the pack with the most room, for all packs of
one composition at once. That leaves patterns with counts. A piece finds its
place by its rank among the pieces of its length: ranks come from a running
number inside each scan task plus a prefix sum over tasks, so no length is ever
gathered in one task.

Defined results: null or empty texts give one piece, the end id. Rows that
repeat an id, or have none, are packed each. Longer texts give full sequences and a
rest. An empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import itertools
import zlib
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch
from .wordtokens import DEFAULT_TOKENIZER, text_blocks, tokenizer_path, word_ids


@dataclass(frozen=True)
class PackingSpec:
    limit: int = 2048
    end_id: int = 1


@dataclass(frozen=True)
class Pattern:
    lengths: tuple[int, ...]
    count: int


def shortest_pack_first(histogram: dict[int, int], limit: int) -> list[Pattern]:
    """Patterns whose lengths, times their counts, use up the histogram exactly.

    Lengths go longest first into the open packs with the most room left (the
    shortest packs), as many at once as there are such packs. A pack that is
    full closes.
    """
    room: dict[int, dict[tuple[int, ...], int]] = defaultdict(dict)
    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left:
            widest = max((r for r, packs in room.items() if packs), default=0)
            if widest < length:
                packs = room[limit - length]
                packs[(length,)] = packs.get((length,), 0) + left
                left = 0
                continue
            held, have = next(iter(room[widest].items()))
            used = min(have, left)
            if used == have:
                del room[widest][held]
            else:
                room[widest][held] = have - used
            if not room[widest]:
                del room[widest]
            packs = room[widest - length]
            packs[held + (length,)] = packs.get(held + (length,), 0) + used
            left -= used
    merged: dict[tuple[int, ...], int] = defaultdict(int)
    for packs in room.values():
        for held, n in packs.items():
            merged[held] += n
    return [Pattern(held, n) for held, n in sorted(merged.items(), reverse=True)]


def slots(patterns: list[Pattern]) -> np.ndarray:
    """Rows (length, first rank, first sequence, offset, times): who takes which place of which pattern.

    Equal lengths of a pattern lie side by side and make one row, ``times`` pieces a
    sequence. A length opens or splits one composition at most, so there are fewer
    than 2 * limit patterns, and lengths that differ and fit into 2048 are at most
    63: the table has a quarter of a million rows at the very most, whatever the corpus.
    """
    out, taken, base = [], defaultdict(int), 0
    for pattern in patterns:
        at = 0
        for length, run in itertools.groupby(pattern.lengths):
            times = len(list(run))
            out.append((length, taken[length], base, at, times))
            taken[length] += pattern.count * times
            at += length * times
        base += pattern.count
    return np.array(sorted(out), np.int64).reshape(-1, 5)


def _place_batches(batches: Iterator[pa.RecordBatch], places: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Pieces with their rank among those of their length in, with sequence and offset out."""
    keys = (places[:, 0] << 50) + places[:, 1]
    for batch in batches:
        length, rank = (batch.column(i).to_numpy(zero_copy_only=False) for i in (2, 5))
        row = places[np.searchsorted(keys, (length << 50) + rank, side="right") - 1]
        nth, times = rank - row[:, 1], row[:, 4]
        yield pa.RecordBatch.from_arrays(
            [*batch.columns[:5], pa.array(row[:, 2] + nth // times), pa.array(row[:, 3] + nth % times * length)],
            names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"],
        )


def _piece_batches(batches: Iterator[pa.RecordBatch], path: str, spec: PackingSpec) -> Iterator[pa.RecordBatch]:
    ids_of, part = word_ids(path), TaskContext.get().partitionId()
    seen = np.zeros(spec.limit + 1, np.int64)
    for batch in batches:
        texts = batch.column(1)
        for a, b in text_blocks(texts, 1 << 20):
            ids, bounds = ids_of.texts(texts.slice(a, b - a))
            n = b - a
            total = np.diff(bounds) + 1
            flat = np.full(len(ids) + n, spec.end_id, "<u4")
            flat[np.arange(len(ids)) + np.repeat(np.arange(n), total - 1)] = ids
            pieces = -(-total // spec.limit)
            doc = np.repeat(np.arange(n), pieces)
            nth = np.arange(len(doc)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
            start = nth * spec.limit
            length = np.minimum(spec.limit, total[doc] - start)
            begin = (np.cumsum(total) - total)[doc] + start
            view = memoryview(flat.tobytes())
            crc = [zlib.crc32(view[4 * i : 4 * j]) for i, j in zip(begin.tolist(), (begin + length).tolist(), strict=True)]
            order = np.argsort(length, kind="stable")
            ordered = length[order]
            heads = np.searchsorted(ordered, ordered, side="left")
            nth_of_length = np.empty(len(length), np.int64)
            nth_of_length[order] = np.arange(len(length)) - heads
            nth_of_length += seen[length]
            seen += np.bincount(length, minlength=spec.limit + 1)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).slice(a, n).take(pa.array(doc)),
                    pa.array(start),
                    pa.array(length),
                    pa.array(crc, pa.int64()),
                    pa.array(total[doc]),
                    pa.array(np.full(len(doc), part, np.int32)),
                    pa.array(nth_of_length),
                ],
                names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "part", "nth"],
            )


def pack(docs: DataFrame, path: str | None = None, spec: PackingSpec = PackingSpec()) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    spark = docs.sparkSession
    path = path or tokenizer_path(DEFAULT_TOKENIZER)
    tmp, out = Scratch(spark, "packing"), Scratch(spark, "packing-result")
    pieces = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        lambda it: _piece_batches(it, path, spec),
        "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, part int, nth long",
    )
    pieces = tmp.save(pieces, "pieces")
    counts = tmp.save(pieces.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n")), "counts")
    histogram = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    places = slots(shortest_pack_first(histogram, spec.limit))
    earlier = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select("part", "length", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("before"))
    ranked = pieces.join(before, ["part", "length"])
    ranked = ranked.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", (F.col("before") + F.col("nth")).alias("rank"))
    placed = ranked.mapInArrow(
        lambda it: _place_batches(it, places),
        "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long",
    )
    result = out.save(placed, "result")
    tmp.drop()
    return result
