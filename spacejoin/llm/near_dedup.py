"""Near-duplicate documents: SuperMinHash signatures, banding, verification, union-find.

Plan (each arrow is one exchange):

1. scan -> one row per document: size of its set of word shingles, digest of its
   lower-cased words, a SuperMinHash signature and its band keys;
2. documents with one and the same word sequence collapse to their smallest id;
3. band keys -> smallest id of the bucket (partial aggregation, so a bucket may
   hold any share of the rows) -> star edges to it -> exact check on full sets;
4. components of those edges; in buckets that still hold several components the
   members are compared cell by cell inside tasks on their signatures, and every
   pair of different components that is likely enough is checked exactly as well;
5. components of all confirmed links.

Hashes only name candidates: a link is made by comparing the words themselves
(``exact_sets``), or by the digest of a whole sequence of words.

Nothing but the number of changed labels of a round reaches the driver.

Defined results: null or word-less texts have an empty set, link with nothing
and are kept. A null id gets no component and is kept. Rows that repeat an id
stand for one node, linked by whatever any of them links with; each is a row of
the result. An empty table gives no rows. Extra columns are ignored by
``near_duplicates`` and kept by ``keep_one_per_group``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .groups import beside_leader, hot_keys, join_by, with_first
from .idfilter import columns_of, fresh, mark, maybe, surely_not
from .scratch import Scratch
from .wordhash import LOWER, U64, blocks, equal_grams, exact_words, give_back, grouped, mix64, ngram_hashes, ragged, string_buffers, word_bounds

_GOLDEN = 0x9E3779B97F4A7C15
_MASK = (1 << 64) - 1


@dataclass(frozen=True)
class NearDedupSpec:
    """words: length of a shingle. A link needs ``100 * intersection >= percent * union``.

    With 32 bands of 4 rows a pair of similarity 0.75 shares no band with
    probability 5e-6; ``likely`` of the 128 signature entries must agree before
    an exact check is spent on a pair inside a mixed bucket (70: more than five
    standard deviations below the threshold; 0 checks every pair that shares a band).
    """

    words: int = 5
    percent: int = 75
    bands: int = 32
    rows: int = 4
    likely: int = 70
    block: int = 256

    @property
    def width(self) -> int:
        return self.bands * self.rows


# --- kernels ---------------------------------------------------------------


def _spans(first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(shingles of each text before repetitions go, their offsets, first word of each shingle)."""
    n_words = np.diff(first)
    count = np.where(n_words >= k, n_words - k + 1, (n_words > 0).astype(np.int64))
    return count, np.concatenate([[0], np.cumsum(count)]), ragged(first[:-1], count)


def shingle_sets(data: np.ndarray, offs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingles of each text: (flat sorted hashes, offsets, exact sizes). Texts under k words give one shingle."""
    data = LOWER[data]
    starts, ends, first = word_bounds(data, offs)
    words, hashes = exact_words(data, starts, ends)
    n_words = np.diff(first)
    count, bounds, at = _spans(first, k)
    flat = np.zeros(bounds[-1], U64)
    long = np.flatnonzero(n_words >= k)
    if len(long):
        flat[ragged(bounds[long], count[long])] = ngram_hashes(hashes, k)[ragged(first[long], count[long])]
    for i in np.flatnonzero((n_words > 0) & (n_words < k)):
        m = int(n_words[i])
        flat[bounds[i]] = ngram_hashes(hashes[first[i] : first[i] + m], m, seed=k - m)[0]
    for i in np.flatnonzero(count > 1):
        order = np.argsort(flat[bounds[i] : bounds[i + 1]])
        flat[bounds[i] : bounds[i + 1]] = flat[bounds[i] : bounds[i + 1]][order]
        at[bounds[i] : bounds[i + 1]] = at[bounds[i] : bounds[i + 1]][order]
    new = np.ones(len(flat), bool)
    new[1:] = flat[1:] != flat[:-1]
    new[bounds[:-1][count > 0]] = True
    kept = np.concatenate([[0], np.cumsum(new)])
    size = np.diff(kept[bounds])
    again = np.flatnonzero(~new)
    chance = again[~equal_grams(words, at[again], at[again - 1], k)]  # different shingles, one hash
    for i in np.unique(np.searchsorted(bounds, chance, side="right") - 1):
        mine = words[first[i] : first[i + 1]].tolist()
        size[i] = len(set(zip(*(mine[j:] for j in range(k)))))
    return flat[new], kept[bounds], size


def exact_sets(data: np.ndarray, offs: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of each text as exact numbers, sorted: equal numbers, equal words, within these texts."""
    data = LOWER[data]
    starts, ends, first = word_bounds(data, offs)
    words, _ = exact_words(data, starts, ends)
    count, bounds, at = _spans(first, k)
    # words of a shingle, those of short texts filled up with a number no word has
    size = np.repeat(np.minimum(np.diff(first), k), count)
    padded = np.concatenate([words.astype(np.int64) + 1, np.zeros(k, np.int64)])
    columns = [np.where(size > j, padded[at + j], 0) for j in range(k)]

    def keys(seed: int) -> np.ndarray:
        out = np.full(len(at), seed, U64)
        for c in columns:
            out = mix64(out * U64(0xD1342543DE82EF95) + c.astype(U64))
        return out

    def equal(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        same = np.ones(len(x), bool)
        for c in columns:
            same &= c[x] == c[y]
        return same

    order, again = grouped(keys, equal)
    number = np.zeros(len(at), np.int64)
    number[order[1:]] = np.cumsum(~again)
    owner = np.repeat(np.arange(len(count)), count)
    order = np.lexsort((number, owner))
    number, owner = number[order], owner[order]
    new = np.ones(len(at), bool)
    new[1:] = (number[1:] != number[:-1]) | (owner[1:] != owner[:-1])
    return number[new], np.concatenate([[0], np.cumsum(new)])[bounds]


def common(numbers: np.ndarray, bounds: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Size of the intersection of sets x[i] and y[i]. Sets are sorted; those of ``y`` are looked up in those of ``x``."""
    size = np.diff(bounds)
    heads, which = np.unique(x, return_inverse=True)
    keys = (np.repeat(np.arange(len(heads)), size[heads]) << 32) + numbers[ragged(bounds[heads], size[heads])]
    if len(keys) == 0:
        return np.zeros(len(x), np.int64)
    want = (np.repeat(which, size[y]) << 32) + numbers[ragged(bounds[y], size[y])]
    found = keys[np.minimum(np.searchsorted(keys, want), len(keys) - 1)] == want
    return np.diff(np.concatenate([[0], np.cumsum(found)])[np.concatenate([[0], np.cumsum(size[y])])])


def superminhash(sets: np.ndarray, bounds: np.ndarray, m: int) -> np.ndarray:
    """One signature row per non-empty set.

    Each element draws a random permutation of the slots, one position a round,
    and offers (round, random fraction) to the slot it meets. A set leaves as
    soon as all its slots hold a value of the rounds so far: later rounds can
    only offer larger ones. Large sets therefore end after two or three rounds.
    """
    n_sets = len(bounds) - 1
    sig = np.full((n_sets, m), np.iinfo(np.uint64).max, U64)
    flat = sig.reshape(-1)
    owner = np.repeat(np.arange(n_sets), np.diff(bounds))
    perm = np.tile(np.arange(m, dtype=np.uint8 if m <= 256 else np.uint16), (len(sets), 1))
    active = np.arange(len(sets))
    seeds, own = sets, owner
    for i in range(m):
        draw = mix64(seeds + U64(((i + 1) * _GOLDEN) & _MASK))
        k = (i + (((draw & U64(0xFFFFFFFF)) * U64(m - i)) >> U64(32)).astype(np.int64)).astype(np.int64)
        slot = perm[active, k]
        perm[active, k] = perm[active, i]
        np.minimum.at(flat, own * m + slot, (U64(i) << U64(32)) | (draw >> U64(32)))
        there = np.unique(own)
        open_sets = np.zeros(n_sets, bool)
        open_sets[there] = sig[there].max(axis=1) >= U64((i + 1) << 32)
        stay = open_sets[own]
        if not stay.any():
            break
        if not stay.all():
            active, seeds, own = active[stay], seeds[stay], own[stay]
    return sig


def band_keys(sig: np.ndarray, spec: NearDedupSpec) -> np.ndarray:
    parts = sig.reshape(len(sig), spec.bands, spec.rows)
    key = np.broadcast_to(np.arange(spec.bands, dtype=U64), parts.shape[:2]).copy()
    for j in range(spec.rows):
        key = mix64(key * U64(0xD1342543DE82EF95) + parts[:, :, j])
    return key


def _sketch_batches(batches: Iterator[pa.RecordBatch], spec: NearDedupSpec) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, offs = string_buffers(batch.column(1))
        for a, b, part, cut in blocks(data, offs):
            sets, bounds, size = shingle_sets(part, cut, spec.words)
            some = np.flatnonzero(size)
            low = LOWER[part].tobytes()
            shas = [hashlib.sha256(b" ".join(low[i:j].split())).digest() for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
            compact = np.concatenate([[0], np.cumsum(np.diff(bounds)[some])])
            pieces_keys, pieces_sig = [], []
            for i, j in _set_runs(compact):
                sig = superminhash(sets[compact[i] : compact[j]], compact[i : j + 1] - compact[i], spec.width)
                pieces_keys.append(band_keys(sig, spec))
                pieces_sig.append((mix64(sig) & U64(255)).astype(np.uint8))
            n = b - a
            keys = np.concatenate(pieces_keys) if pieces_keys else np.zeros((0, spec.bands), U64)
            sigs = np.concatenate(pieces_sig) if pieces_sig else np.zeros((0, spec.width), np.uint8)
            has = np.zeros(n, np.int64)
            has[some] = 1
            edges = np.concatenate([[0], np.cumsum(has)])
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).slice(a, n),
                    pa.array(size.astype(np.int64)),
                    pa.array(shas, pa.binary()),
                    pa.ListArray.from_arrays(
                        pa.array((edges * spec.bands).astype(np.int32)), pa.array(keys.reshape(-1).view(np.int64))
                    ),
                    pa.Array.from_buffers(
                        pa.binary(),
                        n,
                        [None, pa.py_buffer((edges * spec.width).astype(np.int32)), pa.py_buffer(sigs.reshape(-1))],
                    ),
                ],
                names=["doc_id", "n", "sha", "bands", "sig"],
            )


def _set_runs(bounds: np.ndarray, limit: int = 1 << 16) -> Iterator[tuple[int, int]]:
    """Runs of whole sets of at most ``limit`` elements (or one larger set)."""
    i, n = 0, len(bounds) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(bounds, bounds[i] + limit, side="right")) - 1)
        j = min(j, n)
        yield i, j
        i = j


def _link_batches(batches: Iterator[pa.RecordBatch], spec: NearDedupSpec) -> Iterator[pa.RecordBatch]:
    """Rows of ``beside_leader`` in, linked pairs (leader, member) out. A leader's texts are kept for the rows that follow."""
    held: list[bytes] = []
    group: tuple[int, int] | None = None
    for batch in batches:
        lead, salt, role, ids = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(4))
        data, offs = string_buffers(batch.column(4))
        for i, j, part, cut in blocks(data, offs):
            if group != (lead[i], salt[i]):
                held = []
            m = len(held)
            before = np.concatenate([[0], np.cumsum([len(x) for x in held])]).astype(np.int64)
            text = np.concatenate([np.frombuffer(b"".join(held), np.uint8), part])
            numbers, bounds = exact_sets(text, np.concatenate([before, cut[1:] + before[-1]]), spec.words)
            # rows of this block, with the leader's texts of an earlier block in front
            part_of = np.concatenate([[True], (lead[i + 1 : j] != lead[i : j - 1]) | (salt[i + 1 : j] != salt[i : j - 1])])
            part_of = np.concatenate([np.zeros(m, np.int64), np.cumsum(part_of) - 1])
            is_lead = np.concatenate([np.ones(m, bool), role[i:j] == 0])
            leads, members = np.flatnonzero(is_lead), np.flatnonzero(~is_lead)
            lo, hi = np.searchsorted(part_of[leads], part_of[members]), np.searchsorted(part_of[leads], part_of[members], side="right")
            x, y = leads[ragged(lo, hi - lo)], np.repeat(members, hi - lo)
            size = np.diff(bounds)
            both = common(numbers, bounds, x, y)
            y = y[(100 * both >= spec.percent * (size[x] + size[y] - both)) & (both > 0)] - m + i
            yield pa.RecordBatch.from_arrays([pa.array(lead[y], pa.int64()), pa.array(ids[y], pa.int64())], names=["a", "b"])
            group = (lead[j - 1], salt[j - 1])
            raw = part.tobytes()
            last = part_of[-1]
            mine = [k for k in leads.tolist() if part_of[k] == last]
            held = [held[k] if k < m else raw[cut[k - m] : cut[k - m + 1]] for k in mine]


def likely_pairs(
    cell: np.ndarray,
    chunk: np.ndarray,
    comp: np.ndarray,
    size: np.ndarray,
    sig: np.ndarray,
    band: np.ndarray,
    keys: np.ndarray,
    spec: NearDedupSpec,
    best: bool = False,
) -> tuple[np.ndarray, np.ndarray]:
    """Row pairs of one cell, from different components, whose signatures agree often enough.

    Rows come grouped by cell. All cells of one length are compared together.
    In a cell of two chunks only pairs across the chunks count. A pair counts in
    the first of the bands it shares only, by the keys of the buckets, as signature
    bytes may agree by chance; or with ``best`` in all of them, where every row
    keeps one partner, the one it agrees with most.
    """
    if len(cell) == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
    length = np.diff(np.concatenate([first, [len(cell)]]))
    out_a, out_b, out_n = [], [], []
    for s in np.unique(length[length > 1]):
        x, y = np.triu_indices(int(s), 1)
        heads = first[length == s]
        step = max(1, 40_000 // len(x))
        for at in range(0, len(heads), step):
            some = heads[at : at + step, None]
            for p in range(0, len(x), 40_000):
                a, b = (some + x[p : p + 40_000]).ravel(), (some + y[p : p + 40_000]).ravel()
                across = (chunk[a] != chunk[b]) | (chunk[a] < 0)
                small, large = np.minimum(size[a], size[b]), np.maximum(size[a], size[b])
                ok = across & (comp[a] != comp[b]) & (100 * small >= spec.percent * large)
                a, b = a[ok], b[ok]
                equal = sig[a] == sig[b]
                same = equal.sum(axis=1)
                agree = same >= spec.likely
                if not best and agree.any():
                    hit = np.flatnonzero(agree)
                    agree[hit] = (keys[a[hit]] == keys[b[hit]]).argmax(axis=1) == band[a[hit]]
                out_a.append(a[agree])
                out_b.append(b[agree])
                out_n.append(same[agree])
    if not out_a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    a, b = np.concatenate(out_a), np.concatenate(out_b)
    if best and len(a):
        row, other, same = np.concatenate([a, b]), np.concatenate([b, a]), np.tile(np.concatenate(out_n), 2)
        order = np.lexsort((other, -same, row))
        order = order[np.concatenate([[True], row[order[1:]] != row[order[:-1]]])]
        a, b = row[order], other[order]
    return a, b


class _Cells:
    """Arrays of a table of whole cells."""

    def __init__(self, table: pa.Table, spec: NearDedupSpec, best: bool):
        col = lambda name: table.column(name).combine_chunks()
        num = lambda name: col(name).to_numpy(zero_copy_only=False)
        data, offs = string_buffers(col("sig"))
        rows = len(offs) - 1
        keys = np.zeros((rows, 0), np.int64) if best else col("bands").flatten().to_numpy(zero_copy_only=False).reshape(rows, spec.bands)
        self.table, self.ids, self.comp = table, num("cid"), num("comp")
        self.a, self.b = likely_pairs(
            num("cell"), num("chunk"), self.comp, num("n"), data.reshape(rows, spec.width), num("band"), keys, spec, best
        )

    def pairs(self) -> pa.RecordBatch:
        """Every row (b) with the partner it keeps (a), which may be that of many."""
        x, y = self.ids[self.b], self.ids[self.a]
        pairs = np.unique(np.stack([x, y], axis=1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(pairs[:, 0]), pa.array(pairs[:, 1])], names=["a", "b"])

    def rows(self) -> pa.Table:
        """The rows that are in a likely pair."""
        return self.table.take(pa.array(np.unique(np.concatenate([self.a, self.b]))))

    def _pieces(self, size: int = 1 << 20) -> np.ndarray:
        """Piece of each row: whole cells of about ``size`` bytes of text together, a larger cell in several pieces."""
        _, offs = string_buffers(self.table.column("text"))
        cell = self.table.column("cell").combine_chunks().to_numpy(zero_copy_only=False)
        first = np.concatenate([[True], cell[1:] != cell[:-1]])
        start = offs[:-1][first][np.cumsum(first) - 1]
        return (start // size << 32) + (offs[:-1] - start) // size

    def links(self, spec: NearDedupSpec) -> pa.RecordBatch:
        """Confirmed pairs, by the words of both texts; none where two components are joined already in this batch.

        Texts are numbered piece by piece, so their words never lie in memory all at once.
        """
        parent: dict[int, int] = {}

        def root(x: int) -> int:
            while parent.get(x, x) != x:
                parent[x] = parent.get(parent[x], parent[x])
                x = parent[x]
            return x

        out: list[tuple[int, int]] = []
        texts = self.table.column("text")
        piece = self._pieces() if len(self.a) else np.zeros(0, np.int64)
        order = np.lexsort((self.a, piece[self.b], piece[self.a]))
        a_all, b_all = self.a[order], self.b[order]
        for lo, hi in _equal_runs(piece[a_all], piece[b_all]):
            rows, at = np.unique(np.concatenate([a_all[lo:hi], b_all[lo:hi]]), return_inverse=True)
            flat, ends = exact_sets(*string_buffers(texts.take(pa.array(rows))), spec.words)
            a, b, comp, ids = at[: hi - lo], at[hi - lo :], self.comp[rows], self.ids[rows]
            for i, j in _equal_runs(a):
                mine = flat[ends[a[i]] : ends[a[i] + 1]]
                own = root(int(comp[a[i]]))
                others = [k for k in b[i:j].tolist() if root(int(comp[k])) != own]
                for x in range(0, len(others), 256):
                    some = np.array(others[x : x + 256])
                    size = ends[some + 1] - ends[some]
                    theirs = flat[ragged(ends[some], size)]
                    found = mine[np.minimum(np.searchsorted(mine, theirs), len(mine) - 1)] == theirs
                    both = np.diff(np.concatenate([[0], np.cumsum(found)])[np.concatenate([[0], np.cumsum(size)])])
                    for k in some[100 * both >= spec.percent * (len(mine) + size - both)].tolist():
                        p, q = root(int(comp[a[i]])), root(int(comp[k]))
                        if p != q:
                            parent[max(p, q)] = min(p, q)
                            out.append((int(ids[a[i]]), int(ids[k])))
        give_back()
        return pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], names=["a", "b"])


def _equal_runs(*columns: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of neighbouring rows that agree in all columns."""
    n = len(columns[0])
    if n == 0:
        return
    new = np.ones(n, bool)
    new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in columns])
    first = np.flatnonzero(new)
    yield from zip(first.tolist(), [*first[1:].tolist(), n], strict=True)


def _cell_batches(batches: Iterator[pa.RecordBatch], spec: NearDedupSpec, what: str) -> Iterator[pa.RecordBatch]:
    """Sorted cells in; a cell that continues in the next batch is held back. what: best, rows or links."""

    def run(table: pa.Table) -> Iterator[pa.RecordBatch]:
        cells = _Cells(table, spec, what == "best")
        if what == "rows":
            yield from cells.rows().to_batches()
        else:
            yield cells.pairs() if what == "best" else cells.links(spec)

    held: pa.Table | None = None
    for batch in batches:
        table = pa.Table.from_batches([batch])
        held = table if held is None else pa.concat_tables([held, table])
        cells = held.column("cell").combine_chunks().to_numpy(zero_copy_only=False)
        if len(cells) < 4096 and held.nbytes < 1 << 24:
            continue
        cut = int(np.searchsorted(cells, cells[-1], side="left"))
        if cut:
            yield from run(held.slice(0, cut))
            held = held.slice(cut)
    if held is not None and held.num_rows:
        yield from run(held)


# --- plan ------------------------------------------------------------------


def sketch(docs: DataFrame, spec: NearDedupSpec = NearDedupSpec()) -> DataFrame:
    """doc_id, n (set size), sha (of the lower-cased words), bands, sig; narrow."""
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        lambda it: _sketch_batches(it, spec), "doc_id long, n long, sha binary, bands array<long>, sig binary"
    )


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("id"), "text")


def confirmed(docs: DataFrame, pairs: DataFrame, spec: NearDedupSpec, tmp: Scratch) -> DataFrame:
    """Those of the pairs (a, b) that are linked, by the words of both texts.

    Only texts that a pair names (and the few that share their bits) are shuffled,
    and a leader's text goes once to each task that holds members of it.
    """
    rows = beside_leader(_texts(docs), pairs, tmp)
    return rows.mapInArrow(lambda it: _link_batches(it, spec), "a long, b long").distinct()


def _mixed_cells(shared: DataFrame, comps: DataFrame, hot: DataFrame, spec: NearDedupSpec, best: bool) -> DataFrame:
    """cell, chunk, band, cid, comp: who is compared with whom, for buckets that hold several components.

    A bucket of up to ``block`` members is one cell. In a larger one only pairs
    across components count, so its largest component (often nearly all of it)
    meets the rest: both are cut into chunks of ``block``, a chunk of the one and a
    chunk of the other make a cell, and the rest is paired off chunk by chunk. The
    largest component is thus repeated once per chunk of the rest, not of itself.
    With ``best`` the rest meets one chunk of the largest component only.
    """
    placed = shared.join(comps.select(F.col("node").alias("cid"), "comp"), "cid", "left").select(
        "key", "band", "cid", F.coalesce("comp", "cid").alias("comp")
    )
    groups = placed.groupBy("key", "comp").agg(F.count(F.lit(1)).alias("n"))
    mixed = (
        groups.groupBy("key")
        .agg(F.sum("n").alias("held"), F.max(F.struct("n", "comp")).alias("top"), F.count(F.lit(1)).alias("parts"))
        .filter("parts > 1")
        .select("key", "held", F.col("top.comp").alias("main"), F.col("top.n").alias("main_n"))
    )
    rows = join_by(placed, mixed, "key", hot, "inner").selectExpr(
        "key",
        "band",
        "cid",
        "comp",
        f"held <= {spec.block} AS small",
        "comp = main AS inside",
        f"int(ceil(main_n / {spec.block})) AS main_chunks",
        f"int(ceil((held - main_n) / {spec.block})) AS rest_chunks",
    )
    rows = rows.withColumn("own", F.expr("int(pmod(xxhash64(cid), CASE WHEN inside THEN main_chunks ELSE rest_chunks END))"))
    if best:
        rows = rows.filter("small OR NOT inside OR own = 0").withColumn("main_chunks", F.lit(1))
    cells = F.expr(
        "CASE WHEN small THEN array(named_struct('cell', key, 'chunk', -1L)) "
        "WHEN inside THEN transform(sequence(0, rest_chunks - 1), "
        "  i -> named_struct('cell', xxhash64(key, 'main', own, i), 'chunk', 0L)) "
        "ELSE concat(transform(sequence(0, main_chunks - 1), "
        "  j -> named_struct('cell', xxhash64(key, 'main', j, own), 'chunk', 1L)), "
        "transform(sequence(0, rest_chunks - 1), i -> named_struct('cell', "
        "  xxhash64(key, 'rest', least(own, i), greatest(own, i)), 'chunk', CASE WHEN own = i THEN -1L ELSE bigint(own) END))) END"
    )
    return rows.withColumn("at", F.explode(cells)).select("at.cell", "at.chunk", "band", "cid", "comp")


_CELL = "cell long, chunk long, band int, cid long, comp long, n long, sig binary, bands array<long>"


def _in_cells(rows: DataFrame) -> DataFrame:
    return rows.repartition("cell").sortWithinPartitions("cell")


def _nearest(shared: DataFrame, comps: DataFrame, hot: DataFrame, sigs: DataFrame, spec: NearDedupSpec) -> DataFrame:
    """Pairs (a, b): members b of mixed buckets with the likeliest partner a of another component."""
    rows = _mixed_cells(shared, comps, hot, spec, True).join(sigs, "cid").select("cell", "chunk", "band", "cid", "comp", "n", "sig")
    return _in_cells(rows).mapInArrow(lambda it: _cell_batches(it, spec, "best"), "a long, b long").distinct()


def _last_links(docs: DataFrame, shared: DataFrame, comps: DataFrame, hot: DataFrame, sigs: DataFrame, spec: NearDedupSpec, tmp: Scratch) -> DataFrame:
    """Links across components that are still missing, from every likely pair of every bucket.

    Pairs are never written out: a cell's rows meet their texts and the cell is
    checked where it lies.
    """
    rows = _mixed_cells(shared, comps, hot, spec, False).join(sigs, "cid").select("cell", "chunk", "band", "cid", "comp", "n", "sig", "bands")
    rows = tmp.save(_in_cells(rows).mapInArrow(lambda it: _cell_batches(it, spec, "rows"), _CELL), "doubtful")
    texts = maybe(_texts(docs), "id", mark(rows.select("cid"), "cid")).withColumnRenamed("id", "cid")
    full = rows.join(texts, "cid").select("cell", "chunk", "band", "cid", "comp", "n", "sig", "bands", "text")
    return _in_cells(full).mapInArrow(lambda it: _cell_batches(it, spec, "links"), "a long, b long").distinct()


def near_duplicates(docs: DataFrame, spec: NearDedupSpec = NearDedupSpec()) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per document."""
    spark = docs.sparkSession
    tmp, out = Scratch(spark, "near-dedup"), Scratch(spark, "near-dedup-result")
    sketches = tmp.save(sketch(docs, spec), "sketch")
    tagged, hot_shas = with_first(sketches.filter("n > 0 AND doc_id IS NOT NULL"), "sha", tmp)
    leads = F.coalesce(F.col("first") == F.col("doc_id"), F.lit(True))
    tagged = tmp.save(
        tagged.select(
            "doc_id",
            "n",
            "sha",
            "held",
            F.coalesce("first", "doc_id").alias("cid"),
            F.when(leads, F.col("bands")).alias("bands"),
            F.when(leads, F.col("sig")).alias("sig"),
        ),
        "tagged",
    )
    members = tagged.select("doc_id", "n", "cid")
    first = tagged.filter("doc_id = cid")
    reps = first.filter("held IS NULL").unionByName(first.filter("held IS NOT NULL").dropDuplicates(["sha"]))
    banded = reps.select(F.col("doc_id").alias("cid"), F.posexplode("bands").alias("band", "key"))
    buckets = banded.groupBy("key").agg(F.min("cid").alias("lead"), F.count(F.lit(1)).alias("held")).filter("held > 1")
    buckets = tmp.save(buckets, "buckets")
    hot = hot_keys(buckets, "key").drop("held")
    shared = tmp.save(join_by(banded, buckets.select("key", "lead"), "key", hot, "inner"), "shared")
    busy = shared.select("cid").distinct()
    sigs = tmp.save(reps.select(F.col("doc_id").alias("cid"), "n", "sig", "bands").join(busy, "cid", "left_semi"), "sigs")

    # one check per document: against the smallest of the documents it meets anywhere
    sizes = sigs.select("cid", "n")
    stars = shared.filter("lead < cid").groupBy(F.col("cid").alias("b")).agg(F.min("lead").alias("a"))
    stars = (
        stars.join(sizes.select(F.col("cid").alias("a"), F.col("n").alias("na")), "a")
        .join(sizes.select(F.col("cid").alias("b"), F.col("n").alias("nb")), "b")
        .filter(100 * F.least("na", "nb") >= spec.percent * F.greatest("na", "nb"))
        .select("a", "b")
    )
    tried = tmp.save(stars.distinct(), "stars")
    links = tmp.save(confirmed(docs, tried, spec, tmp).union(_same_ids(members)), "links")
    comps = connected_components(_as_edges(links), tmp)
    # then the likeliest member of another component, and at last whatever is likely and still apart
    pairs = tmp.save(_nearest(shared, comps, hot, sigs, spec).join(tried, ["a", "b"], "left_anti"), "pairs")
    late = tmp.save(confirmed(docs, pairs, spec, tmp), "late")
    if not late.isEmpty():
        links = links.unionByName(late)
        comps = connected_components(_as_edges(links), tmp)
    last = tmp.save(_last_links(docs, shared, comps, hot, sigs, spec, tmp), "last")
    if not last.isEmpty():
        comps = connected_components(_as_edges(links.unionByName(last)), tmp)

    hot_ids = tagged.filter("doc_id = cid").join(F.broadcast(hot_shas), "sha", "left_semi").select("cid").distinct()
    placed = join_by(members, comps.select(F.col("node").alias("cid"), "comp"), "cid", hot_ids)
    result = placed.select("doc_id", "n", F.coalesce("comp", "cid").alias("component_id"))
    alone = sketches.filter("NOT (n > 0 AND doc_id IS NOT NULL)").select("doc_id", "n", F.col("doc_id").alias("component_id"))
    result = result.unionByName(alone).withColumnRenamed("n", "n_shingles")
    result = out.save(result.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))), "result")
    tmp.drop()
    return result


def _same_ids(members: DataFrame) -> DataFrame:
    """Links (a, b) between the classes of rows that share an id."""
    twice = members.groupBy("doc_id").agg(F.min("cid").alias("a"), F.max("cid").alias("z")).filter("a < z").select("doc_id", "a")
    return members.join(twice, "doc_id").select("a", F.col("cid").alias("b")).filter("a < b").distinct()


def _as_edges(links: DataFrame) -> DataFrame:
    return links.select(F.col("a").alias("u"), F.col("b").alias("v"))


def keep_one_per_group(docs: DataFrame, spec: NearDedupSpec = NearDedupSpec()) -> DataFrame:
    """The documents (all their columns) that stand for their group.

    Rows without an id, or without words, stay as they are. Of rows that repeat an
    id and stand for a group, the one with the smallest text (by its bytes) stays,
    once; which one of several with that text is not defined.
    """
    found = near_duplicates(docs, spec)
    (gone,) = fresh(docs.columns, "dropped")
    dropped = found.filter("NOT kept").select(F.col("doc_id").alias(gone)).distinct()
    marks = mark(dropped, gone)
    doubtful = maybe(docs, "doc_id", marks)
    doubtful = doubtful.join(dropped, doubtful["doc_id"].cast("long") == dropped[gone], "left_anti")
    kept = surely_not(docs, "doc_id", marks).unionByName(doubtful)
    repeats = found.filter("kept AND n_shingles > 0 AND doc_id IS NOT NULL").groupBy("doc_id").count().filter("count > 1")
    if repeats.isEmpty():
        return kept
    many, row = fresh(kept.columns, "many", "row")
    ids = repeats.select(F.col("doc_id").alias(many))
    tagged = kept.join(ids, kept["doc_id"].cast("long") == ids[many], "left")
    spoken = F.coalesce(F.col("text").rlike(r"[^\x20\x09-\x0D]"), F.lit(False))
    once = tagged.filter(F.col(many).isNotNull() & spoken).groupBy(many).agg(F.min_by(F.struct(*columns_of(kept)), "text").alias(row))
    rest = tagged.filter(F.col(many).isNull() | ~spoken).select(*columns_of(kept))
    return rest.unionByName(once.select(f"{row}.*"))
