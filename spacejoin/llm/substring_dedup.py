"""Removal of long passages seen before: a log-structured index of window fingerprints.

A window is ``window`` consecutive words. Storing the hash of every window would
take more room than the corpus, so the index stores for each window only its
*anchor*: the smallest hash among the ``gram``-word pieces inside it. Equal
windows have equal anchors, and neighbours mostly share one, which leaves about
one anchor for twenty-two words and loses no repetition.

``FingerprintIndex`` keeps immutable runs. A run has *terms* (one row per anchor,
with the smallest and largest document and their number; bucketed and sorted by
anchor, so that runs are merge-joined without a shuffle, and no anchor is hot)
and *postings* (anchor, document; sorted, dealt by both, so a hot anchor fills
many tasks). A new batch becomes a run of its own, its terms are merge-joined with
those of history, and the anchors it shares name the documents to look at. When
there are ``fanout`` runs they are compacted into one. The runs stay where they
are written; ``open`` finds them again, for the next batch of another session.

The documents named are *verified*: windows with a shared anchor are hashed in
full, each hash leads to the first document that has it, and there the words
themselves are compared. Only windows whose words are found are taken out; a
chance of the hashes takes no text away.

Order of documents: the smaller doc_id comes first. ``substring_duplicates`` feeds
batches in that order, so history always holds smaller ids; ids added to an index
that was kept have to be larger than those in it.

Defined results: null or short texts have no window and stay as they are. Rows
without an id neither remove nor lose anything. Rows with the same id do not
affect each other. Whole copies are settled by the digest of their words and
take no part in the index. An empty table gives no rows. Extra columns are
ignored by ``substring_duplicates`` and kept by ``remove_repeats``.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .groups import beside_leader, hot_keys, join_by, with_first
from .idfilter import columns_of, fresh, mark, maybe, surely_not
from .scratch import Scratch
from .wordhash import U64, blocks, equal_grams, exact_words, ngram_hashes, string_buffers, word_bounds
from .wordtokens import text_blocks


@dataclass(frozen=True)
class SubstringSpec:
    window: int = 50
    gram: int = 8
    batches: int = 3
    fanout: int = 2
    buckets: int | None = None  # of a run's terms; the session's shuffle partitions where not given


# --- kernels ---------------------------------------------------------------


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every ``width`` consecutive values, by doubling."""
    if len(values) < width:
        return values[:0]
    out, have = values, 1
    while have < width:
        step = min(have, width - have)
        out = np.minimum(out[:-step], out[step:])
        have += step
    return out


@dataclass
class WindowBlock:
    """Windows of some texts: window i of the block starts at word ``start[i]``."""

    data: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray
    start: np.ndarray
    bounds: np.ndarray
    anchor: np.ndarray
    full: np.ndarray | None
    words: np.ndarray


def windows(data: np.ndarray, offs: np.ndarray, spec: SubstringSpec, full: bool) -> WindowBlock:
    starts, ends, first = word_bounds(data, offs)
    words, hashes = exact_words(data, starts, ends)
    count = np.maximum(np.diff(first) - spec.window + 1, 0)
    bounds = np.concatenate([[0], np.cumsum(count)])
    start = np.repeat(first[:-1] - bounds[:-1], count) + np.arange(bounds[-1])
    least = sliding_min(ngram_hashes(hashes, spec.gram), spec.window - spec.gram + 1)
    return WindowBlock(
        data,
        starts,
        ends,
        first,
        start,
        bounds,
        least[start] if len(start) else np.zeros(0, U64),
        (ngram_hashes(hashes, spec.window, seed=7)[start] if len(start) else np.zeros(0, U64)) if full else None,
        words,
    )


def _distinct(values: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of each segment: (flat, offsets)."""
    if len(values) == 0:
        return values, np.zeros(len(bounds), np.int64)
    new = np.ones(len(values), bool)  # neighbours mostly agree, so runs collapse before the sort
    new[1:] = values[1:] != values[:-1]
    new[bounds[:-1][np.diff(bounds) > 0]] = True
    run = np.concatenate([[0], np.cumsum(new)])
    values, bounds = values[new], run[bounds]
    owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    order = np.lexsort((values, owner))
    values = values[order]
    new = np.ones(len(values), bool)
    new[1:] = (values[1:] != values[:-1]) | (owner[1:] != owner[:-1])
    run = np.concatenate([[0], np.cumsum(new)])
    return values[new], run[bounds]


def _longs(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(values.view(np.int64)))


def words_digest(text: bytes) -> bytes:
    return hashlib.sha256(b" ".join(text.split())).digest()


def _anchor_batches(batches: Iterator[pa.RecordBatch], spec: SubstringSpec) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, offs = string_buffers(batch.column(1))
        for a, b, part, cut in blocks(data, offs):
            block = windows(part, cut, spec, full=False)
            values, bounds = _distinct(block.anchor, block.bounds)
            raw = part.tobytes()
            shas = [words_digest(raw[i:j]) for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(a, b - a), pa.array(np.diff(block.first)), pa.array(shas, pa.binary()), _longs(values, bounds)],
                names=["doc_id", "n_words", "sha", "anchors"],
            )


def _member(values: np.ndarray, bounds: np.ndarray, sets: pa.Array) -> np.ndarray:
    """For each value, whether the set of its segment holds it. ``sets`` is a list<long> array."""
    held = sets.flatten().to_numpy(zero_copy_only=False).view(U64)
    ends = np.concatenate([[0], np.cumsum(sets.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))])
    hit = np.zeros(len(values), bool)
    for i in np.flatnonzero((np.diff(bounds) > 0) & (np.diff(ends) > 0)):
        mine = values[bounds[i] : bounds[i + 1]]
        hit[bounds[i] : bounds[i + 1]] = np.isin(mine, held[ends[i] : ends[i + 1]])
    return hit


def _verify_batches(batches: Iterator[pa.RecordBatch], spec: SubstringSpec) -> Iterator[pa.RecordBatch]:
    """(id, text, shared anchors) -> (id, distinct hashes of the windows with such an anchor)."""
    for batch in batches:
        data, offs = string_buffers(batch.column(1))
        for a, b, part, cut in blocks(data, offs):
            block = windows(part, cut, spec, full=True)
            hit = _member(block.anchor, block.bounds, batch.column(2).slice(a, b - a))
            kept = np.concatenate([[0], np.cumsum(hit)])[block.bounds]
            values, bounds = _distinct(block.full[hit], kept)
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), _longs(values, bounds)], names=["doc_id", "ws"])


def _runs(start: np.ndarray, owner: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted window starts as word ranges: (owner, from, to), one for each run of neighbours."""
    new = np.ones(len(start), bool)
    new[1:] = (start[1:] != start[:-1] + 1) | (owner[1:] != owner[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(start)) - 1
    return owner[first], start[first], start[last] + window


def _seen_batches(batches: Iterator[pa.RecordBatch], spec: SubstringSpec) -> Iterator[pa.RecordBatch]:
    """Rows of ``beside_leader`` with window hashes in; (doc_id, sha, word ranges whose words the leader has) out.

    A leader's texts are kept for the rows that follow, in a later block too.
    """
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
            block = windows(
                np.concatenate([np.frombuffer(b"".join(held), np.uint8), part]),
                np.concatenate([before, cut[1:] + before[-1]]),
                spec,
                full=True,
            )
            of_group = np.concatenate([[True], (lead[i + 1 : j] != lead[i : j - 1]) | (salt[i + 1 : j] != salt[i : j - 1])])
            of_group = np.concatenate([np.zeros(m, np.int64), np.cumsum(of_group) - 1])
            is_lead = np.concatenate([np.ones(m, bool), role[i:j] == 0])
            count = np.diff(block.bounds)
            # windows of members whose hash the plan asks for, and a window of their leader with the same hash
            asked = np.zeros(block.bounds[-1], bool)
            asked[block.bounds[m] :] = _member(block.full[block.bounds[m] :], block.bounds[m:] - block.bounds[m], batch.column(5).slice(i, j - i))
            asked &= np.repeat(~is_lead, count)
            mine, theirs = np.flatnonzero(asked), np.flatnonzero(np.repeat(is_lead, count))
            window_group = np.repeat(of_group, count)
            order = np.lexsort((block.full[theirs], window_group[theirs]))
            theirs = theirs[order]
            at = _lookup(window_group[theirs], block.full[theirs], window_group[mine], block.full[mine])
            mine, at = mine[at >= 0], theirs[at[at >= 0]]
            same = equal_grams(block.words, block.start[mine], block.start[at], spec.window)
            mine = mine[same]
            text_of = np.repeat(np.arange(len(count)), count)[mine]
            owner, lo, hi = _runs(block.start[mine] - block.first[text_of], text_of, spec.window)
            raw = part.tobytes()
            known = {k: words_digest(raw[cut[k - m] : cut[k - m + 1]]) for k in np.unique(owner).tolist()}
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(ids[owner - m + i], pa.int64()),
                    pa.array([known[k] for k in owner.tolist()], pa.binary()),
                    pa.array(lo.astype(np.int64)),
                    pa.array(hi.astype(np.int64)),
                ],
                names=["doc_id", "sha", "lo", "hi"],
            )
            group = (lead[j - 1], salt[j - 1])
            held = [
                held[k] if k < m else raw[cut[k - m] : cut[k - m + 1]]
                for k in np.flatnonzero(is_lead & (of_group == of_group[-1])).tolist()
            ]


def _lookup(groups: np.ndarray, values: np.ndarray, group: np.ndarray, value: np.ndarray) -> np.ndarray:
    """Index of each (group, value) among the rows, sorted by both, or -1."""
    if len(groups) == 0 or len(group) == 0:
        return np.full(len(group), -1, np.int64)
    lo, hi = np.searchsorted(groups, group), np.searchsorted(groups, group, side="right")
    while (lo < hi).any():  # binary search inside each group
        mid = (lo + hi) >> 1
        less = (lo < hi) & (values[np.minimum(mid, len(values) - 1)] < value)
        lo, hi = np.where(less, mid + 1, lo), np.where((lo < hi) & ~less, mid, hi)
    at = np.minimum(lo, len(groups) - 1)
    return np.where((groups[at] == group) & (values[at] == value), at, -1)


def _gone(first: np.ndarray, spans: pa.Array) -> np.ndarray:
    """Per word, whether one of its text's ranges (list of structs of lo, hi) covers it."""
    change = np.zeros(first[-1] + 1, np.int64)
    owner = np.repeat(np.arange(len(spans)), spans.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))
    flat = spans.flatten()
    lo, hi = (flat.field(k).to_numpy(zero_copy_only=False) + first[:-1][owner] for k in (0, 1))
    np.add.at(change, lo, 1)
    np.add.at(change, hi, -1)
    return np.cumsum(change[:-1]) > 0


def _cut_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, text, digest the ranges belong to, ranges) -> (id, digest, words removed, kept digest), other texts left out."""
    for batch in batches:
        data, offs = string_buffers(batch.column(1))
        want = batch.column(2).to_pylist()
        for a, b, part, cut in blocks(data, offs):
            _, _, first = word_bounds(part, cut)
            raw, out = part.tobytes(), []
            gone = _gone(first, batch.column(3).slice(a, b - a)) if _same_texts(raw, cut, want[a:b]).all() else None
            for i in range(b - a):
                words = raw[cut[i] : cut[i + 1]].split()
                sha = hashlib.sha256(b" ".join(words)).digest()
                if sha != want[a + i]:
                    continue
                if gone is None:
                    lost = _gone(np.array([0, len(words)]), batch.column(3).slice(a + i, 1))
                else:
                    lost = gone[first[i] : first[i + 1]]
                kept = b" ".join([w for w, x in zip(words, lost.tolist(), strict=True) if not x])
                out.append((a + i, sha, int(lost.sum()), hashlib.sha256(kept).hexdigest()))
            rows, shas, removed, digests = zip(*out, strict=True) if out else ((), (), (), ())
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).take(pa.array(rows, pa.int64())),
                    pa.array(shas, pa.binary()),
                    pa.array(removed, pa.int64()),
                    pa.array(digests, pa.string()),
                ],
                names=["doc_id", "sha", "n_removed", "kept_sha256"],
            )


def _same_texts(raw: bytes, cut: np.ndarray, shas: list[bytes]) -> np.ndarray:
    return np.array([words_digest(raw[i:j]) == x for i, j, x in zip(cut[:-1].tolist(), cut[1:].tolist(), shas, strict=True)], bool)


# --- index -----------------------------------------------------------------


class FingerprintIndex:
    """Sorted immutable runs below ``path``; ``merge`` takes the next batch of (doc_id, a)."""

    def __init__(self, spark: SparkSession, path: str, spec: SubstringSpec = SubstringSpec()):
        self.spark, self.path, self.spec = spark, path.rstrip("/"), spec
        self.buckets = spec.buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.runs: list[str] = []
        self.sealed = 0

    @classmethod
    def open(cls, spark: SparkSession, path: str, spec: SubstringSpec = SubstringSpec()) -> FingerprintIndex:
        """The index as its last ``merge`` left it."""
        index = cls(spark, path, spec)
        last = spark.read.parquet(f"{index.path}/manifest").orderBy(F.desc("sealed")).first()
        index.sealed, index.buckets, index.runs = last["sealed"], last["buckets"], list(last["runs"])
        return index

    def _note(self) -> None:
        row = [(self.sealed, self.buckets, self.runs)]
        self.spark.createDataFrame(row, "sealed int, buckets int, runs array<string>").coalesce(1).write.mode("append").parquet(f"{self.path}/manifest")

    def _terms(self, run: str) -> DataFrame:
        """A run's terms as a bucketed table, registered anew where this session does not know it."""
        name = f"terms_{hashlib.sha256(f'{self.path}/{run}'.encode()).hexdigest()[:24]}"
        if not self.spark.catalog.tableExists(name):
            self.spark.sql(
                f"CREATE TABLE {name} (a BIGINT, lo BIGINT, hi BIGINT, held BIGINT) USING parquet "
                f"CLUSTERED BY (a) SORTED BY (a) INTO {self.buckets} BUCKETS LOCATION '{self.path}/{run}/terms'"
            )
        return self.spark.table(name)

    def _postings(self, run: str) -> DataFrame:
        return self.spark.read.schema("a long, doc_id long").parquet(f"{self.path}/{run}/postings")

    def _write(self, postings: DataFrame) -> str:
        """Seal a run: postings sorted by (a, doc_id), terms bucketed and sorted by a."""
        self.sealed += 1
        run = f"run-{self.sealed:06d}"
        postings.repartitionByRange("a", "doc_id").sortWithinPartitions("a", "doc_id").write.parquet(f"{self.path}/{run}/postings")
        terms = self._postings(run).groupBy("a").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"), F.count(F.lit(1)).alias("held"))
        name = f"terms_{hashlib.sha256(f'{self.path}/{run}'.encode()).hexdigest()[:24]}"
        (
            terms.select("a", "lo", "hi", "held")
            .repartition(self.buckets, "a")
            .write.format("parquet")
            .bucketBy(self.buckets, "a")
            .sortBy("a")
            .option("path", f"{self.path}/{run}/terms")
            .saveAsTable(name)
        )
        return run

    def _merged(self, run: str, past: list[str]) -> DataFrame:
        """A run's terms beside those of each earlier run: (a, lo, hi, held, old). Bucket meets bucket, without an exchange."""
        rows, held = self._terms(run), []
        for k, earlier in enumerate(past):
            held.append(F.col(f"old_{k}"))
            rows = rows.hint("merge").join(self._terms(earlier).select("a", F.col("held").alias(f"old_{k}")), "a", "left")
        old = sum((F.coalesce(x, F.lit(0)) for x in held), F.lit(0).cast("long"))
        return rows.select("a", "lo", "hi", "held", old.alias("old"))

    def merge(self, anchors: DataFrame, tmp: Scratch) -> DataFrame:
        """Add a batch; (doc_id, a) of all documents, old and new, behind an anchor that the batch repeats."""
        before = list(self.runs)
        run = self._write(anchors.select("a", "doc_id"))
        shared = self._merged(run, before).filter("lo < hi OR old > 0").select("a", (F.col("held") + F.col("old")).alias("held"))
        shared = tmp.save(shared, "shared")
        hot, found = hot_keys(shared, "a").drop("held"), None
        for r in [*before, run]:
            some = join_by(self._postings(r), shared.select("a"), "a", hot, "inner").select("doc_id", "a")
            found = some if found is None else found.unionByName(some)
        found = tmp.save(found, "found")
        self.runs.append(run)
        if len(self.runs) >= self.spec.fanout:
            self.compact()
        self._note()
        return found

    def compact(self) -> None:
        """One run in place of all; the old ones are left to those that still read them."""
        if len(self.runs) < 2:
            return
        postings = None
        for run in self.runs:
            postings = self._postings(run) if postings is None else postings.unionByName(self._postings(run))
        self.runs = [self._write(postings)]

    def forget(self) -> None:
        """Take the tables of all runs out of the catalogue and delete the files."""
        for k in range(1, self.sealed + 1):
            name = hashlib.sha256(f"{self.path}/run-{k:06d}".encode()).hexdigest()[:24]
            self.spark.sql(f"DROP TABLE IF EXISTS terms_{name}")
        top = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        top.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(top, True)


# --- plan ------------------------------------------------------------------


@dataclass
class Repeats:
    """``sketch``: doc_id, n_words, sha, copy. ``removed``: doc_id, sha, spans (word ranges to take out)."""

    sketch: DataFrame
    removed: DataFrame


def find_repeats(docs: DataFrame, spec: SubstringSpec, tmp: Scratch, index: FingerprintIndex | None = None, history: DataFrame | None = None) -> Repeats:
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    anchored = tmp.save(
        ids.mapInArrow(lambda it: _anchor_batches(it, spec), "doc_id long, n_words long, sha binary, anchors array<long>"),
        "anchored",
    )
    whole, _ = with_first(anchored.filter(f"n_words >= {spec.window} AND doc_id IS NOT NULL").select("doc_id", "n_words", "sha", "anchors"), "sha", tmp)
    marked = whole.select("doc_id", "n_words", "sha", "anchors", F.expr("coalesce(doc_id > first, false)").alias("copy"))
    rest = anchored.filter(f"NOT (n_words >= {spec.window} AND doc_id IS NOT NULL)")
    marked = tmp.save(marked.unionByName(rest.select("doc_id", "n_words", "sha", "anchors", F.lit(False).alias("copy"))), "marked")
    lead = marked.filter("NOT copy AND doc_id IS NOT NULL AND size(anchors) > 0").select("doc_id", "anchors")
    shares = [k / spec.batches for k in range(1, spec.batches)]
    cuts = lead.approxQuantile("doc_id", shares, 0.01) if shares and index is None else []
    mine = index or FingerprintIndex(docs.sparkSession, f"{tmp.path}/index", spec)
    found, edges = None, [None, *sorted(set(cuts)), None]
    for lo, hi in zip(edges[:-1], edges[1:], strict=True):
        batch = lead
        batch = batch if lo is None else batch.filter(F.col("doc_id") > int(lo))
        batch = batch if hi is None else batch.filter(F.col("doc_id") <= int(hi))
        some = mine.merge(batch.select("doc_id", F.explode("anchors").alias("a")).distinct(), tmp)
        found = some if found is None else found.unionByName(some)
    if index is None:
        mine.forget()
    texts = ids if history is None else ids.unionByName(history.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    involved = tmp.save(found.groupBy("doc_id").agg(F.collect_set("a").alias("shared")), "involved")
    hashed = tmp.save(
        maybe(texts, "doc_id", mark(involved, "doc_id"))
        .join(involved, "doc_id")
        .select("doc_id", "text", "shared")
        .mapInArrow(lambda it: _verify_batches(it, spec), "doc_id long, ws array<long>")
        .filter("size(ws) > 0"),
        "hashed",
    )
    rows = hashed.select("doc_id", F.explode("ws").alias("w"))
    first = rows.groupBy("w").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("last"), F.count(F.lit(1)).alias("held"))
    first = tmp.save(first.filter("a < last").select("w", "a", "held"), "first")
    late = join_by(rows, first.select("w", "a"), "w", hot_keys(first, "w").drop("held"), "inner").filter("doc_id > a")
    pairs = late.groupBy("a", F.col("doc_id").alias("b")).agg(F.collect_set("w").alias("ws"))
    seen = beside_leader(texts.withColumnRenamed("doc_id", "id"), pairs, tmp).mapInArrow(
        lambda it: _seen_batches(it, spec), "doc_id long, sha binary, lo long, hi long"
    )
    spans = seen.groupBy("doc_id", "sha").agg(F.collect_set(F.struct("lo", "hi")).alias("spans"))
    return Repeats(marked.select("doc_id", "n_words", "sha", "copy"), tmp.save(spans, "removed"))


def substring_duplicates(
    docs: DataFrame, spec: SubstringSpec = SubstringSpec(), index: FingerprintIndex | None = None, history: DataFrame | None = None
) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256: one row per document.

    With an ``index`` the documents are its next batch, and ``history`` has the
    texts (doc_id, text) of those in it, all with smaller ids; whole copies of
    documents of history lose their windows like any other.
    """
    spark = docs.sparkSession
    tmp, out = Scratch(spark, "substring"), Scratch(spark, "substring-result")
    found = find_repeats(docs, spec, tmp, index, history)
    cut = (
        maybe(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), "doc_id", mark(found.removed, "doc_id"))
        .join(found.removed, "doc_id")
        .select("doc_id", "text", "sha", "spans")
        .mapInArrow(_cut_batches, "doc_id long, sha binary, n_removed long, kept_sha256 string")
        .dropDuplicates(["doc_id", "sha"])
    )
    nothing = hashlib.sha256(b"").hexdigest()
    result = found.sketch.join(cut, ["doc_id", "sha"], "left").select(
        "doc_id",
        "n_words",
        F.expr("CASE WHEN copy THEN n_words ELSE coalesce(n_removed, 0L) END").alias("n_removed"),
        F.when(F.col("copy"), F.lit(nothing)).otherwise(F.coalesce("kept_sha256", F.lower(F.hex("sha")))).alias("kept_sha256"),
    )
    result = out.save(result, "result")
    tmp.drop()
    return result


def remove_repeats(docs: DataFrame, spec: SubstringSpec = SubstringSpec()) -> DataFrame:
    """``docs`` with repeated passages taken out of ``text`` (``n_chars``, where there is one, follows).

    A document that loses nothing keeps its row as it is, with blank, empty and null
    texts too; one that loses every word goes; the words of the others are joined
    by one space.
    """
    spark = docs.sparkSession
    tmp, out = Scratch(spark, "substring"), Scratch(spark, "substring-texts")
    found = find_repeats(docs, spec, tmp)
    whole = F.expr("array(named_struct('lo', 0L, 'hi', n_words))")
    copies = found.sketch.filter("copy").select("doc_id", "sha", whole.alias("spans")).distinct()
    lost = out.save(found.removed.unionByName(copies).groupBy("doc_id").agg(F.collect_list(F.struct("sha", "spans")).alias("lost")), "lost")
    tmp.drop()
    names, types = docs.schema.names, {f.name: f.dataType for f in docs.schema.fields}
    id_name, lost_name, state = fresh(names, "id", "lost", "state")
    lost = lost.select(F.col("doc_id").alias(id_name), F.col("lost").alias(lost_name))
    marks = mark(lost, id_name)
    touched = maybe(docs, "doc_id", marks)
    touched = touched.join(lost, touched["doc_id"].cast("long") == lost[id_name]).select(*columns_of(docs), lost_name)
    untouched = surely_not(docs, "doc_id", marks).unionByName(
        maybe(docs, "doc_id", marks).join(lost, F.col("`doc_id`").cast("long") == lost[id_name], "left_anti")
    )
    at = names.index("text")

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for a, b in text_blocks(whole.column(at)):
                batch = whole.slice(a, b - a)
                new, states = batch.column(at).to_pylist(), []
                for i, (text, sets) in enumerate(zip(new, batch.column(len(names)).to_pylist(), strict=True)):
                    words = (text or "").encode().split()
                    sha = hashlib.sha256(b" ".join(words)).digest()
                    spans = [x for s in sets if s["sha"] == sha for x in s["spans"]]
                    gone = np.zeros(len(words) + 1, np.int64)
                    for x in spans:
                        gone[x["lo"]] += 1
                        gone[x["hi"]] -= 1
                    keep = np.cumsum(gone[:-1]) == 0
                    states.append(0 if not spans else 1 if keep.any() else 2)
                    if spans:
                        new[i] = b" ".join([w for w, k in zip(words, keep.tolist(), strict=True) if k]).decode()
                columns = list(batch.columns[: len(names)])
                columns[at] = pa.array(new, batch.column(at).type)
                yield pa.RecordBatch.from_arrays([*columns, pa.array(states, pa.int32())], names=[*names, state])

    ddl = ", ".join([*(f"`{n}` {types[n].simpleString()}" for n in names), f"{state} int"])
    done = touched.mapInArrow(apply, ddl).filter(F.col(state) < 2)
    if "n_chars" in names:
        length = F.when(F.col(state) == 1, F.length("text").cast(types["n_chars"])).otherwise(F.col("n_chars"))
        done = done.withColumn("n_chars", length)
    return untouched.unionByName(done.select(*columns_of(docs)))
