"""Quality rules: how much of a text lies inside what it repeats.

All texts of a block are hashed at once. For each n-gram length the grams that
occur twice or more inside one text mark the words they cover, and the share of
the text's characters under such words is its coverage at that length. Lines are
treated alike. Grams and lines that share a hash are compared word by word or byte
by byte, so a repetition is never a chance of the hash. A text fails on too few
words, on the share of words in repeated 8-word windows, on a coverage above the
limit of its length, or on too many symbols a word.

Defined results: null or word-less texts have no words, fail the base rule and
are not kept. Texts of any length are measured whole. Rows are judged one by one,
so repeated ids and null ids change nothing; an empty table gives no rows. Extra
columns are ignored by ``measure`` and kept by ``keep_good``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .wordhash import SEPARATOR, U64, blocks, equal_grams, exact_words, grouped, mix64, ngram_hashes, ragged, string_buffers, word_bounds, word_hashes

_SYMBOL = np.zeros(256, bool)
_SYMBOL[[ord(c) for c in "#*$%&|<>"]] = True


@dataclass(frozen=True)
class QualitySpec:
    """coverage: n-gram length -> largest share of characters inside repeated n-grams."""

    min_words: int = 20
    window: int = 8
    max_window_percent: int = 30
    coverage: dict[int, float] = field(default_factory=lambda: {3: 0.55, 5: 0.40, 8: 0.30, 12: 0.30})
    max_line_coverage: float = 0.30
    max_symbols_per_word: float = 0.30


def _per_text(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    return np.diff(np.concatenate([[0], np.cumsum(values)])[first])


class Measures:
    """Measures of the texts of one block."""

    def __init__(self, data: np.ndarray, offs: np.ndarray):
        self.data, self.offs = data, offs
        self.starts, self.ends, self.first = word_bounds(data, offs)
        self.words, _ = exact_words(data, self.starts, self.ends)
        self.n_words = np.diff(self.first)
        self.owner = np.repeat(np.arange(len(offs) - 1), self.n_words)
        points = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80, dtype=np.int64)])
        self.chars = points[self.ends] - points[self.starts]
        self.word_chars = _per_text(self.chars, self.first)
        self.n_symbols = np.diff(np.concatenate([[0], np.cumsum(_SYMBOL[data], dtype=np.int64)])[offs])

    def covered(self, n: int) -> np.ndarray:
        """Per word, whether an n-gram that its text repeats covers it."""
        total = len(self.words)
        if total < n:
            return np.zeros(total, bool)
        inside = np.flatnonzero(self.owner[: total - n + 1] == self.owner[n - 1 :])
        of_text = self.owner[inside].astype(U64) * U64(0x9E3779B97F4A7C15)

        def keys(seed: int) -> np.ndarray:
            return mix64(ngram_hashes(mix64(self.words.astype(U64) + U64((seed << 32) + 1)), n)[inside] + of_text)

        def equal(x: np.ndarray, y: np.ndarray) -> np.ndarray:
            x, y = inside[x], inside[y]
            return (self.owner[x] == self.owner[y]) & equal_grams(self.words, x, y, n)

        order, again = grouped(keys, equal)
        twice = np.zeros(len(order) + 1, bool)
        twice[1:-1] = again
        twice[:-1] |= twice[1:]
        hit = np.sort(inside[order[twice[:-1]]])
        if len(hit) == 0:
            return np.zeros(total, bool)
        change = np.zeros(total + 1, np.int64)
        change[hit] += 1
        change[hit + n] -= 1
        return np.cumsum(change[:-1]) > 0

    def lines(self) -> tuple[np.ndarray, np.ndarray]:
        """(lines equal to an earlier one, characters in those) for each text; lines without a word don't count."""
        n = len(self.offs) - 1
        if len(self.data) == 0:
            return np.zeros(n, np.int64), np.zeros(n, np.int64)
        breaks = np.flatnonzero(self.data == 10)
        starts = np.concatenate([self.offs[:-1], breaks + 1])
        ends = np.concatenate([self.offs[1:], breaks])
        starts.sort()
        ends.sort()
        owner = np.searchsorted(self.offs, starts, side="right") - 1
        # empty texts, and what follows a break at the end of a text, share an offset with the next text: no words, no line
        words = np.concatenate([[0], np.cumsum(~SEPARATOR[self.data])])
        full = words[np.maximum(ends, starts)] > words[starts]
        starts, ends, owner = starts[full], ends[full], owner[full]
        long = ends - starts

        def equal(x: np.ndarray, y: np.ndarray) -> np.ndarray:
            same = (owner[x] == owner[y]) & (long[x] == long[y])
            x, y = x[same], y[same]
            bytes_equal = self.data[ragged(starts[x], long[x])] == self.data[ragged(starts[y], long[y])]
            same[same] = np.logical_and.reduceat(bytes_equal, np.cumsum(long[x]) - long[x]) if len(x) else True
            return same

        of_text = mix64(owner.astype(U64) + U64(0xABCD))
        order, again = grouped(lambda seed: mix64(word_hashes(self.data, starts, ends, seed) ^ of_text), equal)
        later = np.zeros(len(order), bool)
        later[order[1:][again]] = later[order[:-1][again]] = True
        heads = np.flatnonzero(np.concatenate([[True], ~again])) if len(order) else np.zeros(0, np.int64)
        later[np.minimum.reduceat(order, heads) if len(heads) else heads] = False
        points = np.concatenate([[0], np.cumsum((self.data & 0xC0) != 0x80, dtype=np.int64)])
        size = points[ends] - points[starts]
        return np.bincount(owner[later], minlength=n), np.bincount(owner[later], weights=size[later], minlength=n).astype(np.int64)


SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, kept boolean, repeated_share double"
)


def _measure_batches(batches: Iterator[pa.RecordBatch], spec: QualitySpec) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, offs = string_buffers(batch.column(1))
        for a, b, part, cut in blocks(data, offs):
            m = Measures(part, cut)
            dup_lines, dup_chars = m.lines()
            covers = {n: m.covered(n) for n in {spec.window, *spec.coverage}}
            windows = _per_text(covers[spec.window], m.first)
            base_failed = (m.n_words < spec.min_words) | (100 * windows > spec.max_window_percent * m.n_words)
            kept, chars = ~base_failed, np.maximum(m.word_chars, 1)
            most = np.zeros(b - a)
            for n, limit in spec.coverage.items():
                share = _per_text(covers[n] * m.chars, m.first) / chars
                kept &= share <= limit
                most = np.maximum(most, share)
            kept &= dup_chars <= spec.max_line_coverage * chars
            kept &= m.n_symbols <= spec.max_symbols_per_word * m.n_words
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).slice(a, b - a),
                    *(pa.array(x.astype(np.int64)) for x in (m.n_words, m.word_chars, m.n_symbols, dup_lines, windows)),
                    pa.array(base_failed),
                    pa.array(kept),
                    pa.array(most),
                ],
                names=[x.split()[0] for x in SCHEMA.split(", ")],
            )


def measure(docs: DataFrame, spec: QualitySpec = QualitySpec()) -> DataFrame:
    """One row per document: the base measures, base_failed, kept and the largest coverage. Narrow."""
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(lambda it: _measure_batches(it, spec), SCHEMA)


def keep_good(docs: DataFrame, spec: QualitySpec = QualitySpec()) -> DataFrame:
    """The documents that pass, with all their columns, in one pass over the table."""
    at = docs.columns.index("text")

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            pair = pa.RecordBatch.from_arrays([pa.array(np.arange(n)), batch.column(at)], names=["doc_id", "text"])
            passed = [x.column(7) for x in _measure_batches(iter([pair]), spec)]
            yield batch.filter(pa.concat_arrays(passed)) if passed else batch

    return docs.mapInArrow(apply, docs.schema)
