"""Exact token counts at every prefix of a text, by dynamic programming over prefixes.

Inside a word the encoding of a prefix ends in exactly one token. If that token
starts at j, the rest is the encoding of the prefix of length j, so

    count(p) = count(j) + 1,   last(p) = the token

where the token is the only one ending at p that can stand behind last(j): the
merges across their border must never fire when both are built up again. All
distinct words of a block are treated together, prefix length by prefix length;
candidate tokens come from walking a trie from every start. A prefix that ends
inside a word ends in a word-final token, so each length has an inner state
(used by longer prefixes) and a final count (the answer).

Over a text, counts add up from word to word. The stored table has one signed byte
a code point: by how much the count of tokens changes with it. Its running sum is
the exact count at every prefix, so counting, truncation to a budget and splitting
need neither the text nor the tokenizer again.

The library normalises parts that are not plain small letters and says where their
words end; their tokens are counted by the same dynamic programming. Only where
normalising is not character by character (a combining mark that composes) is each
prefix of that part normalised anew.

Defined results: null or empty texts have 0 tokens and an empty table. Texts and
words of any length are treated whole. Rows are counted one by one, so repeated and
null ids change nothing; an empty table gives no rows. Extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .merge_rounds import NO_RANK, MergeTable, merge_words
from .scratch import Scratch
from .wordhash import SEPARATOR, ragged, string_buffers
from .wordtokens import DEFAULT_TOKENIZER, _PLAIN, WordIds, text_blocks, tokenizer_path


REMEMBERED = 200_000


class PrefixTables:
    """Per-word prefix tables for a tokenizer whose merges end words with a suffix."""

    def __init__(self, path: str):
        self.base = WordIds(path)
        left, right, merged = self.base.merges
        n = int(max(merged.max(), self.base.final_id.max())) + 1
        self.rank = np.full(n, -1, np.int64)  # -1: a single byte, never the outcome of a merge
        self.rank[merged] = np.arange(len(merged))
        self.left, self.right = np.arange(n, dtype=np.int32), np.arange(n, dtype=np.int32)
        self.left[merged], self.right[merged] = left, right
        self._grow_trie(n)
        self._forget()

    def _forget(self) -> None:
        self.known, self.known_steps, self.known_ends = pa.array([], pa.binary()), np.zeros(0, np.int8), np.zeros(1, np.int64)

    def _spell(self, n: int) -> list[tuple[bytes, bool] | None]:
        words: list[tuple[bytes, bool] | None] = [None] * n
        for b in range(256):
            words[self.base.inner_id[b]] = (bytes([b]), False)
            words[self.base.final_id[b]] = (bytes([b]), True)
        for a, b, m in zip(*(x.tolist() for x in self.base.merges), strict=True):
            if words[a] and words[b]:
                words[m] = (words[a][0] + words[b][0], words[b][1])
        return words

    def _grow_trie(self, n: int) -> None:
        """Trie over bytes with the token that ends at each node, inner and final. Tokens that merging never yields stay out."""
        words = self._spell(n)
        known = [i for i, w in enumerate(words) if w]
        symbols, sizes = [], []
        for i in known:
            raw, final = words[i]
            ids = self.base.inner_id[np.frombuffer(raw, np.uint8)]
            if final:
                ids[-1] = self.base.final_id[raw[-1]]
            symbols.append(ids)
            sizes.append(len(ids))
        made, cuts = merge_words(np.concatenate(symbols), np.concatenate([[0], np.cumsum(sizes)]), self.base.table)
        stable = (np.diff(cuts) == 1) & (made[np.minimum(cuts[:-1], len(made) - 1)] == np.array(known))
        nodes: dict[bytes, int] = {b"": 0}
        inner, final = [-1], [-1]
        edges: list[tuple[int, int, int]] = []
        for i, ok in zip(known, stable.tolist(), strict=True):
            if not ok:
                continue
            raw, ends = words[i]
            for k in range(1, len(raw) + 1):
                if raw[:k] not in nodes:
                    nodes[raw[:k]] = len(inner)
                    edges.append((nodes[raw[: k - 1]], raw[k - 1], len(inner)))
                    inner.append(-1)
                    final.append(-1)
            (final if ends else inner)[nodes[raw]] = i
        self.inner, self.final = np.array(inner, np.int32), np.array(final, np.int32)
        e = np.array(edges, np.int32)
        self.steps = MergeTable(e[:, 0], e[:, 1], np.zeros(len(e), np.int32), e[:, 2])

    def stands(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether merging ``a`` and ``b`` spelled out side by side gives back a, b.

        Undo merges on both sides of the border, latest first. If the symbols at
        the border then form a merge that comes before the one undone last, it
        would have fired across the border.
        """
        x, y = a.copy(), b.copy()
        good = np.ones(len(x), bool)
        # a merge at the border fires if its rank is below ``limit``; on the right side ties fire too
        limit = np.full(len(x), 1 << 40, np.int64)
        live = np.arange(len(x))
        while len(live):
            rank, _ = self.base.table.find(x[live], y[live])
            fires = (rank != NO_RANK) & (rank < limit[live])
            good[live[fires]] = False
            live = live[~fires]
            rx, ry = self.rank[x[live]], self.rank[y[live]]
            live = live[(rx >= 0) | (ry >= 0)]
            rx, ry = self.rank[x[live]], self.rank[y[live]]
            undo_left = rx > ry
            some = live[undo_left]
            limit[some] = rx[undo_left]
            x[some] = self.right[x[some]]
            some = live[~undo_left]
            limit[some] = ry[~undo_left] + 1
            y[some] = self.left[y[some]]
        return good

    def words(self, data: np.ndarray, bounds: np.ndarray, everywhere: bool = False) -> np.ndarray:
        """Counts per byte prefix (``everywhere``: flat, one entry a byte) or of the whole words only."""
        size = np.diff(bounds)
        n, total = len(size), len(data)
        word = np.repeat(np.arange(n), size)
        stop = np.repeat(bounds[1:], size)
        # candidates: (start byte, end byte, inner token, final token)
        at, node, begin = np.arange(total), np.zeros(total, np.int32), np.arange(total)
        cand_b, cand_e, cand_i, cand_f = [], [], [], []
        while len(at):
            ok, to = self.steps.find(node, data[at].astype(np.int32))
            alive = ok != NO_RANK
            at, node, begin = at[alive], to[alive], begin[alive]
            i, f = self.inner[node], self.final[node]
            last = at + 1 == stop[begin]
            want_f = f >= 0 if everywhere else (f >= 0) & last
            use = ((i >= 0) & ~last) | want_f
            cand_b.append(begin[use])
            cand_e.append(at[use])
            cand_i.append(np.where(last[use], -1, i[use]))
            cand_f.append(np.where(want_f[use], f[use], -1))
            more = ~last
            at, node, begin = at[more] + 1, node[more], begin[more]
        b, e = np.concatenate(cand_b), np.concatenate(cand_e)
        ti, tf = np.concatenate(cand_i), np.concatenate(cand_f)
        length = e - bounds[word[b]] + 1 if total else e
        order = np.argsort(length, kind="stable")
        b, e, ti, tf = b[order], e[order], ti[order], tf[order]
        steps = np.concatenate([[0], np.cumsum(np.bincount(length))]) if len(length) else np.zeros(1, np.int64)
        count, last = np.zeros(total, np.int32), np.full(total, -1, np.int32)
        answer = np.zeros(total, np.int32)
        for p in range(len(steps) - 1):
            s = slice(steps[p], steps[p + 1])
            if s.start == s.stop:
                continue
            bb, ee, ii, ff = b[s], e[s], ti[s], tf[s]
            first = bb == bounds[word[bb]]
            before = np.maximum(bb - 1, 0)
            reach = first | (last[before] >= 0)
            done = np.where(first, 0, count[before])
            for token, put_count, put_last in ((ii, count, last), (ff, answer, None)):
                some = np.flatnonzero((token >= 0) & reach)
                ok = first[some].copy()
                check = some[~ok]
                ok[~ok] = self.stands(last[before[check]], token[check])
                some = some[ok]
                put_count[ee[some]] = done[some] + 1
                if put_last is not None:
                    put_last[ee[some]] = token[some]
        return answer if everywhere else answer[bounds[1:] - 1]

    def counts(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Counts at every byte prefix of normalised words: (flat, offsets)."""
        bounds = np.concatenate([[0], np.cumsum([len(w) for w in words])]).astype(np.int64)
        raw = np.frombuffer(b"".join(words), np.uint8)
        pieces = [np.zeros(0, np.int32)]
        for k in range(0, len(words), 50_000):
            lo, hi = bounds[k], bounds[min(k + 50_000, len(words))]
            pieces.append(self.words(raw[lo:hi], bounds[k : k + 50_001] - lo, everywhere=True))
        return np.concatenate(pieces), bounds

    def part_steps(self, parts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Steps of distinct parts, those of earlier blocks remembered (up to ``REMEMBERED`` parts, then anew)."""
        at = pc.index_in(parts, value_set=self.known)
        new = parts.filter(at.is_null())
        flat, ends = self._new_steps(new)
        place = at.fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        place[place < 0] = len(self.known) + np.arange(len(new))
        flat = np.concatenate([self.known_steps, flat])
        ends = np.concatenate([self.known_ends, self.known_ends[-1] + ends[1:]])
        size = np.diff(ends)[place]
        out = flat[ragged(ends[:-1][place], size)]
        self.known, self.known_steps, self.known_ends = pa.concat_arrays([self.known, new.cast(pa.binary())]), flat, ends
        if len(self.known) > REMEMBERED or len(flat) > 16 * REMEMBERED:
            self._forget()
        return out, np.concatenate([[0], np.cumsum(size)])

    def _new_steps(self, parts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """By how much each code point of distinct parts changes the count: (flat signed bytes, offsets)."""
        data, offs = string_buffers(parts)
        size = np.diff(offs)
        plain = np.diff(np.concatenate([[0], np.cumsum(_PLAIN[data])])[offs]) == size
        some, rest = np.flatnonzero(plain & (size > 0)), np.flatnonzero(~plain)
        raw = data.tobytes()
        others = [raw[offs[i] : offs[i + 1]].decode() for i in rest]
        # words behind those of plain parts: pieces of the others, then single letters for prefixes inside contractions
        words = [raw[offs[i] : offs[i + 1]] for i in some]
        plans = [self._plan(text, words) for text in others]
        flat, bounds = self.counts(words)
        lead = (data & 0xC0) != 0x80
        chars = np.diff(np.concatenate([[0], np.cumsum(lead)])[offs])
        ends = np.concatenate([[0], np.cumsum(chars)])
        out = np.zeros(ends[-1], np.int64)
        if len(some):
            # the count at a code point is that at its last byte
            last = np.ones(bounds[len(some)], bool)
            own = data[ragged(offs[:-1][some], size[some])]
            last[:-1] = (own[1:] & 0xC0) != 0x80
            at = np.flatnonzero(last)
            value = flat[: bounds[len(some)]][at].astype(np.int64)
            step = np.diff(value, prepend=0)
            first = np.cumsum(chars[some]) - chars[some]
            step[first] = value[first]
            out[ragged(ends[:-1][some], chars[some])] = step
        for i, plan in zip(rest, plans, strict=True):
            out[ends[i] : ends[i + 1]] = np.diff([sum(int(flat[bounds[w] + k - 1]) for w, k in x) for x in plan], prepend=0)
        if len(out) and (out.min() < -128 or out.max() > 127):
            raise ValueError("a step beyond a signed byte")
        return out.astype(np.int8), ends

    def _plan(self, text: str, words: list[bytes]) -> list[list[tuple[int, int]]]:
        """For every prefix of a part the (word number, bytes) whose counts add up; new words are put behind ``words``."""
        library = self.base.library
        whole = library.normalizer.normalize_str(text)
        each = [library.normalizer.normalize_str(c) for c in text]
        plan: list[list[tuple[int, int]]] = []

        def add(raw: bytes) -> tuple[int, int]:
            words.append(raw)
            return len(words) - 1, len(raw)

        if "".join(each) != whole or any(len(c) != 1 for c in each):
            for k in range(1, len(text) + 1):
                plan.append([add(raw) for raw, _ in self.base.split(library.normalizer.normalize_str(text[:k]))])
            return plan
        done: list[tuple[int, int]] = []
        for raw, (start, end) in self.base.split(whole):
            while len(plan) < start:  # code points that belong to no word
                plan.append(list(done))
            number, at = add(raw)[0], 0
            mixed = whole[start] == "'" and end > start + 1 and whole[start + 1 : end].isalpha()
            for k in range(start, end):
                at += len(whole[k].encode())
                if mixed and start < k < end - 1:  # inside a contraction: the sign and the letters are words of their own
                    plan.append([*done, add(b"'"), add(whole[start + 1 : k + 1].encode())])
                else:
                    plan.append([*done, (number, at)])
            done = [*done, (number, at)]
        while len(plan) < len(text):
            plan.append(list(done))
        return plan

    def steps_of(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The stored tables of a block: (flat signed bytes, one a code point; offsets of the texts)."""
        texts = texts.fill_null("")
        data, offs = string_buffers(texts)
        special = np.flatnonzero(pc.match_substring(texts, "<|").to_numpy(zero_copy_only=False))
        if not len(special):
            return self._steps(texts)
        # special strings are one token each, and what stands between them is encoded on its own
        raw = data.tobytes()
        pieces, kinds, count = [], [], np.zeros(len(texts), np.int64)
        marks, begin = set(special.tolist()), re.compile(self.base.specials)
        for i in range(len(texts)):
            text = raw[offs[i] : offs[i + 1]].decode()
            cut = begin.split(text) if i in marks else [text]
            pieces += cut
            kinds += [k % 2 == 1 for k in range(len(cut))]
            count[i] = len(cut)
        is_special = np.array(kinds)
        flat, ends = self._steps(pa.array(["" if k else p for p, k in zip(pieces, kinds, strict=True)], pa.string()))
        out: list[np.ndarray] = []
        for k in range(len(pieces)):
            out.append(self._special_steps(pieces[k]) if is_special[k] else flat[ends[k] : ends[k + 1]])
        size = np.array([len(x) for x in out])
        return np.concatenate(out), np.concatenate([[0], np.cumsum(size)])[np.concatenate([[0], np.cumsum(count)])]

    def _special_steps(self, text: str) -> np.ndarray:
        """Steps of a special string: those of its letters until the last makes it one token."""
        steps, _ = self._steps(pa.array([text[:-1]]))
        return np.append(steps, np.int8(1 - int(steps.sum()))).astype(np.int8)

    def _steps(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        data, offs = string_buffers(texts)
        coded, first = self.base.parts(texts)
        flat, ends = self.part_steps(coded.dictionary)
        which = coded.indices.to_numpy()
        lead = (data & 0xC0) != 0x80
        chars = np.concatenate([[0], np.cumsum(lead)])
        bounds = chars[offs]
        out = np.zeros(bounds[-1], np.int8)
        # code points that are not white space lie end to end in the parts
        inside = ~SEPARATOR[data[lead]]
        out[inside] = flat[ragged(ends[:-1][which], np.diff(ends)[which])]
        return out, bounds


@dataclass(frozen=True)
class PrefixTable:
    """counts[k]: tokens of the first k code points of one text, for every k."""

    counts: np.ndarray

    @classmethod
    def of(cls, steps: bytes | None) -> PrefixTable:
        """From a stored table."""
        return cls(np.concatenate([[0], np.cumsum(np.frombuffer(steps or b"", np.int8), dtype=np.int64)]))

    def tokens(self, chars: int) -> int:
        return int(self.counts[min(chars, len(self.counts) - 1)])

    def longest_within(self, budget: int) -> int:
        """The largest number of code points whose tokens fit into the budget."""
        return int(np.flatnonzero(self.counts <= budget)[-1])


def prefix_table(text: str | None, tables: PrefixTables) -> PrefixTable:
    """Exact counts at every prefix of one text."""
    return PrefixTable.of(tables.steps_of(pa.array([text or ""]))[0].tobytes())


_loaded: dict[str, PrefixTables] = {}


def prefix_tables(path: str) -> PrefixTables:
    if path not in _loaded:
        _loaded[path] = PrefixTables(path)
    return _loaded[path]


def _table_batches(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    tables = prefix_tables(path)
    for batch in batches:
        texts = batch.column(1)
        for a, b in text_blocks(texts):
            part = texts.slice(a, b - a)
            steps, ends = tables.steps_of(part)
            stored = pa.Array.from_buffers(pa.large_binary(), b - a, [None, pa.py_buffer(ends.astype(np.int64)), pa.py_buffer(steps)])
            size = pc.binary_length(part).fill_null(0).cast(pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), size, stored.cast(pa.binary())], names=["doc_id", "n_bytes", "steps"])


def stored_tables(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_bytes, steps (one signed byte a code point): the prefix table of every document. Narrow."""
    path = path or tokenizer_path(DEFAULT_TOKENIZER)
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        lambda it: _table_batches(it, path), "doc_id long, n_bytes long, steps binary"
    )


def _answer_batches(batches: Iterator[pa.RecordBatch], limit: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        total, fit = [], []
        for steps in batch.column(2).to_pylist():
            table = PrefixTable.of(steps)
            total.append(int(table.counts[-1]))
            fit.append(table.longest_within(limit))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array(total, pa.int64()), pa.array([n > limit for n in total], pa.bool_()), pa.array(fit, pa.int64())],
            names=["doc_id", "n_bytes", "n_tokens", "over_limit", "chars_within"],
        )


def answers(tables: DataFrame, limit: int = 2048) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit, chars_within (longest prefix of at most ``limit`` tokens), from stored tables alone."""
    return tables.select("doc_id", "n_bytes", "steps").mapInArrow(
        lambda it: _answer_batches(it, limit), "doc_id long, n_bytes long, n_tokens long, over_limit boolean, chars_within long"
    )


def count_tokens(docs: DataFrame, path: str | None = None, limit: int = 2048) -> DataFrame:
    """``answers`` from the tables of all documents, which are written first."""
    spark = docs.sparkSession
    tmp, out = Scratch(spark, "prefix-tables"), Scratch(spark, "token-counts")
    result = out.save(answers(tmp.save(stored_tables(docs, path), "tables"), limit), "result")
    tmp.drop()
    return result


def truncate_to_budget(docs: DataFrame, budget: int, path: str | None = None) -> DataFrame:
    """doc_id, text, n_chars: the longest prefix of each text whose tokens fit into ``budget``. Narrow."""
    path = path or tokenizer_path(DEFAULT_TOKENIZER)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables = prefix_tables(path)
        for batch in batches:
            for a, b in text_blocks(batch.column(1)):
                texts = batch.column(1).slice(a, b - a)
                steps, ends = tables.steps_of(texts)
                fit = [PrefixTable.of(steps[i:j].tobytes()).longest_within(budget) for i, j in zip(ends[:-1], ends[1:], strict=True)]
                short = [(t or "")[:k] for t, k in zip(texts.to_pylist(), fit, strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(a, b - a), pa.array(short, pa.string()), pa.array(fit, pa.int64())], names=["doc_id", "text", "n_chars"]
                )

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(cut, "doc_id long, text string, n_chars long")
