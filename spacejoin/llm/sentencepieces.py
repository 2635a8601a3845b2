"""SentencePiece encoding and decoding in vectorised merge rounds.

The model file (protobuf) is read directly: pieces, scores, kinds. Spaces become
the word mark and one is put in front of a text. No piece holds a word mark after
another character, nor a line feed, so a text splits in front of every run of
spaces and around every line feed without changing its encoding. Distinct chunks
of a block are merged together in rounds (see ``merge_rounds``); characters that
the vocabulary lacks become their bytes. Texts with a literal word mark are not
split.

Decoding lays the surfaces of the ids end to end, bytes of byte pieces included,
and drops the mark in front.

Defined results: null and empty texts have no ids and decode to the empty text.
Extra columns are ignored.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .merge_rounds import NO_RANK, MergeTable, merge_words
from .wordhash import ragged, string_buffers
from .wordtokens import text_blocks, tokenizer_path

DEFAULT_MODEL = "piece_bpe_32k.model"
MARK = "▁"
LONGEST_CHUNK = 200
_NORMAL, _UNKNOWN, _CONTROL, _USER, _UNUSED, _BYTE = 1, 2, 3, 4, 5, 6  # kinds of pieces in the file format


def _varint(data: bytes, at: int) -> tuple[int, int]:
    value = shift = 0
    while True:
        b = data[at]
        value |= (b & 127) << shift
        at, shift = at + 1, shift + 7
        if b < 128:
            return value, at


def _fields(data: bytes) -> Iterator[tuple[int, bytes | int]]:
    at = 0
    while at < len(data):
        tag, at = _varint(data, at)
        if tag & 7 == 0:
            value, at = _varint(data, at)
            yield tag >> 3, value
            continue
        size = {1: 8, 5: 4}.get(tag & 7)
        if size is None:
            size, at = _varint(data, at)
        yield tag >> 3, data[at : at + size]
        at += size


def read_model(path: str) -> list[tuple[str, float, int]]:
    """(piece, score, kind) by id."""
    with open(path, "rb") as file:
        data = file.read()
    out = []
    for number, value in _fields(data):
        if number == 1:
            piece, score, kind = "", 0.0, _NORMAL
            for n, v in _fields(value):
                if n == 1:
                    piece = v.decode()
                elif n == 2:
                    score = float(np.frombuffer(v, "<f4")[0])
                elif n == 3:
                    kind = v
            out.append((piece, score, kind))
    return out


class Pieces:
    """Encoder and decoder of one model."""

    def __init__(self, path: str):
        pieces = read_model(path)
        if any(kind in (_USER, _UNUSED) for _, _, kind in pieces):
            raise ValueError("user-defined or unused pieces")
        ids = {p: i for i, (p, _, kind) in enumerate(pieces) if kind == _NORMAL}
        if any(MARK in p.lstrip(MARK) or "\n" in p for p in ids):
            raise ValueError("pieces across words")
        self.size = len(pieces)
        self.char_id = np.full(0x110000, -1, np.int32)
        for p, i in ids.items():
            if len(p) == 1:
                self.char_id[ord(p)] = i
        self.byte_id = np.zeros(256, np.int32)
        surface: list[bytes] = []
        for i, (p, _, kind) in enumerate(pieces):
            if kind == _BYTE:
                self.byte_id[int(p[3:5], 16)] = i
                surface.append(bytes([int(p[3:5], 16)]))
            else:
                surface.append({_CONTROL: b"", _UNKNOWN: " ⁇ ".encode()}.get(kind, p.replace(MARK, " ").encode()))
        self.is_byte = np.array([kind == _BYTE for _, _, kind in pieces])
        self.surface, self.surface_at = _flat(surface)
        self.digits, self.digits_at = _flat([b"%d," % i for i in range(self.size)])
        order = {s: r for r, s in enumerate(sorted({pieces[i][1] for i in ids.values()}, reverse=True))}
        rows = []
        for p, i in ids.items():
            for k in range(1, len(p)):
                a, b = ids.get(p[:k]), ids.get(p[k:])
                if a is not None and b is not None:
                    rows.append((a, b, order[pieces[i][1]], i))
        table = np.array(rows, np.int32)
        self.table = MergeTable(table[:, 0], table[:, 1], table[:, 2], table[:, 3])

    # --- encoding

    def chunks(self, texts: pa.Array) -> tuple[pa.DictionaryArray, np.ndarray]:
        """Chunks of all texts, each text led by one space, dictionary-encoded, and the index of each text's first."""
        data, offs = string_buffers(texts)
        some = np.diff(offs) > 0
        lead = np.concatenate([[0], np.cumsum(some)])
        out = np.full(len(data) + int(lead[-1]), 32, np.uint8)
        shift = np.repeat(lead[1:], np.diff(offs))
        out[np.arange(len(data)) + shift] = data
        offs = offs + lead
        space, line = out == 32, out == 10
        edge = space.copy()
        edge[1:] &= ~space[:-1]
        edge |= line
        edge[1:] |= line[:-1]
        marked = np.flatnonzero((out[:-2] == 0xE2) & (out[1:-1] == 0x96) & (out[2:] == 0x81)) if len(out) > 2 else []
        for i in np.unique(np.searchsorted(offs, marked, side="right") - 1):
            edge[offs[i] : offs[i + 1]] = False
        edge[offs[:-1][some]] = True
        at = np.flatnonzero(edge)
        words = pa.Array.from_buffers(
            pa.binary(), len(at), [None, pa.py_buffer(np.append(at, len(out)).astype(np.int32)), pa.py_buffer(out)]
        )
        return words.dictionary_encode(), np.searchsorted(at, offs)

    def words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct chunks: (flat, offsets)."""
        data, offs = string_buffers(words)
        lead = (data & 0xC0) != 0x80
        begin = np.flatnonzero(lead)
        points = _code_points(data, begin)
        points[points == 32] = ord(MARK)
        bounds = np.searchsorted(begin, offs)
        symbols = self.char_id[points]
        # a character without a piece stays a symbol of its own, above all ids, that no pair holds
        symbols = np.where(symbols < 0, self.size + points, symbols).astype(np.int32)
        size = np.diff(bounds)
        short, long = np.flatnonzero(size <= LONGEST_CHUNK), np.flatnonzero(size > LONGEST_CHUNK)
        ids, cuts = merge_words(
            symbols[ragged(bounds[:-1][short], size[short])], np.concatenate([[0], np.cumsum(size[short])]), self.table
        )
        lengths = np.zeros(len(size), np.int64)
        lengths[short] = np.diff(cuts)
        slow = [merge_long(symbols[bounds[i] : bounds[i + 1]], self.table) for i in long]
        lengths[long] = [len(x) for x in slow]
        ends = np.concatenate([[0], np.cumsum(lengths)])
        flat = np.zeros(ends[-1], np.int32)
        flat[ragged(ends[:-1][short], lengths[short])] = ids
        for i, x in zip(long, slow, strict=True):
            flat[ends[i] : ends[i + 1]] = x
        strange = flat >= self.size
        if not strange.any():
            return flat, ends
        spread = np.ones(len(flat), np.int64)
        raw = [chr(c).encode() for c in (flat[strange] - self.size).tolist()]
        spread[strange] = [len(x) for x in raw]
        place = np.concatenate([[0], np.cumsum(spread)])
        out = np.repeat(flat, spread)
        out[ragged(place[:-1][strange], spread[strange])] = self.byte_id[np.frombuffer(b"".join(raw), np.uint8)]
        return out, place[ends]

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(flat ids, offsets) of a string array."""
        coded, first = self.chunks(texts)
        ids, ends = self.words(coded.dictionary)
        which = coded.indices.to_numpy()
        lengths = np.diff(ends)[which]
        return ids[ragged(ends[:-1][which], lengths)], np.concatenate([[0], np.cumsum(lengths)])[first]

    # --- decoding

    def spelled(self, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Surfaces of runs of ids as bytes: (flat, offsets)."""
        return _take(self.surface, self.surface_at, ids, bounds)

    def written(self, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Decimal ids, each with a comma behind it: (flat bytes, offsets)."""
        return _take(self.digits, self.digits_at, ids, bounds)

    def decode(self, ids: np.ndarray, bounds: np.ndarray) -> list[str]:
        """Texts of runs of ids, the space in front dropped."""
        flat, cuts = self.spelled(ids, bounds)
        raw = flat.tobytes()
        out = [raw[a:b] for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
        lead = [b > a and not self.is_byte[ids[a]] for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
        return [(x[1:] if f and x[:1] == b" " else x).decode(errors="replace") for x, f in zip(out, lead, strict=True)]


def merge_long(symbols: np.ndarray, table: MergeTable) -> list[int]:
    """The same merges for one long chunk, by a heap over a linked list."""
    sym = symbols.tolist()
    n = len(sym)
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    rank, into = table.find(symbols[:-1], symbols[1:])
    heap = [(int(r), i, int(m), sym[i], sym[i + 1]) for i, (r, m) in enumerate(zip(rank, into, strict=True)) if r != NO_RANK]
    heapq.heapify(heap)
    gone = [False] * n

    def push(i: int) -> None:
        j = after[i]
        if j < n:
            r, m = table.find(np.array([sym[i]], np.int32), np.array([sym[j]], np.int32))
            if r[0] != NO_RANK:
                heapq.heappush(heap, (int(r[0]), i, int(m[0]), sym[i], sym[j]))

    while heap:
        _, i, m, a, b = heapq.heappop(heap)
        j = after[i] if not gone[i] else n
        if j >= n or sym[i] != a or sym[j] != b:
            continue
        sym[i], gone[j] = m, True
        after[i] = after[j]
        if after[i] < n:
            before[after[i]] = i
        if before[i] >= 0:
            push(before[i])
        push(i)
    return [s for s, g in zip(sym, gone, strict=True) if not g]


def _flat(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(b"".join(parts), np.uint8), np.concatenate([[0], np.cumsum([len(x) for x in parts])])


def _take(flat: np.ndarray, at: np.ndarray, ids: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    lengths = np.diff(at)[ids]
    return flat[ragged(at[:-1][ids], lengths)], np.concatenate([[0], np.cumsum(lengths)])[bounds]


def _code_points(data: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """Code points of valid UTF-8 whose characters begin at ``begin``."""
    size = np.diff(np.append(begin, len(data)))
    padded = np.concatenate([data, np.zeros(3, np.uint8)]).astype(np.int32)
    lead = padded[begin]
    value = np.where(size == 1, lead, np.where(size == 2, lead & 31, np.where(size == 3, lead & 15, lead & 7)))
    for k in range(1, 4):
        value = np.where(size > k, (value << 6) | (padded[begin + k] & 63), value)
    return value


_loaded: dict[str, Pieces] = {}


def pieces(path: str) -> Pieces:
    if path not in _loaded:
        _loaded[path] = Pieces(path)
    return _loaded[path]


def _binary(flat: np.ndarray, ends: np.ndarray) -> pa.Array:
    return pa.Array.from_buffers(pa.large_binary(), len(ends) - 1, [None, pa.py_buffer(ends.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(flat))])


def _round_trip_batches(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    model = pieces(path)
    for batch in batches:
        for a, b in text_blocks(batch.column(1)):
            coded, first = model.chunks(batch.column(1).slice(a, b - a))
            ids, ends = model.words(coded.dictionary)
            counts = np.concatenate([[0], np.cumsum(np.diff(ends)[coded.indices.to_numpy()])])[first]
            digests = []
            for flat, cuts in (model.written(ids, ends), model.spelled(ids, ends)):
                data, offs = string_buffers(_binary(flat, cuts).take(coded.indices))
                digests.append((memoryview(data.tobytes()), offs[first].tolist()))
            (csv, at), (text, to) = digests
            # the last comma and the first space stay out
            shas = [hashlib.sha256(csv[i : max(i, j - 1)]).hexdigest() for i, j in zip(at[:-1], at[1:], strict=True)]
            back = [hashlib.sha256(text[min(j, i + 1) : j]).hexdigest() for i, j in zip(to[:-1], to[1:], strict=True)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(a, b - a), pa.array(np.diff(counts)), pa.array(shas), pa.array(back)],
                names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )


def round_trip(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: one row per document. Narrow."""
    path = path or tokenizer_path(DEFAULT_MODEL)
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        lambda it: _round_trip_batches(it, path), "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    )


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, ids array<int>."""
    path = path or tokenizer_path(DEFAULT_MODEL)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_blocks(batch.column(1)):
                ids, bounds = pieces(path).encode(batch.column(1).slice(a, b - a))
                lists = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids.astype(np.int32)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), lists], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text from doc_id, ids."""
    path = path or tokenizer_path(DEFAULT_MODEL)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            flat = lists.flatten().to_numpy(zero_copy_only=False)
            bounds = np.concatenate([[0], np.cumsum(lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(pieces(path).decode(flat, bounds), pa.string())], names=["doc_id", "text"])

    return encoded.select(F.col("doc_id").cast("long"), F.col("ids").cast("array<int>")).mapInArrow(run, "doc_id long, text string")
