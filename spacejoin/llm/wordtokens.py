"""Token ids of whole texts for the word-splitting tokenizer, by its distinct words.

The tokenizer of ``word_bpe_49k.json`` composes, lower-cases and drops white
space, then merges inside each letter run, digit or run of other signs. So the
ids of a text are those of its parts laid end to end, where a part may end at
white space, or between an ASCII letter or digit and an ASCII sign other than
the apostrophe. A block of texts is cut into such parts and dictionary-encoded in
Arrow. Distinct parts made of Latin-1 letters merge in numpy rounds; other parts
go to the library, and so do texts that hold ``<|`` and may thus contain a
special string.
"""

from __future__ import annotations

import json
import os
import re

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .merge_rounds import MergeTable, merge_words
from .wordhash import SEPARATOR, give_back, ragged, string_buffers

DEFAULT_TOKENIZER = "word_bpe_49k.json"
LONGEST_WORD = 200

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32
_ALNUM = np.zeros(256, bool)
_ALNUM[[*range(48, 58), *range(65, 91), *range(97, 123)]] = True
_SIGN = np.zeros(256, bool)
_SIGN[33:127] = True
_SIGN &= ~_ALNUM
_SIGN[ord("'")] = False
# bytes of words made of a-z and the Latin-1 small letters (lead 0xC3), the division sign left out
_PLAIN = np.zeros(256, bool)
_PLAIN[[*range(97, 123), 0xC3, *range(0x9F, 0xC0)]] = True
_PLAIN[0xB7] = False


def tokenizer_path(name: str) -> str:
    from spacejoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: itself where printable, else from 256 on."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


class WordIds:
    """Ids of texts under one tokenizer file."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as file:
            whole = json.load(file)
        model = whole["model"]
        self.specials = "(" + "|".join(re.escape(t["content"]) for t in whole["added_tokens"]) + ")"
        vocab, end = model["vocab"], model["end_of_word_suffix"]
        self.end = end
        letters = byte_letters()
        self._bytes = {c: b for b, c in enumerate(letters)}
        self.inner_id = np.array([vocab[c] for c in letters], np.int32)
        self.final_id = np.array([vocab[c + end] for c in letters], np.int32)
        pairs = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        left = np.array([vocab[a] for a, _ in pairs], np.int32)
        right = np.array([vocab[b] for _, b in pairs], np.int32)
        merged = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.merges = (left, right, merged)
        self.table = MergeTable(left, right, np.arange(len(pairs), dtype=np.int32), merged)
        del whole, model, vocab, pairs
        give_back()

    def split(self, normalised: str) -> list[tuple[bytes, tuple[int, int]]]:
        """Words of a normalised text, with their code points: (bytes, (start, end))."""
        return [(bytes(self._bytes[c] for c in word), at) for word, at in self.library.pre_tokenizer.pre_tokenize_str(normalised)]

    def library_ids(self, texts: list[str]) -> list[list[int]]:
        out = []
        for at in range(0, len(texts), 10_000):
            out += [x.ids for x in self.library.encode_batch_fast(texts[at : at + 10_000], add_special_tokens=False)]
        return out

    def parts(self, texts: pa.Array) -> tuple[pa.DictionaryArray, np.ndarray]:
        """Parts of all texts, dictionary-encoded, and the index of each text's first part."""
        data, offs = string_buffers(texts)
        low = _LOWER[data]
        if len(low) > 1:  # capital Latin-1 letters: lead 0xC3, then 0x80-0x9E but for the multiplication sign
            tail = low[1:]
            tail[(low[:-1] == 0xC3) & (tail <= 0x9E) & (tail >= 0x80) & (tail != 0x97)] += 32
        inside = ~SEPARATOR[low]
        alnum, sign = _ALNUM[low], _SIGN[low]
        edge = inside.copy()
        edge[1:] &= ~inside[:-1] | (alnum[1:] & sign[:-1]) | (sign[1:] & alnum[:-1])
        heads = offs[:-1][np.diff(offs) > 0]
        edge[heads] = inside[heads]
        # white space goes out of the buffer, so that parts lie end to end
        packed = low[inside]
        at = np.flatnonzero(edge)
        edges = np.append((np.cumsum(inside, dtype=np.int32) - 1)[at], np.int32(len(packed)))
        first = np.searchsorted(at, offs)
        words = pa.Array.from_buffers(pa.binary(), len(edges) - 1, [None, pa.py_buffer(edges), pa.py_buffer(packed)])
        return words.dictionary_encode(), first

    def words(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of distinct parts: (flat ids, offsets)."""
        data, offs = string_buffers(words)
        size = np.diff(offs)
        count = lambda mask: np.diff(np.concatenate([[0], np.cumsum(mask)])[offs])
        plain = (count(_PLAIN[data]) == size) & (size <= LONGEST_WORD)
        some = np.flatnonzero(plain)
        bounds = np.concatenate([[0], np.cumsum(size[some])])
        raw = data[ragged(offs[:-1][some], size[some])]
        symbols = self.inner_id[raw]
        symbols[bounds[1:] - 1] = self.final_id[raw[bounds[1:] - 1]]
        ids, cuts = merge_words(symbols, bounds, self.table)
        lengths = np.zeros(len(size), np.int64)
        lengths[some] = np.diff(cuts)
        rest = np.flatnonzero(~plain)
        slow = self.library_ids([words[int(i)].as_py().decode() for i in rest])
        lengths[rest] = [len(x) for x in slow]
        ends = np.concatenate([[0], np.cumsum(lengths)])
        flat = np.zeros(ends[-1], np.int32)
        flat[ragged(ends[:-1][some], lengths[some])] = ids
        if len(rest):
            flat[ragged(ends[:-1][rest], lengths[rest])] = np.concatenate([np.array(x, np.int32) for x in slow])
        return flat, ends

    def texts(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(flat ids, offsets) of a string array; null is the empty text."""
        texts = texts.fill_null("")
        special = pc.match_substring(texts, "<|")
        whole = np.flatnonzero(special.to_numpy(zero_copy_only=False)) if pc.any(special).as_py() else []
        plain = pc.if_else(special, "", texts) if len(whole) else texts
        coded, first = self.parts(plain)
        table, ends = self.words(coded.dictionary)
        which = coded.indices.to_numpy()
        lengths = np.diff(ends)[which]
        ids = table[ragged(ends[:-1][which], lengths)]
        bounds = np.concatenate([[0], np.cumsum(lengths)])[first]
        if len(whole) == 0:
            return ids, bounds
        parts = [ids[a:b] for a, b in zip(bounds[:-1], bounds[1:], strict=True)]
        for i, x in zip(whole, self.library_ids([texts[int(i)].as_py() for i in whole]), strict=True):
            parts[i] = np.array(x, np.int32)
        return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(x) for x in parts])])


_loaded: dict[str, WordIds] = {}


def word_ids(path: str) -> WordIds:
    """One table per worker process and tokenizer file."""
    if path not in _loaded:
        _loaded[path] = WordIds(path)
    return _loaded[path]


def text_blocks(texts: pa.Array, size: int = 1 << 21):
    """(first, last) of runs of whole texts of about ``size`` bytes."""
    lengths = pc.binary_length(texts).fill_null(0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(lengths, dtype=np.int64)
    first, n = 0, len(texts)
    while first < n:
        base = ends[first - 1] if first else 0
        last = max(first + 1, int(np.searchsorted(ends, base + size, side="right")))
        yield first, min(last, n)
        first = last
    give_back()
