"""Secrets: fixed patterns, and probabilistic automata inferred from labelled credentials.

Training builds a prefix tree of the labelled strings (over character classes)
and merges states, in breadth-first order, whose outgoing frequencies agree
within a Hoeffding bound, folding their subtrees together. The result is a
small automaton that gives every string a probability. One is inferred from
credentials and one from ordinary long tokens; a candidate is a secret when its
mean log-likelihood ratio per character passes a threshold.

Credentials are labelled by the base patterns (values they find in the table, at
most ``SecretSpec.labelled`` distinct ones, those of the smallest hash) and by the
public formats of ``CREDENTIAL_FORMATS``, with an automaton for either. All are
inferred once, on the driver, and sent to the workers.

A candidate is a maximal run of ``SecretSpec.shortest`` or more letters, digits and
``+/_=-``. Every candidate of every text is scored, whatever its characters, also
where a base pattern has found it. The base spans always count; learned ones
come beside them.

Defined results: null or empty texts have no span. Texts of any length are
scanned whole. Rows are judged one by one against the same automata, so
repeated and null ids change nothing; an empty table gives no rows (its automata
come from the public formats alone). Extra columns are ignored by ``scan`` and kept
by ``redact``.
"""

from __future__ import annotations

import hashlib
import math
import random
import re
from collections import deque
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .wordhash import give_back
from .wordtokens import text_blocks

KINDS = ("assign", "access", "hex", "learned")
_ASSIGN = re.compile(
    r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
)
_ACCESS = re.compile(r"AKIA[A-Z0-9]+")
_HEX = re.compile(r"[0-9a-f]{24,}")
_RUN = r"[A-Za-z0-9+/_=-]"

# linear-time screens in Arrow: a text without a hit in any of them has no base span
_SCREENS = (
    r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]{6}""",
    r"AKIA[A-Z0-9]{16}|[0-9a-f]{24}",
)


# --- inference ---------------------------------------------------------------


def _symbol(c: str) -> str:
    if "a" <= c <= "f":
        return "h"
    if "g" <= c <= "z":
        return "l"
    if "A" <= c <= "Z":
        return "U"
    return "9" if c.isdigit() else c


def symbols(text: str) -> list[str]:
    return [_symbol(c) for c in text]


class Automaton:
    """States with counted transitions; ``log_probability`` smooths what was never seen."""

    ALPHABET = 12

    def __init__(self, moves: list[dict[str, tuple[int, int]]], ends: list[int]):
        self.moves, self.ends = moves, ends
        self.totals = [e + sum(n for _, n in m.values()) for m, e in zip(moves, ends, strict=True)]
        self._logs: list[dict[str, tuple[int, float]]] | None = None

    def _cost(self, state: int | None, n: int) -> float:
        return math.log((n + 0.05) / ((self.totals[state] if state is not None else 0) + 0.05 * self.ALPHABET))

    def log_probability(self, text: str) -> float:
        if self._logs is None:
            self._logs = [{s: (to, self._cost(k, n)) for s, (to, n) in m.items()} for k, m in enumerate(self.moves)]
        state, score = 0, 0.0
        for at, s in enumerate(map(_symbol, text)):
            step = self._logs[state].get(s)
            if step is None:  # from here on nothing was seen
                return score + self._cost(state, 0) + (len(text) - at) * self._cost(None, 0)
            state, score = step[0], score + step[1]
        return score + self._cost(state, self.ends[state])


def infer(samples: list[str], alpha: float | None = 0.05) -> Automaton:
    """Merge the compatible states of the samples' prefix tree (None: leave it a tree)."""
    children: list[dict[str, int]] = [{}]
    passes, ends = [0], [0]
    for text in samples:
        node = 0
        passes[0] += 1
        for s in symbols(text):
            if s not in children[node]:
                children[node][s] = len(children)
                children.append({})
                passes.append(0)
                ends.append(0)
            node = children[node][s]
            passes[node] += 1
        ends[node] += 1
    arrive = [dict.fromkeys(c, 0) for c in children]
    for node, down in enumerate(children):
        for s, to in down.items():
            arrive[node][s] = passes[to]

    bound = math.sqrt(0.5 * math.log(2 / alpha)) if alpha is not None else 0.0

    def differ(x: int, n: int, y: int, m: int) -> bool:
        return abs(x / n - y / m) > bound * (1 / math.sqrt(n) + 1 / math.sqrt(m))

    def compatible(a: int, b: int) -> bool:
        if alpha is None:
            return False
        todo = deque([(a, b)])
        while todo:
            a, b = todo.popleft()
            n, m = passes[a], passes[b]
            if not n or not m:
                continue
            if differ(ends[a], n, ends[b], m):
                return False
            for s in children[a].keys() | children[b].keys():
                if differ(arrive[a].get(s, 0), n, arrive[b].get(s, 0), m):
                    return False
                if s in children[a] and s in children[b]:
                    todo.append((children[a][s], children[b][s]))
        return True

    def fold(into: int, gone: int) -> None:
        todo = deque([(into, gone)])
        while todo:
            into, gone = todo.popleft()
            passes[into] += passes[gone]
            ends[into] += ends[gone]
            for s, to in children[gone].items():
                arrive[into][s] = arrive[into].get(s, 0) + arrive[gone][s]
                if s in children[into]:
                    todo.append((children[into][s], to))
                else:
                    children[into][s] = to

    red, blue = [0], deque(children[0].items())
    origin = {to: (0, s) for s, to in children[0].items()}
    while blue:
        _, state = blue.popleft()
        parent, s = origin[state]
        if children[parent].get(s) != state:
            continue
        for old in red:
            if compatible(old, state):
                children[parent][s] = old
                fold(old, state)
                break
        else:
            red.append(state)
        blue = deque()
        seen = set(red)
        for r in red:
            for s, to in children[r].items():
                if to not in seen:
                    seen.add(to)
                    origin[to] = (r, s)
                    blue.append((s, to))
    number = {r: i for i, r in enumerate(red)}
    moves = [{s: (number[to], arrive[r][s]) for s, to in children[r].items()} for r in red]
    return Automaton(moves, [ends[r] for r in red])


# --- labelled strings ----------------------------------------------------------

_LOWER, _UPPER, _DIGIT = "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789"
_ALNUM = _LOWER + _UPPER + _DIGIT
# public formats of credentials: prefix, alphabet, length behind the prefix
CREDENTIAL_FORMATS = (
    ("ghp_", _ALNUM, 36),
    ("xoxb-", _DIGIT + _ALNUM, 24),
    ("AIza", _ALNUM + "_-", 35),
    ("sk_live_", _ALNUM, 24),
    ("", _ALNUM + "+/", 40),
    ("eyJ", _ALNUM, 60),
    ("", _ALNUM, 32),
)


def credential_strings(per_format: int = 60, seed: int = 11) -> list[str]:
    """Strings of the public formats, drawn from a fixed seed."""
    rng = random.Random(seed)
    return [p + "".join(rng.choice(a) for _ in range(n)) for p, a, n in CREDENTIAL_FORMATS for _ in range(per_format)]


def plain_strings(rounds: int = 120, seed: int = 12) -> list[str]:
    """Ordinary long tokens, drawn by rule from a fixed seed: words alone and joined, in each case of letters, numbers, dates, paths."""
    rng = random.Random(seed)
    draw = lambda letters, n: "".join(rng.choice(letters) for _ in range(n))
    plain = []
    for _ in range(rounds):
        words = [draw(_LOWER, rng.randint(3, 9)) for _ in range(rng.randint(2, 5))]
        compound = draw(_LOWER, rng.randint(16, 30))
        plain += [
            "-".join(words) + "-" + draw(_DIGIT, rng.randint(1, 4)),
            "-".join(words),
            "_".join(words) + draw(_DIGIT, 2),
            "_".join(words).upper(),
            "/".join(words) + "/" + draw(_DIGIT, rng.randint(1, 6)),
            words[0].capitalize() + words[1].capitalize() + draw(_LOWER, 8) + draw(_DIGIT, rng.randint(1, 3)),
            "".join(w.capitalize() for w in words) + draw(_LOWER, 6),
            draw(_DIGIT, rng.randint(16, 24)),
            "-".join(draw(_DIGIT, 4) for _ in range(4)),
            f"20{draw(_DIGIT, 2)}-{draw(_DIGIT, 2)}-{draw(_DIGIT, 2)}-{draw(_DIGIT, 6)}",
            f"20{draw(_DIGIT, 2)}-{draw(_DIGIT, 2)}-{draw(_DIGIT, 2)}T{draw(_DIGIT, 6)}",
            compound,
            compound.capitalize(),
            draw(_LOWER, rng.randint(16, 30)).upper(),
            draw(_LOWER, rng.randint(16, 30)) + draw(_DIGIT, 1),
            rng.choice("=-_") * rng.randint(16, 60),
        ]
    return plain


@dataclass(frozen=True)
class SecretSpec:
    threshold: float = 0.5
    shortest: int = 16
    labelled: int = 2000


@dataclass
class Judge:
    """The automata of a scan. ``ratio`` is the mean log-likelihood ratio per character, positive for a credential.

    There is an automaton of the public formats and one of the table's labelled
    values; the likelier of the two counts, so many values of one kind don't hide
    the other formats.
    """

    secret: list[Automaton]
    plain: Automaton
    spec: SecretSpec

    def __post_init__(self) -> None:
        self._known: dict[str, float] = {}
        self._run = re.compile(f"{_RUN}{{{self.spec.shortest},}}")

    def __getstate__(self) -> dict:
        return {"secret": self.secret, "plain": self.plain, "spec": self.spec}

    def __setstate__(self, state: dict) -> None:
        self.__init__(**state)

    def ratio(self, text: str) -> float:
        found = self._known.get(text)
        if found is None:
            found = (max(x.log_probability(text) for x in self.secret) - self.plain.log_probability(text)) / (len(text) + 1)
            if len(self._known) >= 100_000:
                self._known.clear()
            self._known[text] = found
        return found

    def learned(self, text: str) -> tuple[int, list[tuple[int, int, int]]]:
        """(candidates scored, spans of those that are secrets)."""
        runs = list(self._run.finditer(text))
        return len(runs), [(m.start(), 3, m.end()) for m in runs if self.ratio(m.group()) >= self.spec.threshold]


def judge(labelled: list[str], spec: SecretSpec = SecretSpec()) -> Judge:
    """Automata from labelled credentials, those of the public formats, and ordinary tokens."""
    secret = [infer(credential_strings()), *([infer(sorted(labelled))] if labelled else [])]
    return Judge(secret, infer(plain_strings()), spec)


# --- texts ---------------------------------------------------------------------


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind index, end) of the base patterns in code points."""
    spans = [(m.start(), 0, m.end()) for m in _ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 6]
    spans += [(m.start(), 1, m.end()) for m in _ACCESS.finditer(text) if m.end() - m.start() >= 20]
    return sorted(spans + [(m.start(), 2, m.end()) for m in _HEX.finditer(text)])


def find_spans(text: str, judge: Judge) -> list[tuple[int, int, int]]:
    """(start, kind index, end) in code points, sorted."""
    return sorted(base_spans(text) + judge.learned(text)[1])


def _with_base(texts: pa.Array) -> pa.Array:
    return pc.or_(pc.match_substring_regex(texts, _SCREENS[0]), pc.match_substring_regex(texts, _SCREENS[1]))


def suspicious(texts: pa.Array, shortest: int) -> list[int]:
    """Indices of the texts that can hold a span at all."""
    texts = texts.fill_null("")
    hit = pc.or_(_with_base(texts), pc.match_substring_regex(texts, f"{_RUN}{{{shortest}}}"))
    return pc.indices_nonzero(hit).to_pylist()


def _label_batches(batches: Iterator[pa.RecordBatch], spec: SecretSpec) -> Iterator[pa.RecordBatch]:
    """Texts in, values of base patterns out: the candidates that lie inside a base span."""
    run = re.compile(f"{_RUN}{{{spec.shortest},}}")
    for batch in batches:
        texts = batch.column(0).fill_null("")
        found = set()
        for i in pc.indices_nonzero(_with_base(texts)).to_pylist():
            text = texts[i].as_py()
            for a, _, b in base_spans(text):
                found.update(m.group().strip("=") for m in run.finditer(text, a, b))
        yield pa.RecordBatch.from_arrays([pa.array(sorted(x for x in found if len(x) >= spec.shortest), pa.string())], names=["value"])
        give_back()


def trained(docs: DataFrame, spec: SecretSpec = SecretSpec()) -> Judge:
    """The judge of a table: labels are values of its base patterns, at most ``spec.labelled`` distinct ones, by the order of a hash."""
    values = docs.select("text").mapInArrow(lambda it: _label_batches(it, spec), "value string").distinct()
    some = values.orderBy(F.xxhash64("value"), "value").limit(spec.labelled).collect()
    return judge([r["value"] for r in some], spec)


def joined(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def _scan_batches(batches: Iterator[pa.RecordBatch], judge: Judge) -> Iterator[pa.RecordBatch]:
    nothing = hashlib.sha256(b"").hexdigest()
    for batch in batches:
        n = batch.num_rows
        counts = [[0] * n for _ in range(5)]
        digest, text_spans = [nothing] * n, [""] * n
        for i in suspicious(batch.column(1), judge.spec.shortest):
            text = batch.column(1)[i].as_py()
            base = base_spans(text)
            counts[4][i], learned = judge.learned(text)
            spans = sorted(base + learned)
            for _, k, _ in spans:
                counts[k][i] += 1
            digest[i] = hashlib.sha256(joined(base).encode()).hexdigest()
            text_spans[i] = joined(spans)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), *(pa.array(c, pa.int64()) for c in counts), pa.array(digest, pa.string()), pa.array(text_spans, pa.string())],
            names=["doc_id", "n_assign", "n_access", "n_hex", "n_learned", "n_scored", "base_sha256", "spans"],
        )
        give_back()


def scan(docs: DataFrame, spec: SecretSpec = SecretSpec()) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, n_learned, n_scored, base_sha256, spans: one row per document. Two narrow passes."""
    judge = trained(docs, spec)
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(
        lambda it: _scan_batches(it, judge),
        "doc_id long, n_assign long, n_access long, n_hex long, n_learned long, n_scored long, base_sha256 string, spans string",
    )


def redacted(text: str, judge: Judge, mark: str = "[SECRET]") -> str:
    """The text with every span, overlapping ones as one, replaced by ``mark``."""
    out, at = [], 0
    merged: list[list[int]] = []
    for a, _, b in find_spans(text, judge):
        if merged and a < merged[-1][1]:
            merged[-1][1] = max(merged[-1][1], b)
        else:
            merged.append([a, b])
    for a, b in merged:
        out += [text[at:a], mark]
        at = b
    return "".join([*out, text[at:]])


def redact(docs: DataFrame, spec: SecretSpec = SecretSpec()) -> DataFrame:
    """The documents with secrets replaced in ``text`` (``n_chars`` follows where there is one)."""
    at, judge = docs.columns.index("text"), trained(docs, spec)

    def apply(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, b in text_blocks(batch.column(at)):
                part = batch.slice(a, b - a)
                texts = part.column(at)
                hits = suspicious(texts, spec.shortest)
                if hits:
                    new = texts.to_pylist()
                    for i in hits:
                        new[i] = redacted(new[i], judge)
                    texts = pa.array(new, texts.type)
                yield pa.RecordBatch.from_arrays([*part.columns[:at], texts, *part.columns[at + 1 :]], schema=part.schema)

    done = docs.mapInArrow(apply, docs.schema)
    if "n_chars" in docs.columns:
        kind = docs.schema["n_chars"].dataType
        done = done.withColumn("n_chars", F.coalesce(F.length("text").cast(kind), F.col("n_chars")))
    return done
