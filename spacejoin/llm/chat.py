"""Chat formatting by prefix-target expansion.

A turn is formatted once, as a segment: a header with the role, the text with
control strings escaped, an end mark. Every assistant turn is a training example
of its own: all segments before it are its context, only its reply is trainable.

``expand`` gives the examples over the conversation's formatted stream (a context is
a length of it, a target a span), which is linear in the input. ``write_out`` writes
them as full strings, context and target; their size grows with the square of a
conversation, so the contexts of those above ``longest`` written characters are written
in pieces: the part in the example's own piece by ``write_out``, the whole pieces before
it by ``write_before``. ``read_examples`` reads turns and trained text from all of them.

Rows are ordered by a range partitioning on conversation and turn, so a
conversation with any share of all rows fills many tasks; running lengths inside a
task and a prefix sum over tasks (one row a task) give every turn its place.

Template: ``### role:`` and a line feed, the text, ``</turn>`` and a line feed.
Escaping puts a backslash in front of a backslash, ``###`` and ``</turn>`` (in
roles also in front of a colon with a line feed), and is undone exactly.

Defined results: a null text or role is empty. Rows are ordered by turn, then
role, then text; a null turn comes first; repeated rows are turns of their own.
A null conv_id is one conversation. Without an assistant turn there is no
example, and the loss part is empty. An empty table gives no rows. Extra columns
are ignored.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .scratch import Scratch

OPEN, CLOSE, COLON = "### ", "</turn>\n", ":\n"
_TEXT_CONTROL = r"(\\|###|</turn>)"
_ROLE_CONTROL = r"(\\|###|</turn>|:\n)"
_SEGMENT = re.compile(r"### ((?:\\(?:\\|###|</turn>|:\n)|(?!:\n|###|</turn>)[^\\])*):\n((?:\\(?:\\|###|</turn>)|(?!###|</turn>)[^\\])*)</turn>\n", re.S)
_UNESCAPE = re.compile(r"\\(\\|###|</turn>|:\n)", re.S)

TRAINED_ROLE = "assistant"
PIECE = 1 << 14  # characters of a stream in which the turns of a piece begin, and of a part of its text


def escaped(column: Column, control: str = _TEXT_CONTROL) -> Column:
    return F.regexp_replace(column, control, r"\\$1")


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1", text)


def format_turns(turns: DataFrame) -> DataFrame:
    """conv_id, turn, role, text, segment, lead (length of the header), reply (length of the escaped text), trained.

    Built-in functions only, no exchange.
    """
    role, text = F.coalesce(F.col("role"), F.lit("")), F.coalesce(F.col("text"), F.lit(""))
    header = F.concat(F.lit(OPEN), escaped(role, _ROLE_CONTROL), F.lit(COLON))
    return turns.select(
        "conv_id",
        "turn",
        role.alias("role"),
        text.alias("text"),
        F.concat(header, escaped(text), F.lit(CLOSE)).alias("segment"),
        F.length(header).cast("long").alias("lead"),
        F.length(escaped(text)).cast("long").alias("reply"),
        (role == TRAINED_ROLE).alias("trained"),
    )


_EXPANDED = "conv_id long, nth long, segment string, context_chars long, trained boolean, loss_from long, loss_to long"
_PLACED = _EXPANDED + ", part int"


def _place_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Turns in order in, their places counted from the conversation's first turn in this task out."""
    part = TaskContext.get().partitionId()
    current, nth, at, first = None, 0, 0, True
    for batch in batches:
        out: list[list] = [[], [], [], [], [], [], []]
        for conv, segment, lead, reply, trained in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if first or conv != current:
                current, nth, at, first = conv, 0, 0, False
            span = (at + lead, at + lead + reply) if trained else (None, None)
            for column, value in zip(out, (conv, nth, segment, at, trained, *span), strict=True):
                column.append(value)
            nth, at = nth + 1, at + len(segment)
        types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()]
        columns = [pa.array(c, t) for c, t in zip(out, types, strict=True)]
        yield pa.RecordBatch.from_arrays(
            [*columns, pa.array([part] * len(out[0]), pa.int32())],
            names=["conv_id", "nth", "segment", "context_chars", "trained", "loss_from", "loss_to", "part"],
        )


def expand(turns: DataFrame, tmp: Scratch) -> DataFrame:
    """The expansion over a shared stream: one row per turn, and each trained row is an example.

    ``context_chars`` is the length of its context (the stream up to it),
    [``loss_from``, ``loss_to``) the trainable span in the stream. Written below ``tmp``.
    """
    order = ["conv_id", "turn", "role"]
    rows = format_turns(turns).withColumn("conv_id", F.col("conv_id").cast("long"))
    rows = rows.repartitionByRange(*order, F.substring("text", 1, 64)).sortWithinPartitions(*order, "text")
    rows = rows.select("conv_id", "segment", "lead", "reply", "trained").mapInArrow(_place_batches, _PLACED)
    rows = tmp.save(rows, "placed")
    # a task's first conversation may have begun in an earlier one: at most one carry a task
    held = rows.groupBy("conv_id", "part").agg(F.count(F.lit(1)).alias("n"), F.sum(F.length("segment")).alias("chars"))
    earlier = Window.partitionBy("conv_id").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    carry = held.select(
        F.col("conv_id").alias("of"), "part", F.sum("n").over(earlier).alias("more"), F.sum("chars").over(earlier).alias("shift")
    ).filter("more IS NOT NULL")
    placed = rows.join(F.broadcast(carry), (rows["part"] == carry["part"]) & rows["conv_id"].eqNullSafe(carry["of"]), "left")
    shift = F.coalesce("shift", F.lit(0))
    return placed.select(
        "conv_id",
        (F.col("nth") + F.coalesce("more", F.lit(0))).alias("nth"),
        "segment",
        *((F.col(c) + shift).alias(c) if c != "trained" else F.col(c) for c in ("context_chars", "trained", "loss_from", "loss_to")),
    )


def in_pieces(expanded: DataFrame, longest: int = 1 << 20, piece: int = PIECE) -> DataFrame:
    """``expanded`` with ``long``, does the conversation have more than ``longest`` characters when written out, and ``piece``.

    The turns of a long conversation that begin in the same ``piece`` characters of its
    stream are one piece; any other conversation is one. The long ones are few: each has
    thousands of characters, so their ids are a small share of the rows; they are joined
    without a bound on either side.
    """
    size = F.length("segment").cast("long")
    written = F.sum(F.when(F.col("trained"), F.col("context_chars")).otherwise(0) + size)
    long = expanded.groupBy("conv_id").agg(written.alias("written")).filter(F.col("written") > longest)
    long = long.select(F.col("conv_id").alias("long_id"), F.lit(True).alias("long"))
    rows = expanded.join(long, expanded["conv_id"].eqNullSafe(long["long_id"]), "left").drop("long_id")
    at = F.floor(F.col("context_chars") / piece)
    return rows.withColumn("long", F.coalesce("long", F.lit(False))).withColumn("piece", F.when(F.col("long"), at).otherwise(0))


def write_out(expanded: DataFrame, by: tuple[str, ...] = ("conv_id",)) -> DataFrame:
    """conv_id, example, context, target: the examples of ``expand`` as full strings, each piece for itself if ``by`` has it.

    A last row without target has as its context what no example holds: the whole
    stream of a conversation without a trained turn, else the turns behind the
    last. The size is that of all prefixes; see ``in_pieces``.
    """
    turns = F.array_sort(F.collect_list(F.struct("nth", "segment", "trained")))
    stream = expanded.groupBy(*by).agg(turns.alias("turns"))
    text = "concat_ws('', transform({}, t -> t.segment))"
    ends = "filter(sequence(0, size(turns) - 1), i -> turns[i].trained)"
    last = f"coalesce(try_element_at({ends}, -1) + 1, 0)"
    example = F.expr(
        f"concat(transform({ends}, i -> named_struct('example', turns[i].nth, "
        f"'context', {text.format('slice(turns, 1, i)')}, 'target', turns[i].segment)), "
        f"array(named_struct('example', cast(null as bigint), "
        f"'context', {text.format(f'slice(turns, {last} + 1, size(turns))')}, 'target', cast(null as string))))"
    )
    return stream.select(*by, F.explode(example).alias("e")).select(*by, "e.example", "e.context", "e.target")


def write_before(long: DataFrame, piece: int = PIECE) -> DataFrame:
    """conv_id, piece, part, example, context: for every example each whole piece before its own, from long rows of ``in_pieces``.

    A piece that ends in a long turn has parts of ``piece`` characters, so no row is large.
    The examples of a part stand together and in order: equal texts follow each other and
    take little room once compressed. A part's rows are written by one task.
    """
    spark = long.sparkSession
    examples = F.sort_array(F.collect_list(F.when(F.col("trained"), F.col("nth"))))
    turns = F.array_sort(F.collect_list(F.struct("nth", "segment")))
    text = long.groupBy("conv_id", "piece").agg(turns.alias("turns"))
    parts = F.regexp_extract_all(F.expr("concat_ws('', transform(turns, t -> t.segment))"), F.lit(f"(?s).{{1,{piece}}}"), F.lit(0))
    text = text.select("conv_id", "piece", F.posexplode(parts).alias("part", "context"))
    later = long.filter("trained").groupBy(F.col("conv_id").alias("of"), F.col("piece").alias("own")).agg(examples.alias("examples"))
    pairs = long.select("conv_id", "piece").distinct().join(later, F.col("conv_id").eqNullSafe(F.col("of")) & (F.col("piece") < F.col("own")))
    held = pairs.groupBy(F.col("conv_id").alias("of"), F.col("piece").alias("own")).agg(F.sort_array(F.flatten(F.collect_list("examples"))).alias("examples"))
    rows = text.join(held, text["conv_id"].eqNullSafe(held["of"]) & (text["piece"] == held["own"]))
    # by number: a few megabytes here are gigabytes once written
    rows = rows.repartition(8 * spark.sparkContext.defaultParallelism, "conv_id", "piece", "part")
    return rows.select("conv_id", "piece", F.col("part").cast("long"), F.explode("examples").alias("example"), "context")


def read_segment(segment: str) -> tuple[str, str]:
    """(role, text) of a formatted turn."""
    found = _SEGMENT.fullmatch(segment)
    if not found:
        raise ValueError("not a formatted turn")
    return unescape(found.group(1)), unescape(found.group(2))


class _Digest:
    def __init__(self) -> None:
        self.turns, self.loss = hashlib.sha256(), hashlib.sha256()
        self.n = self.loss_chars = self.chars = 0
        self.piece = self.part = None
        self.stream, self.at, self.width = "", 0, 0
        self.examples, self.held, self.last, self.totals = 0, 0, -1, set()

    def add(self, segment: str, reply: str | None) -> None:
        """A turn, and what of it is trained, still escaped."""
        role, text = read_segment(segment)
        self.turns.update(f"{role}\n{text}\n".encode())
        if reply is not None:
            reply = unescape(reply)
            self.loss.update(reply.encode())
            self.loss_chars += len(reply)
        self.n += 1
        self.chars += len(segment)

    def turn_to(self, piece: int | None, part: int | None = None) -> None:
        """Another piece, its text or a part of that, or the end: what is done has to be whole, and held by all examples behind it."""
        if (piece, part) == (self.piece, self.part):
            return
        self.at += self.width
        if self.part is not None or (piece != self.piece and self.piece is not None):
            self.totals.add(self.examples + self.held)
        if piece != self.piece:
            if (self.part is not None and self.at != len(self.stream)) or (piece is None and self.totals != {self.examples}):
                raise ValueError("an example without the turns of a piece before")
            self.stream, self.at = "", 0
        self.piece, self.part, self.width, self.held, self.last = piece, part, 0, 0, -1


_READ = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def _digests(batches: Iterator[pa.RecordBatch], feed: Callable) -> Iterator[pa.RecordBatch]:
    """One row per run of equal conversations; ``feed(digest, *columns behind the id)`` takes a row in."""
    names = [x.split()[0] for x in _READ.split(", ")]
    types = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
    current, digest = None, None

    def row() -> tuple:
        digest.turn_to(None)
        return (current, digest.n, digest.turns.hexdigest(), digest.loss_chars, digest.loss.hexdigest(), digest.chars)

    for batch in batches:
        done = []
        for conv, *rest in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            if digest is None or conv != current:
                if digest is not None:
                    done.append(row())
                current, digest = conv, _Digest()
            feed(digest, *rest)
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done), types, strict=True)], names=names)
    if digest is not None:
        yield pa.RecordBatch.from_arrays([pa.array([c], t) for c, t in zip(row(), types, strict=True)], names=names)


_RUN = "conv_id long, piece long, part long, context string, first long, last long, n long"


def _runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row per run of examples in order that hold the same text of a part."""
    names = [x.split()[0] for x in _RUN.split(", ")]
    types = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.int64()]
    run: list | None = None
    for batch in batches:
        done, texts = [], batch.column(4)
        if not len(texts):
            continue
        same = [run is not None and texts[0].as_py() == run[3], *pc.equal(texts[1:], texts[:-1]).to_pylist()]
        for i, (*place, example) in enumerate(zip(*(c.to_pylist() for c in batch.columns[:4]), strict=True)):
            if run is not None and same[i] and run[:3] == place and run[5] < example:
                run[5], run[6] = example, run[6] + 1
            else:
                if run is not None:
                    done.append(run)
                run = [*place, texts[i].as_py(), example, example, 1]
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done), types, strict=True)], names=names)
    if run is not None:
        yield pa.RecordBatch.from_arrays([pa.array([c], t) for c, t in zip(run, types, strict=True)], names=names)


def read_examples(examples: DataFrame, before: DataFrame) -> DataFrame:
    """One row per conversation, from rows of ``write_out`` by pieces and of ``write_before``.

    Every example has to begin with the whole of the one before, and with every piece
    before its own. A digest of a whole conversation is sequential, so this streams each
    through one task; of a part's equal texts a run comes there once.
    """

    def feed(digest: _Digest, piece: int, part: int | None, example: int | None, context: str, target: str | None, last: int | None, n: int | None) -> None:
        digest.turn_to(piece, part)
        if part is not None:
            if not digest.stream.startswith(context, digest.at) or example <= digest.last:
                raise ValueError("an example without the turns of a piece before")
            digest.last, digest.held, digest.width = last, digest.held + n, len(context)
            return
        if example is None:
            new, digest.stream = context, digest.stream + context
        elif context.startswith(digest.stream):
            new, digest.stream = context[len(digest.stream) :], context + target
        else:
            raise ValueError("an example without the turns of the one before")
        for m in _SEGMENT.finditer(new):
            digest.add(m.group(), None)
        if target is not None:
            digest.add(target, _SEGMENT.fullmatch(target).group(2))
            digest.examples += 1

    none = F.lit(None).cast("long")
    own = examples.select("conv_id", "piece", none.alias("part"), "example", "context", "target", none.alias("last"), none.alias("n"))
    runs = before.select("conv_id", "piece", "part", "example", "context").mapInArrow(_runs, _RUN)
    runs = runs.withColumnRenamed("first", "example").withColumn("target", F.lit(None).cast("string"))
    rows = own.unionByName(runs).repartition("conv_id")
    rows = rows.sortWithinPartitions("conv_id", "piece", F.col("part").asc_nulls_first(), F.col("example").asc_nulls_last())
    return rows.mapInArrow(lambda it: _digests(it, feed), _READ)


def format_and_read(turns: DataFrame, longest: int = 1 << 20, piece: int = PIECE) -> DataFrame:
    """Write the examples of all conversations and read them back: one row per conversation.

    Every example is written with its whole context: in one string in conversations of
    ordinary size, in pieces in those above ``longest``.
    """
    spark = turns.sparkSession
    tmp, out = Scratch(spark, "chat"), Scratch(spark, "chat-result")
    cut = in_pieces(expand(turns, tmp), longest, piece)
    examples = tmp.save(write_out(cut, ("conv_id", "piece")), "examples", compression="zstd")
    long = tmp.save(cut.filter("long").select("conv_id", "piece", "nth", "segment", "trained"), "long")
    before = tmp.save(write_before(long, piece), "before", compression="zstd")
    result = out.save(read_examples(examples, before), "result")
    tmp.drop()
    return result
