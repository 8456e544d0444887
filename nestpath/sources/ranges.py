"""Huge files as chunks of equal byte ranges: tags, comments and the like may be broken by a cut anywhere.

A chunk owns the tags whose ``<`` lies in its range, and the text after each of them, wherever that ends. What a
``<`` means depends on all that stands before it, since it may be inside a comment, a CDATA section, an instruction
or an attribute. A first pass therefore runs the lexer over every range from each state that it can begin in, in
parallel; these few numbers a range are composed, and then every range knows its state.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, ship_package

RANGE_BYTES = 64 << 20
FAN_BITS = 10
MEETING_PLACES = 4096  # first changes of a run that later runs of the same range are watched for
#: What opens and closes each kind of markup whose inside is no markup. A document type with an
#: internal subset ends at its bracket; quotes count in tags alone.
TEXT, COMMENT, CDATA, INSTRUCTION, TAG, SINGLE, DOUBLE, TYPE, SUBSET = range(9)
OPENERS = ((b"<!--", COMMENT), (b"<![CDATA[", CDATA), (b"<?", INSTRUCTION), (b"<!", TYPE), (b"<", TAG))
STOPS = {
    TEXT: re.compile(rb"<!--|<!\[CDATA\[|<\?|<!|<"),
    COMMENT: re.compile(rb"-->"),
    CDATA: re.compile(rb"\]\]>"),
    INSTRUCTION: re.compile(rb"\?>"),
    TAG: re.compile(rb"['\">]"),
    SINGLE: re.compile(rb"'"),
    DOUBLE: re.compile(rb'"'),
    TYPE: re.compile(rb"[\[>]"),
    SUBSET: re.compile(rb"\]"),
}
AFTER = {COMMENT: TEXT, CDATA: TEXT, INSTRUCTION: TEXT, SINGLE: TAG, DOUBLE: TAG, SUBSET: TYPE}
LONGEST = max(len(o) for o, _ in OPENERS)


def lex_states(data: bytes, state: int, end: int, at: int = 0):
    """(place, state) at which the lexer changes over data, from a state, for changes that begin before ``end``.

    A change is placed where its mark begins; the state holds behind the mark.
    """
    while at < end:
        m = STOPS[state].search(data, at)
        if not m or m.start() >= end:
            return
        if state == TEXT:
            state = next(s for o, s in OPENERS if o == m[0])
        elif state == TAG:
            state = {b"'": SINGLE, b'"': DOUBLE, b">": TEXT}[m[0]]
        elif state == TYPE:
            state = SUBSET if m[0] == b"[" else TEXT
        else:
            state = AFTER[state]
        yield m.start(), m.end(), state
        at = m.end()


def _open(path: str):
    from pyarrow import fs

    if "://" not in path and not path.startswith("file:"):
        return fs.LocalFileSystem(), path
    return fs.FileSystem.from_uri(path.replace("file:/", "file:///", 1) if path.startswith("file:/") and not path.startswith("file://") else path)


class Reader:
    """Random reads of one file on any file system that pyarrow opens."""

    def __init__(self, path: str):
        system, inner = _open(path)
        self.file = system.open_input_file(inner)
        self.size = self.file.size()

    def read(self, start: int, n: int) -> bytes:
        return self.file.read_at(max(0, min(n, self.size - start)), start)


def ranges(spark: SparkSession, path: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """(doc_id, chunk_no, path, start, stop, size) of every file under a path, in order of name: no text is read."""
    files = spark.read.format("binaryFile").load(path).select("path", "length")
    files = files.select(F.xxhash64("path").alias("doc_id"), "path", F.col("length").alias("size"))
    parts = F.sequence(F.lit(0).cast("long"), F.greatest(F.lit(0).cast("long"), F.ceil(F.col("size") / range_bytes).cast("long") - 1))
    each = files.select("doc_id", "path", "size", F.explode(parts).alias("chunk_no"))
    start = F.col("chunk_no") * range_bytes
    return each.select("doc_id", "chunk_no", "path", start.alias("start"), F.least(start + range_bytes, F.col("size")).alias("stop"), "size")


def lexer_effects(cuts: DataFrame) -> DataFrame:
    """(doc_id, chunk_no, ends array<int>): the state in which each range ends, and the bytes of a mark that reach
    beyond it, for each state in which it may begin, as state + 16 * bytes."""
    ship_package(cuts.sparkSession)

    def work(batches):
        for b in batches:
            for doc, chunk, path, start, stop in zip(*(c.to_pylist() for c in b.columns), strict=True):
                data, n = Reader(path).read(start, stop - start + LONGEST), stop - start
                ends, met = [], {}
                for begin in ((state, skip) for state in range(len(STOPS)) for skip in range(LONGEST)):  # a mark of the range before may reach into this one
                    now, behind, end, own = begin[0], 0, None, []
                    for _, behind, now in lex_states(data, now, n, begin[1]):
                        if len(own) < MEETING_PLACES:
                            if (end := met.get((behind, now))) is not None:  # from here on as a run before
                                break
                            own.append((behind, now))
                    ends.append(now + 16 * max(0, behind - n) if end is None else end)
                    met.update(dict.fromkeys(own, ends[-1]))
                yield pa.RecordBatch.from_arrays([pa.array([doc], pa.int64()), pa.array([chunk], pa.int64()), pa.array([ends], pa.list_(pa.int32()))], names=["doc_id", "chunk_no", "ends"])

    return cuts.select("doc_id", "chunk_no", "path", "start", "stop").mapInArrow(work, "doc_id long, chunk_no long, ends array<int>")


def _number(state: int) -> int:
    """Place of a coded state, state + 16 * skipped bytes, in a list of ends."""
    return (state & 15) * LONGEST + (state >> 4)


def begin_states(effects: DataFrame, bits: int = FAN_BITS) -> DataFrame:
    """(doc_id, chunk_no, state): the coded lexer state in which every range begins, by composing effects as a tree."""
    highest = effects.agg(F.max("chunk_no")).first()[0] or 0
    part = F.shiftright("chunk_no", bits).alias("part")

    def after(rows, state: int):
        out = []
        for chunk, ends in rows:
            out.append((chunk, state))
            state = ends[_number(state)]
        return out, state

    def in_order(table):
        return sorted(zip(table.column("chunk_no").to_pylist(), table.column("ends").to_pylist(), strict=True))

    def told(key, rows, state):
        out, _ = after(rows, state)
        return pa.table({"doc_id": pa.array([key] * len(out), pa.int64()), "chunk_no": pa.array([c for c, _ in out], pa.int64()), "state": pa.array([s for _, s in out], pa.int32())})

    schema = "doc_id long, chunk_no long, state int"
    if not highest >> bits:
        return effects.groupBy("doc_id").applyInArrow(lambda key, table: told(key[0].as_py(), in_order(table), TEXT), schema)

    def up(key, table):
        rows = in_order(table)
        ends = [after(rows, s + 16 * k)[1] for s in range(len(STOPS)) for k in range(LONGEST)]
        return pa.table({"doc_id": pa.array([key[0].as_py()], pa.int64()), "chunk_no": pa.array([key[1].as_py()], pa.int64()), "ends": pa.array([ends], pa.list_(pa.int32()))})

    above = begin_states(materialize(effects.groupBy("doc_id", part).applyInArrow(up, "doc_id long, chunk_no long, ends array<int>"), "lexer-states"), bits)
    down = lambda key, rows, begin: told(key[0].as_py(), in_order(rows), begin.column("state")[0].as_py())
    return effects.groupBy("doc_id", part).cogroup(above.groupBy("doc_id", F.col("chunk_no").alias("part"))).applyInArrow(down, schema)


def own_text(reader: Reader, start: int, stop: int, state: int) -> str:
    """What a range owns: from its first tag to the first tag behind it; the file's first range owns what leads it."""
    step, data, reach = max(1 << 16, stop - start), b"", stop
    first = 0 if not start else None
    while True:
        data = reader.read(start, reach - start)
        at, now, mark, done = state >> 4, state & 15, first, False
        # Walk on until a tag begins at or behind the range's end.
        for begin, _, now in lex_states(data, now, len(data), at):
            if now == TAG and data[begin : begin + 1] == b"<":
                if begin >= stop - start:
                    last, done = begin, True
                    break
                mark = begin if mark is None else mark
        if done or reach >= reader.size:
            last = last if done else len(data)
            return "" if mark is None else data[mark:last].decode("utf-8")
        reach = min(reader.size, reach + step)


def range_chunks(spark: SparkSession, path: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """(doc_id, chunk_no, text) of files cut into equal byte ranges; a range without a tag has an empty text.

    A tag longer than a range is read whole by the range that it begins in. Files must be UTF-8.
    """
    cuts = ranges(spark, path, range_bytes)
    states = materialize(begin_states(materialize(lexer_effects(cuts), "lexer-effects")), "begin-states")

    def work(batches):
        for b in batches:
            for doc, chunk, path, start, stop, state in zip(*(c.to_pylist() for c in b.columns), strict=True):
                text = own_text(Reader(path), start, stop, state)
                yield pa.RecordBatch.from_arrays([pa.array([doc], pa.int64()), pa.array([chunk], pa.int64()), pa.array([text])], names=["doc_id", "chunk_no", "text"])

    rows = cuts.join(states, ["doc_id", "chunk_no"]).select("doc_id", "chunk_no", "path", "start", "stop", "state")
    return rows.mapInArrow(work, "doc_id long, chunk_no long, text string")
