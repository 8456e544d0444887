"""Measures of a run: starting paths, speculation accuracy, work done again, switches, and profiles of data."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize

from . import lex
from .engine import GROUP_BYTES, PathEngine


def starting_paths(segments: DataFrame) -> DataFrame:
    """Mean and greatest number of paths with which chunks after a document's first begin."""
    later = segments.where((F.col("chunk_no") > 0) & (F.col("seg") == 0))
    return later.agg(F.avg("starts").alias("avg_paths"), F.max("starts").alias("max_paths"), F.count("*").alias("chunks"))


def speculation(first: DataFrame, settled: DataFrame) -> DataFrame:
    """Confirmed segments' lookups over all lookups, and what was run again as a share of tokens and of kernel time.

    A lookup asks the table of feasible states, at any of its three points, for a segment that does not begin in a
    known state; those of segments that the fold refused are the wrong ones. One row; without lookups accuracy is 1.
    """
    span = F.sum(F.col("last") - F.col("first"))
    zero = lambda c: F.coalesce(c, F.lit(0))
    looked = first.agg(zero(F.sum("lookups")).alias("lookups"), zero(span).alias("tokens"), zero(F.sum("micros")).alias("micros"))
    again = settled.where("redone").agg(F.count("*").alias("segments"), zero(span).alias("again"), zero(F.sum("micros")).alias("more"))
    gone = first.join(settled.where("redone").select("doc_id", "chunk_no", "seg"), ["doc_id", "chunk_no", "seg"], "left_semi").agg(zero(F.sum("lookups")).alias("missed"))
    both = looked.crossJoin(again).crossJoin(gone)  # one row each
    return both.select(F.coalesce(1 - F.try_divide("missed", "lookups"), F.lit(1.0)).alias("accuracy"), F.try_divide("again", "tokens").alias("redone"), F.try_divide("more", F.col("micros") + F.col("more")).alias("redone_time"), "lookups", "missed")


def switches(segments: DataFrame) -> DataFrame:
    return segments.agg(F.sum("switches").alias("switches"), F.sum("moves").alias("moves"), F.max("most").alias("most_states"))


def spread(segments: DataFrame) -> DataFrame:
    """Chunks, segments, forked paths and merged ones, and the longest chunk's kernel time over the mean."""
    chunks = segments.groupBy("doc_id", "chunk_no").agg(F.sum("micros").alias("t"), F.count("*").alias("n"), F.sum(F.size("maps")).alias("maps"), F.sum("starts").alias("starts"))
    return chunks.agg(F.count("*").alias("chunks"), F.sum("n").alias("segments"), F.sum("starts").alias("starts"), F.sum("maps").alias("maps"), F.try_divide(F.max("t"), F.avg("t")).alias("skew"))


def profile(chunks_or_docs: DataFrame, text_col: str = "payload") -> DataFrame:
    """tags, max_depth, avg_depth of well-formed documents, by one fold of each document's tags in the JVM."""
    marks = F.regexp_extract_all(text_col, F.lit(r"<(/?)[A-Za-z]"), F.lit(1))
    zero = F.struct(F.lit(0).alias("d"), F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("s"), F.lit(0).alias("m"))
    step = lambda a, x: F.when(x == "/", F.struct((a["d"] - 1).alias("d"), a["n"].alias("n"), a["s"].alias("s"), a["m"].alias("m"))).otherwise(
        F.struct((a["d"] + 1).alias("d"), (a["n"] + 1).alias("n"), (a["s"] + a["d"] + 1).alias("s"), F.greatest(a["m"], a["d"] + 1).alias("m"))
    )
    rows = chunks_or_docs.select(F.aggregate(marks, zero, step).alias("p"))
    return rows.agg(F.sum("p.n").alias("tags"), F.max("p.m").alias("max_depth"), F.round(F.sum("p.s") / F.sum("p.n"), 4).alias("avg_depth"))


def _contexts(chunks: DataFrame, engine: PathEngine) -> DataFrame:
    """(doc_id, chunk_no, text, state, open_tags): what stands open where each chunk begins, by the fold of all tags."""
    fold = engine.folded(materialize(engine.segments(chunks, {}), "segments", group_bytes=GROUP_BYTES))
    return chunks.join(fold.where("seg = 0").select("doc_id", "chunk_no", "state", "stack", "open_tags"), ["doc_id", "chunk_no"])


def chunk_profile(chunks: DataFrame, engine: PathEngine) -> DataFrame:
    """tags, max_depth, avg_depth of documents in chunks, each chunk counted in a task of its own."""

    def run(batches):
        for b in batches:
            n = total = most = 0
            for text, tags in zip(*(c.to_pylist() for c in b.columns), strict=True):
                depth = len(tags)
                for slash, _, _, own, _ in lex.markup(text or ""):
                    if slash:
                        depth -= 1
                        continue
                    n, total, most, depth = n + 1, total + depth + 1, max(most, depth + 1), depth + (not own)
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([total], pa.int64()), pa.array([most], pa.int32())], names=["n", "total", "most"])

    rows = _contexts(chunks, engine).select("text", "open_tags").mapInArrow(run, "n long, total long, most int")
    return rows.agg(F.sum("n").alias("tags"), F.max("most").alias("max_depth"), F.round(F.sum("total") / F.sum("n"), 4).alias("avg_depth"))


def moves(chunks: DataFrame, engine: PathEngine) -> DataFrame:
    """Distinct (tag, before, after) of the moves that the machine makes at start tags."""
    dfa = engine.dfa

    def run(batches):
        for b in batches:
            seen = set()
            for text, q, stack in zip(*(c.to_pylist() for c in b.columns), strict=True):
                stack = list(stack)
                for slash, name, _, own, _ in lex.markup(text or ""):
                    if slash:
                        q = stack.pop()
                        continue
                    after = dfa.move(q, name)
                    seen.add((name, q, after))
                    if not own:
                        stack.append(q)
                        q = after
            if seen:
                tag, before, after = zip(*seen, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(tag), pa.array(before, pa.int32()), pa.array(after, pa.int32())], names=["tag", "before", "after"])

    return _contexts(chunks, engine).select("text", "state", "stack").mapInArrow(run, "tag string, before int, after int").distinct()


def geometric_mean(c: str):
    return F.exp(F.avg(F.log(c)))
