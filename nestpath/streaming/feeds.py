"""Streams: documents row by row, endless documents chunk by chunk, windows over events, and runs that end when the input does."""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from nestpath.operators import learn, lex
from nestpath.operators.automaton import START
from nestpath.operators.engine import SHIFT, PathEngine, Walk
from nestpath.operators.grammar import Grammar
from nestpath.operators.kernel import run
from nestpath.plans.scratch import fresh_path, ship_package

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
CHUNKS = "doc_id long, chunk_no long, text string"


def events(spark: SparkSession, sf_dir: str, watermark: str = "10 minutes") -> DataFrame:
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)


def arriving(spark: SparkSession, parts: list[DataFrame], schema: str, files_a_batch: int = 1) -> DataFrame:
    """A stream that gets these tables one after another, a micro-batch each."""
    path = fresh_path(spark, "arriving")
    for part in parts:
        part.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def finished(stream: DataFrame, mode: str = "append", keys: tuple[str, ...] = (), at: str = "", out: str = "") -> DataFrame:
    """All rows that the stream puts out until its input ends, as a table read back from the shared folder.

    append writes files. complete keeps the last result. update writes each micro-batch under its number, so that
    one that runs again replaces itself, and the last row of each key counts. at, out: where a run goes on that
    ended before.
    """
    spark = stream.sparkSession
    out, at = out or fresh_path(spark, "stream"), at or fresh_path(spark, "stream-state")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", at).outputMode(mode).trigger(availableNow=True).start()
    else:
        whole: Callable = lambda df, _: df.write.mode("overwrite").parquet(out)
        each: Callable = lambda df, k: df.write.mode("overwrite").parquet(f"{out}/batch={k}")
        query = stream.writeStream.foreachBatch(whole if mode == "complete" else each).option("checkpointLocation", at).outputMode(mode).trigger(availableNow=True).queryName(f"q{uuid.uuid4().hex}").start()
    query.awaitTermination()
    if mode != "update":
        return spark.read.schema(stream.schema).parquet(out)
    rows = spark.read.parquet(out)
    last = rows.groupBy(*keys).agg(F.max_by(F.struct(*stream.columns), "batch").alias("x"))
    return last.select("x.*")


def event_documents(stream: DataFrame) -> DataFrame:
    """One small document an event: a stateless stream of (doc_id, payload)."""
    ship_package(stream.sparkSession)
    from nestpath.sources.builders import tag

    inner = F.concat(F.lit("<feed><entry>"), tag("id", F.col("event_id")), tag("type", F.col("event_type")), F.lit("</entry></feed>"))
    return stream.select(F.col("event_id").alias("doc_id"), inner.alias("payload"))


FOUND_ROWS = "doc_id long, query int, pos long, value string"


def _pure(engine: PathEngine) -> dict[int, list[int]]:
    """Queries by the subquery whose matches they are; predicates would wait for elements that may never end."""
    if any(len(plan.nodes) > 1 for _, plan in engine.plans):
        raise ValueError("queries over an endless document must be free of predicates")
    out: dict[int, list[int]] = {}
    for k, (q, _) in enumerate(engine.plans):
        out.setdefault(engine.sub_of[k, 0], []).append(q)
    return out


def ordered_document(chunks: DataFrame, engine: PathEngine) -> DataFrame:
    """(doc_id, query, pos, value) of documents without end whose chunks come in order: the machine's state and stack are kept."""
    ship_package(chunks.sparkSession)
    dfa, table, policy, queries = engine.dfa, engine.table, engine.mode.policy, _pure(engine)

    def work(key, frames, state: GroupState):
        q, stack = state.get if state.exists else (START, [])
        rows = []
        for f in frames:
            for chunk, text in f[["chunk_no", "text"]].sort_values("chunk_no").itertuples(index=False):
                s = run(lex.markup(text or ""), chunk << SHIFT, dfa, table, policy, known=(q, list(stack)))[0]
                m = s.maps[0]
                q, stack = m.q_out, [*list(stack)[: len(stack) - len(m.need)], *m.left]
                rows += [(key[0], k, o[3], o[7]) for o in s.outs for k in queries[o[2]]]
        state.update((q, [int(x) for x in stack]))
        yield pd.DataFrame(rows, columns=["doc_id", "query", "pos", "value"]).astype({"doc_id": "int64", "query": "int32", "pos": "int64"})

    return chunks.groupBy("doc_id").applyInPandasWithState(work, FOUND_ROWS, "q int, stack array<int>", "append", GroupStateTimeout.NoTimeout)


def scattered_document(chunks: DataFrame, engine: PathEngine) -> DataFrame:
    """As ordered_document, of chunks that come in any order, numbered from 0.

    The parallel phase runs on each chunk as it comes, without state. Kept are the walk up to the first gap and the
    mapping rows beyond it; a chunk's matches go out once all before it are there.
    """
    queries, dfa = _pure(engine), engine.dfa
    fields = ["maps", "left_at", "taken", "open_tags", "outs"]
    rows = engine.segments(chunks).select("doc_id", "chunk_no", F.to_json(F.struct(*fields), {"ignoreNullFields": "false"}).alias("row"))

    def work(key, frames, state: GroupState):
        q, stack, tags, upto, waiting = state.get if state.exists else (START, [], [], 0, "{}")
        walk, held, out = Walk(dfa, q, stack, (), tags), {int(k): v for k, v in json.loads(waiting).items()}, []
        for f in frames:
            held.update(zip(f["chunk_no"].tolist(), map(json.loads, f["row"]), strict=True))
        while upto in held:
            r = held.pop(upto)
            fit = walk.step(r)
            if fit is None:
                raise ValueError(f"chunk {upto} of document {key[0]} fits no state")
            out += [(key[0], k, o["pos"], o["value"]) for o in r["outs"] if int(o["mask"], 16) >> fit["chain"][o["epoch"]] & 1 for k in queries[o["sub"]]]
            upto += 1
        state.update((int(walk.q), [int(x) for x in walk.stack], list(walk.tags), upto, json.dumps(held)))
        yield pd.DataFrame(out, columns=["doc_id", "query", "pos", "value"]).astype({"doc_id": "int64", "query": "int32", "pos": "int64"})

    return rows.groupBy("doc_id").applyInPandasWithState(work, FOUND_ROWS, "q int, stack array<int>, tags array<string>, upto long, waiting string", "append", GroupStateTimeout.NoTimeout)


def learning_matches(docs: DataFrame, query: str, known: Grammar, tags_a_chunk: int) -> tuple[DataFrame, Grammar]:
    """((doc_id, pos, value), grammar) of a document stream answered speculatively, learning as it goes.

    Each micro-batch runs with what the ones before it taught and then adds its own edges. A batch writes under its
    number, so that one that runs again replaces itself.
    """
    from nestpath.sources.builders import document_chunks

    spark = docs.sparkSession
    out, at = fresh_path(spark, "stream"), fresh_path(spark, "stream-state")
    learned = [known]

    def each(batch: DataFrame, k: int) -> None:
        engine = PathEngine([query], learned[-1], "speculative")
        engine.matches(document_chunks(batch, tags_a_chunk)).select("doc_id", "pos", "value").write.mode("overwrite").parquet(f"{out}/batch={k}")
        learned.append(learn.online(learned[-1], batch))

    docs.writeStream.foreachBatch(each).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("doc_id long, pos long, value string").parquet(out), learned[-1]
