"""Documents in ascending order, tokenised once, with places that any later task can turn into global offsets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, ship_package

from .words import encoder

SCHEMA = "part int, doc_id long, local_start long, n_tokens long, ids binary"


def ordered_tokens(docs: DataFrame, vocabulary: str, end_id: int, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, dict[int, int]]:
    """(rows of SCHEMA in a written table, tokens before each part).

    Rows are range-partitioned and sorted by document id, so that part numbers ascend with it; ``local_start``
    counts the ids of the part's documents before this one, the end id of each included. The second result holds
    one number a partition, never one a document. Null text: only the end id. No rows: an empty table.
    """
    spark = docs.sparkSession
    ship_package(spark)

    def run(batches):
        enc, part, at = encoder(vocabulary), TaskContext.get().partitionId(), 0
        end = np.array([end_id], dtype="<u2").tobytes()
        for batch in batches:
            texts = batch.column(1)
            for lo in range(0, len(texts), 256):
                ids = [x + end for x in enc.encode_many(texts[lo : lo + 256].to_pylist())]
                counts = np.array([len(x) // 2 for x in ids], dtype=np.int64)
                starts = at + np.cumsum(counts) - counts
                at += int(counts.sum())
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(ids), part, np.int32)), batch.column(0)[lo : lo + 256], pa.array(starts), pa.array(counts), pa.array(ids, pa.binary())],
                    names=["part", "doc_id", "local_start", "n_tokens", "ids"],
                )

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(run, SCHEMA)
    table = materialize(rows, "ordered-tokens")
    totals = sorted((r["part"], r["n"]) for r in table.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
    bases, before = {}, 0
    for part, n in totals:
        bases[part] = before
        before += n
    return table, bases
