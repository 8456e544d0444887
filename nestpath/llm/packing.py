"""Concatenate and cut: all documents form one stream of ids, cut into fixed windows.

The first pass totals the ids of each ordered partition; prefix sums of these few totals give every document its
global offset; the second pass then cuts row by row. A document that crosses windows leaves one boundary record a
piece. Only the last window is padded.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .ordered import ordered_tokens
from .words import crc

WINDOW = 2048
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, is_boundary boolean"


def cut(start: int, length: int, window: int) -> list[tuple[int, int]]:
    """(place in the document, length) of the pieces of a document whose first id has this global place."""
    edges = [0, *range(window - start % window, length, window), length]
    return [(a, b - a) for a, b in zip(edges, edges[1:]) if b > a]


def pack(docs: DataFrame, vocabulary: str, end_id: int = 1, window: int = WINDOW) -> DataFrame:
    """One row a piece (PIECES); ``is_boundary`` marks pieces of documents that were cut.

    Null or empty text: the end id alone. Repeated document ids are packed once a row. No documents: no rows.
    """
    tokens, bases = ordered_tokens(docs, vocabulary, end_id)

    def run(batches):
        for batch in batches:
            rows = []
            for part, doc, local, n, raw in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                ids, at = np.frombuffer(raw, "<u2").astype("<u4"), bases[part] + local
                pieces = cut(at, n, window)
                rows += [(doc, a, size, crc(ids[a : a + size]), n, (at + a) // window, (at + a) % window, len(pieces) > 1) for a, size in pieces]
            if rows:
                kinds = [pa.int64()] * 7 + [pa.bool_()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=[x.split()[0] for x in PIECES.split(", ")])

    return tokens.mapInArrow(run, PIECES)
