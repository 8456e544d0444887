"""Approximate nearest neighbours by cross-polytope hashing with multiprobe tables and exact reranking.

A table's pseudo-rotation is three rounds of random signs and a fast Hadamard transform; a unit vector's hash is
the signed axis nearest to the rotated vector, one of 2d. Vectors lie in each table under ``levels`` such hashes;
a query looks into the ``probes`` buckets whose axes lie nearest to it. Every candidate found is scored by the
exact cosine in double precision. Equal vectors form one class that keeps its k + 1 smallest ids, the most that
any answer can need, so that a vector repeated a million times costs what one does.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, ship_package

TABLES, PROBES, SEED = 5, 24, 20250
SPLIT_ROWS = 20_000
TIE_DIGITS = 12  # cosines that agree so far are ties: rounding moves them by some 1e-16


def hadamard(x: np.ndarray) -> np.ndarray:
    """Fast Walsh-Hadamard transform of the rows, orthonormal; the row length is a power of two."""
    n, step = x.shape[1], 1
    y = x.copy()
    while step < n:
        z = y.reshape(len(y), n // (2 * step), 2, step)
        y = np.stack([z[:, :, 0] + z[:, :, 1], z[:, :, 0] - z[:, :, 1]], axis=2).reshape(len(y), n)
        step *= 2
    return y / np.sqrt(n)


def rotate(x: np.ndarray, table: int, level: int, seed: int = SEED) -> np.ndarray:
    """The pseudo-rotation of a table and level; rows are padded with zeros to a power of two."""
    d = 1 << max(0, x.shape[1] - 1).bit_length()
    y = np.zeros((len(x), d))
    y[:, : x.shape[1]] = x
    signs = np.random.default_rng([seed, table, level]).integers(0, 2, (3, d)) * 2 - 1
    for s in signs:
        y = hadamard(y * s)
    return y


def axis_scores(y: np.ndarray) -> np.ndarray:
    """Inner product with each signed axis: +e_0, -e_0, +e_1, ..."""
    return np.stack([y, -y], axis=2).reshape(len(y), -1)


def buckets(unit: np.ndarray, table: int, levels: int, probes: int) -> np.ndarray:
    """The ``probes`` best buckets of each row, best first: axes of all levels, by the sum of inner products."""
    score, code = axis_scores(rotate(unit, table, 0)), None
    axes = score.shape[1]
    keep = min(probes, axes)
    code = np.argsort(-score, axis=1, kind="stable")[:, :keep].astype(np.int64)
    score = np.take_along_axis(score, code, axis=1)
    for level in range(1, levels):
        more = axis_scores(rotate(unit, table, level))
        best = np.argsort(-more, axis=1, kind="stable")[:, : min(probes, axes)]
        both = score[:, :, None] + np.take_along_axis(more, best, axis=1)[:, None, :]
        codes = code[:, :, None] * axes + best[:, None, :]
        both, codes = both.reshape(len(unit), -1), codes.reshape(len(unit), -1)
        order = np.argsort(-both, axis=1, kind="stable")[:, : min(probes, both.shape[1])]
        score, code = np.take_along_axis(both, order, axis=1), np.take_along_axis(codes, order, axis=1)
    return code


def usable(rows: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(vec_id, v array<double>) of the vectors that take part: not null, not zero, all components finite."""
    v = F.col("v")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = rows.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast("array<double>").alias("v"))
    return rows.where(F.col("vec_id").isNotNull() & v.isNotNull() & finite & F.exists(v, lambda x: x != 0))


def padded(rows: DataFrame, size: int) -> DataFrame:
    """(vec_id, v) with zeros appended up to a length, which changes no cosine."""
    return rows.select("vec_id", F.concat("v", F.array_repeat(F.lit(0.0), F.lit(size) - F.size("v"))).alias("v"))


def _dealt(rows: DataFrame, sizes: DataFrame, own: str, other: str) -> DataFrame:
    """Rows of each bucket with the block that they lie in and one copy for each block of the other side.

    sizes: (t, b, own, other) numbers of blocks of the buckets that have several; all others have one.
    """
    at = rows.join(F.broadcast(sizes), ["t", "b"], "left")  # a row a bucket, of which there are tables * (2 d) ** levels
    at = at.withColumn(own, F.pmod(F.xxhash64("id"), F.coalesce(f"n_{own}", F.lit(1)).cast("long")).cast("int"))
    return at.withColumn(other, F.explode(F.sequence(F.lit(0), F.coalesce(f"n_{other}", F.lit(1)) - 1))).select("t", "b", "s", "u", "id", "v")


def classes(rows: DataFrame, keep: int) -> DataFrame:
    """(class_id, v, ids) of each distinct vector: its smallest id and its ``keep`` smallest ids.

    The limit by row number is applied before the shuffle too, so a vector that a third of all rows share sends
    ``keep`` rows a task.
    """
    first = Window.partitionBy("v").orderBy("vec_id")
    few = rows.withColumn("n", F.row_number().over(first)).where(F.col("n") <= keep)
    few = few.groupBy("v").agg(F.sort_array(F.collect_list("vec_id")).alias("ids"))
    return few.select(F.element_at("ids", 1).alias("class_id"), "v", "ids")


def _hashed(rows: DataFrame, id_col: str, levels: int, probes: int, tables: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            x = np.array(batch.column(1).to_pylist(), dtype=np.float64)
            unit = x / np.linalg.norm(x, axis=1)[:, None]
            for t in range(tables):
                b = buckets(unit, t, levels, probes)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), t, np.int32)), pa.array(b.tolist(), pa.list_(pa.int64())), batch.column(0), batch.column(1)], names=["t", "bs", "id", "v"])

    out = rows.select(F.col(id_col).alias("id"), "v").mapInArrow(run, "t int, bs array<long>, id long, v array<double>")
    return out.select("t", F.explode("bs").alias("b"), "id", "v")


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines row by row, each by sums of one fixed order, whatever else is scored with it."""
    return (a * b).sum(axis=1) / (np.sqrt((a * a).sum(axis=1)) * np.sqrt((b * b).sum(axis=1)))


def _bucket_search(keep: int):
    def search(found, asked):
        import pandas as pd

        none = pd.DataFrame({"q": pd.Series(dtype="int64"), "c": pd.Series(dtype="int64"), "score": pd.Series(dtype="float64")})
        if not len(found) or not len(asked):
            return none
        x, q = np.stack(found["v"].to_numpy()), np.stack(asked["v"].to_numpy())
        xn = np.linalg.norm(x, axis=1)
        parts = []
        for lo in range(0, len(q), 512):
            part = q[lo : lo + 512]
            score = part @ x.T / (np.linalg.norm(part, axis=1)[:, None] * xn)
            if score.shape[1] > keep:
                least = np.partition(score, score.shape[1] - keep, axis=1)[:, -keep]
                rows, cols = np.nonzero(score >= least[:, None] - 1e-9)
            else:
                rows, cols = np.nonzero(np.ones_like(score, bool))
            parts.append(pd.DataFrame({"q": asked["id"].to_numpy()[lo + rows], "c": found["id"].to_numpy()[cols], "score": cosines(part[rows], x[cols])}))
        return pd.concat(parts) if parts else none

    return search


def search(rows: DataFrame, queries: DataFrame, k: int = 5, tables: int = TABLES, probes: int = PROBES, levels: int = 1, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found for each query row, its own id left out.

    Null, zero and non-finite vectors take no part on either side; cosines that agree in TIE_DIGITS digits are ties
    and go to smaller ids; fewer than k other rows give fewer results; an empty side gives none. Shorter vectors
    count as if zeros followed. A bucket with more than SPLIT_ROWS rows is searched in blocks, it alone.
    """
    ship_package(rows.sparkSession)
    keep = k + 1
    rows, asked = usable(rows, id_col, vec_col), usable(queries, id_col, vec_col)
    size = rows.select(F.size("v").alias("n")).unionAll(asked.select(F.size("v").alias("n"))).agg(F.max("n")).first()[0] or 0
    asked = padded(asked, size)
    known = materialize(classes(padded(rows, size), keep), "vector-classes")
    heads = asked.groupBy("v").agg(F.min("vec_id").alias("head"))
    heads = materialize(heads, "vector-queries")
    at, to = _hashed(known, "class_id", levels, 1, tables), _hashed(heads, "head", levels, probes, tables)
    blocks = lambda df, name: df.groupBy("t", "b").agg((1 + F.floor(F.count("*") / SPLIT_ROWS)).cast("int").alias(name))
    sizes = blocks(at, "n_s").join(blocks(to, "n_u"), ["t", "b"]).where("n_s > 1 or n_u > 1")
    at, to = _dealt(at, sizes, "s", "u"), _dealt(to, sizes, "u", "s")
    key = ["t", "b", "s", "u"]
    scored = at.groupBy(*key).cogroup(to.groupBy(*key)).applyInPandas(_bucket_search(keep), "q long, c long, score double")
    scored = scored.groupBy("q", "c").agg(F.max("score").alias("score"))
    level = F.round("score", TIE_DIGITS)
    by_query = Window.partitionBy("q").orderBy(F.desc(level))
    best = scored.withColumn("n", F.rank().over(by_query)).where(F.col("n") <= keep)
    named = best.join(known.select(F.col("class_id").alias("c"), "ids"), "c").select("q", "score", F.explode("ids").alias("vec_id"))
    few = Window.partitionBy("q").orderBy(F.desc(level), "vec_id")
    named = named.withColumn("n", F.row_number().over(few)).where(F.col("n") <= keep).select("q", "score", "vec_id")
    # Back to the rows that ask: equal queries share a list and each leaves itself out.
    lists = named.groupBy("q").agg(F.sort_array(F.collect_list(F.struct((-level).alias("far"), "vec_id", "score"))).alias("near"))
    lists = lists.join(heads.withColumnRenamed("head", "q"), "q").select("v", "near")
    out = asked.join(lists, "v").select(F.col("vec_id").alias("query_id"), F.slice(F.filter("near", lambda x: x["vec_id"] != F.col("vec_id")), 1, k).alias("near"))
    out = out.select("query_id", F.posexplode("near").alias("at", "x"))
    return out.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score"))
