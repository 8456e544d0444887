"""Token-id files: canonical length-limited Huffman codes from global counts, decoded by table in independent blocks.

A file row is a segment: whole documents in ascending order, one bit string, and the bit offset of every
``BLOCK``-th id, from which decoding can begin anywhere. Decoding steps all blocks of a segment at once: the k-th
step reads the k-th id of each block through one table of 2**LIMIT entries.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestpath.plans.scratch import fresh_path, ship_package

from .ordered import ordered_tokens
from .words import crc

LIMIT = 18
BLOCK = 256
SEGMENT_IDS = 1 << 20
FILE_SCHEMA = "part int, first_start long, doc_ids array<long>, starts array<long>, counts array<long>, checkpoints array<long>, n_ids long, bits binary"


def code_lengths(counts: np.ndarray, limit: int = LIMIT) -> np.ndarray:
    """Optimal code length of each symbol with a positive count, none above limit (0: symbol unused).

    The coin collector's view: on each of ``limit`` levels the leaves and the pairs of the level below stand in
    order of weight, and the 2n - 2 lightest on top are taken. A lone symbol gets one bit.
    """
    used = np.flatnonzero(counts)
    lengths = np.zeros(len(counts), dtype=np.uint8)
    n = len(used)
    if n <= 1:
        lengths[used] = 1
        return lengths
    if n > 1 << limit:
        raise ValueError(f"{n} symbols need codes of more than {limit} bits")
    order = used[np.argsort(counts[used], kind="stable")]
    leaves = counts[order].astype(np.float64)
    levels, pairs = [], np.zeros(0)
    for _ in range(limit):
        both = np.concatenate([leaves, pairs])
        at = np.argsort(both, kind="stable")
        levels.append(at < n)
        both = both[at]
        pairs = both[: len(both) // 2 * 2].reshape(-1, 2).sum(axis=1)
    take = 2 * n - 2
    for is_leaf in reversed(levels):
        taken = int(is_leaf[:take].sum())
        lengths[order[:taken]] += 1
        take = 2 * (take - taken)
    return lengths


def canonical_codes(lengths: np.ndarray) -> np.ndarray:
    """Codes counted up in order of (length, symbol): lengths alone rebuild them."""
    codes = np.zeros(len(lengths), dtype=np.uint64)
    code = 0
    for size in range(1, int(lengths.max(initial=0)) + 1):
        code <<= 1
        symbols = np.flatnonzero(lengths == size)
        codes[symbols] = np.arange(code, code + len(symbols), dtype=np.uint64)
        code += len(symbols)
    return codes


def pack(ids: np.ndarray, lengths: np.ndarray, codes: np.ndarray) -> tuple[bytes, np.ndarray]:
    """(bits, first bit first; the bit offset of every BLOCK-th id). Goes by pieces that stay in a CPU's cache."""
    sizes = lengths[ids]
    total = int(sizes.sum(dtype=np.int64))
    out, marks, base = np.zeros((total >> 5) + 2, np.uint64), [np.zeros(0, np.int64)], 0
    for lo in range(0, len(ids), 128 * BLOCK):
        size = sizes[lo : lo + 128 * BLOCK].astype(np.int64)
        ends = base + np.cumsum(size)
        at, base = ends - size, int(ends[-1])
        shifted = codes[ids[lo : lo + 128 * BLOCK]] << (64 - (at & 31) - size).astype(np.uint64)
        word = at >> 5
        first = np.flatnonzero(np.diff(word, prepend=-1))
        both, word = np.add.reduceat(shifted, first), word[first]  # codes that begin in a word of 32 bits share no bit of it and the next
        out[word] += both >> np.uint64(32)
        out[word + 1] += both & np.uint64(0xFFFFFFFF)
        marks.append(at[::BLOCK])
    return out.astype(">u4").tobytes()[: (total + 7) // 8], np.concatenate(marks)


def decode_table(lengths: np.ndarray, codes: np.ndarray, limit: int = LIMIT) -> tuple[np.ndarray, np.ndarray]:
    """(symbol, length) for each of the 2**limit next bits."""
    symbols, sizes = np.zeros(1 << limit, np.uint16), np.ones(1 << limit, np.uint8)
    used = np.flatnonzero(lengths)
    used = used[np.lexsort((used, lengths[used]))]
    spread = 1 << (limit - lengths[used].astype(np.int64))
    filled = int(spread.sum())
    symbols[:filled] = np.repeat(used, spread)
    sizes[:filled] = np.repeat(lengths[used], spread)
    return symbols, sizes


def unpack(bits: bytes, checkpoints: np.ndarray, n_ids: int, table: tuple[np.ndarray, np.ndarray], limit: int = LIMIT) -> np.ndarray:
    """The ids of a segment; blocks are decoded side by side and do not depend on each other."""
    symbols, sizes = table
    raw = np.frombuffer(bits + b"\0" * 8, np.uint8).astype(np.uint32)
    window = (raw[:-3] << 24) | (raw[1:-2] << 16) | (raw[2:-1] << 8) | raw[3:]
    at = np.asarray(checkpoints, dtype=np.int64).copy()
    out = np.zeros((len(at), BLOCK), np.uint16)
    full = np.full(len(at), BLOCK)
    if len(at):
        full[-1] = n_ids - BLOCK * (len(at) - 1)
    for k in range(BLOCK):
        live = len(at) if k < full[-1:].min(initial=BLOCK) else len(at) - 1
        if live <= 0:
            break
        p = at[:live]
        nxt = (window[p >> 3] >> (32 - limit - (p & 7)).astype(np.uint32)) & np.uint32((1 << limit) - 1)
        out[:live, k] = symbols[nxt]
        p += sizes[nxt]
    return out.reshape(-1)[:n_ids]


def global_counts(tokens: DataFrame, size: int) -> np.ndarray:
    """How often each id occurs over all rows; the driver gets one number an id of the vocabulary."""

    def run(batches):
        seen = np.zeros(size, np.int64)
        for batch in batches:
            for x in (b"".join(batch.column(0)[lo : lo + 1024].to_pylist()) for lo in range(0, batch.num_rows, 1024)):
                seen += np.bincount(np.frombuffer(x, "<u2"), minlength=size)
        used = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(seen[used])], names=["id", "n"])

    counts = np.zeros(size, np.int64)
    for r in tokens.select("ids").mapInArrow(run, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toLocalIterator():
        counts[r["id"]] = r["n"]
    return counts


def write_ids(docs: DataFrame, path: str, vocabulary: str, end_id: int = 2, vocabulary_size: int = 49408) -> None:
    """Tokenise documents and write them under path: ``segments`` (FILE_SCHEMA, a folder a part) and ``codebook``.

    Parts ascend with document id and the rows of a part stand in order, so reading parts by number and rows by
    ``first_start`` gives the ids in ascending document order. Null or empty text: the end id alone. No documents:
    no segment rows. Repeated document ids keep a place each.
    """
    spark = docs.sparkSession
    tokens, bases = ordered_tokens(docs, vocabulary, end_id)
    lengths = code_lengths(global_counts(tokens, vocabulary_size))
    spark.createDataFrame([(int(s), int(lengths[s])) for s in np.flatnonzero(lengths)], "id int, length int").coalesce(1).write.parquet(f"{path}/codebook")

    def run(batches):
        codes = canonical_codes(lengths)
        held, part, size = [], None, 0

        def flush():
            ids = np.concatenate([np.frombuffer(h[3], "<u2") for h in held])
            bits, checkpoints = pack(ids, lengths, codes)
            row = [part, held[0][1], [h[0] for h in held], [h[1] for h in held], [h[2] for h in held], checkpoints.tolist(), len(ids), bits]
            return pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(row, TYPES, strict=True)], names=NAMES)

        for batch in batches:
            for p, doc, start, n, ids in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if held and (p != part or size + n > SEGMENT_IDS):
                    yield flush()
                    held, size = [], 0
                part = p
                held.append((doc, bases[p] + start, n, ids))
                size += n
        if held:
            yield flush()

    tokens.mapInArrow(run, FILE_SCHEMA).write.partitionBy("part").parquet(f"{path}/segments")


NAMES = ["part", "first_start", "doc_ids", "starts", "counts", "checkpoints", "n_ids", "bits"]
_LONGS = pa.list_(pa.int64())
TYPES = [pa.int32(), pa.int64(), _LONGS, _LONGS, _LONGS, _LONGS, pa.int64(), pa.binary()]


def read_codebook(spark: SparkSession, path: str, vocabulary_size: int = 49408) -> np.ndarray:
    lengths = np.zeros(vocabulary_size, np.uint8)
    for r in spark.read.schema("id int, length int").parquet(f"{path}/codebook").collect():
        lengths[r["id"]] = r["length"]
    return lengths


def read_ids(spark: SparkSession, path: str, digest: bool = False) -> DataFrame:
    """Rows (doc_id, start, n_tokens, ids array<int>) of a written folder, or ids_crc32 in place of ids."""
    ship_package(spark)
    lengths = read_codebook(spark, path)
    kind = "ids_crc32 long" if digest else "ids array<int>"

    def run(batches):
        table = decode_table(lengths, canonical_codes(lengths))
        for batch in batches:
            for docs, starts, counts, checkpoints, n, bits in zip(*(batch.column(k).to_pylist() for k in ("doc_ids", "starts", "counts", "checkpoints", "n_ids", "bits")), strict=True):
                ids = unpack(bits, checkpoints, n, table)
                ends = np.cumsum(counts)
                each = [ids[e - c : e] for e, c in zip(ends, counts, strict=True)]
                last = pa.array([crc(x) for x in each], pa.int64()) if digest else pa.array([x.tolist() for x in each], pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(starts, pa.int64()), pa.array(counts, pa.int64()), last], names=["doc_id", "start", "n_tokens", kind.split()[0]])

    segments = spark.read.schema(FILE_SCHEMA).parquet(f"{path}/segments")
    return segments.select("doc_ids", "starts", "counts", "checkpoints", "n_ids", "bits").mapInArrow(run, f"doc_id long, start long, n_tokens long, {kind}")


def round_trip(docs: DataFrame, vocabulary: str, end_id: int = 2) -> DataFrame:
    """Write documents' ids to a fresh shared folder and read back a digest of each document."""
    spark = docs.sparkSession
    path = fresh_path(spark, "token-files")
    write_ids(docs, path, vocabulary, end_id)
    return read_ids(spark, path, digest=True)
