"""Exact Jaccard join of word shingles by parity sketches, pigeonholed by size band, verified, and joined into components.

Each shingle toggles one bit of a document's sketch, so the Hamming distance of two sketches never exceeds the
symmetric difference of their sets. At similarity 0.8 sets of sizes a and b differ in at most (a + b) / 9 shingles,
a quarter of either. A band of sizes cuts its sketches into p parts; two linked documents then agree on at least
p - a/4 parts, so they must share one of the first a/4 + 1 parts of each, in any order that depends on the part's
number and bits alone. The order takes parts with many set bits first, which chance agreement hardly ever meets.
Both bounds also hold for what is left of the sets when any fixed set of shingles is taken out of all of them.

Keys travel packed, a few bytes each, and once for each block of rows that shares them. Documents that meet in a part
are not paired with each other but with the first of them; pairs whose whole sketches lie near enough are verified
on whole sets, and links make components. Where documents of different components still meet, their whole sketches
are compared with each other in blocks and only near ones become pairs. The documents of leads that more than CROWD
meet, which passages common to unrelated texts bring together, are sketched anew without the shingles that more
than CROWD components hold, and meet again. So groups of copies cost a pair a document, and no link
between different texts is lost.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, release, ship_package

from .components import extend

WORDS, PERCENT = 5, 80
BAND_RATIO = 1.6
LEAST_PARTS, PART_BITS = 64, 20
CROWD, BLOCK = 1 << 14, 1 << 12
BLOCK_ROWS, BLOCK_KEYS = 1 << 15, 1 << 21  # rows of a task whose keys are sent together; a row's place takes two bytes
KEY_BITS, BUCKET_BYTES = 48, 32 << 20
SIEVE = 1 << 20
BASE = np.uint64(0x9E3779B97F4A7C15)  # odd, so that it has an inverse modulo 2**64
BLOCK_BYTES = 1 << 20
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.cumprod(out, dtype=np.uint64)


_POWERS: dict[str, np.ndarray] = {}


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n:
        size = max(n, BLOCK_BYTES + (BLOCK_BYTES >> 1))
        _POWERS["up"], _POWERS["down"] = _powers(int(BASE), size), _powers(pow(int(BASE), -1, 1 << 64), size)
    return _POWERS["up"], _POWERS["down"]


def shingle_sets(texts: list, words: int = WORDS) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text; texts are hashed together in blocks of BLOCK_BYTES."""
    out: list[np.ndarray] = []
    block: list[bytes] = []
    size = 0
    for t in texts:
        raw = (t or "").encode("utf-8")
        if block and size + len(raw) > BLOCK_BYTES:
            out += _block_sets(block, words)
            block, size = [], 0
        block.append(raw)
        size += len(raw) + 1
    return out + (_block_sets(block, words) if block else [])


def _block_sets(block: list[bytes], words: int) -> list[np.ndarray]:
    raw = _LOWER[np.frombuffer(b" ".join(block) + b" ", np.uint8)]
    space = _SPACE[raw]
    edge = np.flatnonzero(np.diff(space.astype(np.int8), prepend=1))  # word starts and ends in turn
    starts, ends = edge[0::2], edge[1::2]
    up, down = _tables(len(raw) + 1)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], dtype=np.uint64)])
    word = mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    after = np.cumsum([len(b) + 1 for b in block])
    cut = np.searchsorted(starts, after)
    rolled = np.zeros(max(0, len(word) - words + 1), np.uint64)
    for k in range(words):
        rolled += mix(word[k : k + len(rolled)] + np.uint64(k + 1)) * np.uint64(2 * k + 3)
    rolled = mix(rolled)
    sets, lo = [], 0
    for hi in cut.tolist():
        if hi - lo >= words:
            sets.append(np.unique(rolled[lo : hi - words + 1]))
        elif hi > lo:
            whole = np.array([hi - lo], np.uint64)
            for k in range(lo, hi):
                whole = mix(whole * BASE + word[k])
            sets.append(whole)
        else:
            sets.append(np.zeros(0, np.uint64))
        lo = hi
    return sets


def band_of(size: int) -> int:
    band, top = 0, 8
    while size > top:
        band, top = band + 1, int(top * BAND_RATIO)
    return band


def band_top(band: int) -> int:
    top = 8
    for _ in range(band):
        top = int(top * BAND_RATIO)
    return top


def part_keys(hashes: np.ndarray, size: int | None = None, percent: int = PERCENT) -> np.ndarray:
    """The keys under which a document may meet any document that it is linked with.

    size: of the whole set, where hashes leave out shingles that are left out of every set.
    """
    a = len(hashes) if size is None else size
    if not a:
        return np.zeros(0, np.int64)
    differ = a * (100 - percent) // percent  # parts that a linked document's sketch may miss: the symmetric difference
    keys = []
    for band in sorted({band_of(a), band_of(a * 100 // percent)}):
        top, salt = band_top(band), np.uint64((band + 1) * int(BASE) % (1 << 64))
        parts = max(LEAST_PARTS, 5 * (top * (100 - percent) // percent + 1) // 4)
        part = (hashes >> np.uint64(32)) % np.uint64(parts)
        bit = (part << np.uint64(PART_BITS)) | (hashes & np.uint64((1 << PART_BITS) - 1))
        bit, times = np.unique(bit, return_counts=True)
        bit = bit[times % 2 == 1]
        part = (bit >> np.uint64(PART_BITS)).astype(np.int64)
        first = np.flatnonzero(np.diff(part, prepend=-1))
        value = np.add.reduceat(mix(bit + salt), first) if len(bit) else np.zeros(0, np.uint64)
        bits = np.diff(np.append(first, len(bit)))
        value = mix(value)
        order = np.lexsort((value, -bits))[: differ + 1]
        value = value[order]
        if len(value) < min(differ + 1, parts):  # empty parts come last in the order
            empty = np.setdiff1d(np.arange(parts), part)
            coded = np.sort(mix(mix(empty.astype(np.uint64) + np.uint64(1)) + salt))
            value = np.concatenate([value, coded[: differ + 1 - len(value)]])
        keys.append(value.view(np.int64))
    return np.concatenate(keys)


def sketch(hashes: np.ndarray) -> bytes:
    """Parity of the shingles at each bit; a power of two of bits, at least eight a shingle and 64."""
    bits = max(64, 8 << max(0, len(hashes) - 1).bit_length())
    return np.packbits(np.bincount((hashes & np.uint64(bits - 1)).astype(np.int64), minlength=bits).astype(np.uint8) & 1).tobytes()


def hamming(x: bytes, y: bytes) -> int:
    """Distance of two sketches; the longer is folded onto the length of the shorter, which keeps parities."""
    if len(x) > len(y):
        x, y = y, x
    folded = np.bitwise_xor.reduce(np.frombuffer(y, np.uint64).reshape(-1, len(x) // 8), axis=0)
    return int(np.bitwise_count(folded ^ np.frombuffer(x, np.uint64)).sum())


def digest(hashes: np.ndarray) -> bytes:
    """128 bits that tell two different shingle sets apart as surely as 64-bit hashes tell shingles."""
    sums = [mix(hashes ^ np.uint64(k)).sum(dtype=np.uint64) for k in (0x2545F4914F6CDD1D, 0x9E6C63D0876A9A47)]
    return np.array(sums, "<u8").tobytes()


FOUND = "row long, doc long, n int, sketch binary, digest binary, bucket int, blob binary, lead long, members array<long>"
_FOUND = pa.schema([("row", pa.int64()), ("doc", pa.int64()), ("n", pa.int32()), ("sketch", pa.binary()), ("digest", pa.binary()), ("bucket", pa.int32()), ("blob", pa.binary()), ("lead", pa.int64()), ("members", pa.list_(pa.int64()))])


def _part(rows: int, **columns) -> pa.RecordBatch:
    """Rows of FOUND with some columns, the others null."""
    return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(rows, f.type) for f in _FOUND], schema=_FOUND)


def _groups(key: np.ndarray, row: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(place of each key's first row in the order returned, that order, the distinct pairs of a key's first row and another)."""
    order = np.lexsort((row, key))
    key, row = key[order], row[order]
    new = np.diff(key, prepend=~key[:1]) != 0
    first = np.flatnonzero(new)
    lead = row[first[np.cumsum(new) - 1]] if len(row) else row
    pairs = np.stack([lead, row])[:, lead != row]
    return first, order, np.unique(pairs, axis=1) if pairs.shape[1] else pairs


def _pack(key: np.ndarray, row: np.ndarray, base: int) -> bytes:
    """Ascending keys as byte planes of the steps between them, with rows of one block as two bytes each."""
    step = np.diff(key >> np.uint64(64 - KEY_BITS), prepend=np.uint64(0)).astype("<u8")
    planes = step.view(np.uint8).reshape(-1, 8)[:, : KEY_BITS // 8].T.tobytes()
    return np.array([base, len(key)], "<i8").tobytes() + planes + (row - base).astype("<u2").view(np.uint8).reshape(-1, 2).T.tobytes()


def _unpack(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    base, n = np.frombuffer(blob, "<i8", 2)
    wide = np.zeros((n, 8), np.uint8)
    wide[:, : KEY_BITS // 8] = np.frombuffer(blob, np.uint8, n * KEY_BITS // 8, 16).reshape(-1, n).T
    row = np.frombuffer(blob, np.uint8, 2 * n, 16 + n * KEY_BITS // 8).reshape(2, n).T.copy().view("<u2")[:, 0]
    return np.cumsum(wide.view("<u8")[:, 0], dtype=np.uint64), base + row.astype(np.int64)


class _Block:
    """Sets of consecutive rows of a task: their keys go out packed by bucket, each key with its first row alone."""

    def __init__(self, buckets: int):
        self.buckets, self.keys, self.rows, self.size = buckets, [], [], 0

    def add(self, row: int, keys: np.ndarray) -> None:
        self.keys.append(keys.view(np.uint64))
        self.rows.append(row)
        self.size += len(keys)

    @property
    def full(self) -> bool:
        return self.size > BLOCK_KEYS or len(self.rows) >= BLOCK_ROWS

    def batches(self):
        if self.size:
            key, row = np.concatenate(self.keys), np.repeat(np.array(self.rows, np.int64), [len(k) for k in self.keys])
            first, order, pairs = _groups(key, row)
            key, row = key[order[first]], row[order[first]]
            edge = np.searchsorted((key >> np.uint64(32)) * np.uint64(self.buckets) >> np.uint64(32), np.arange(self.buckets + 1))
            some = [b for b in range(self.buckets) if edge[b] < edge[b + 1]]
            yield _part(len(some), bucket=some, blob=[_pack(key[edge[b] : edge[b + 1]], row[edge[b] : edge[b + 1]], self.rows[0]) for b in some])
            if pairs.shape[1]:
                lead, at = np.unique(pairs[0], return_index=True)
                yield _part(len(lead), lead=lead, members=np.split(pairs[1], at[1:]))
        self.keys, self.rows, self.size = [], [], 0


def sketched(docs: DataFrame, buckets: int) -> DataFrame:
    """FOUND rows of (doc, text): a sketch a row, keys packed by bucket, and lists of rows of one block that meet.

    Rows are numbered by task and place; a row of a null id has its size and no keys.
    """

    def run(batches):
        row, block = TaskContext.get().partitionId() << 33, _Block(buckets)
        for batch in batches:
            for lo in range(0, batch.num_rows, 4096):
                part = batch.slice(lo, 4096)
                sets, ids = shingle_sets(part.column(1).to_pylist()), part.column(0).to_pylist()
                yield _part(len(sets), row=np.arange(row, row + len(sets)), doc=ids, n=[len(x) for x in sets], sketch=[sketch(x) for x in sets], digest=[digest(x) for x in sets])
                for i, x in zip(ids, sets, strict=True):
                    if i is not None and len(x):
                        block.add(row, part_keys(x))
                    row += 1
                    if block.full:
                        yield from block.batches()
        yield from block.batches()

    return docs.select("doc", "text").mapInArrow(run, FOUND)


def rekeyed(sets: DataFrame, buckets: int) -> DataFrame:
    """FOUND rows without sketches of (row, n, hs array<long>), a row's remaining shingles."""

    def run(batches):
        block = _Block(buckets)
        for batch in batches:
            order = np.argsort(batch.column(0).to_numpy(), kind="stable")
            rows, sizes, hs = batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()
            for i in order.tolist():
                if block.rows and rows[i] - block.rows[0] >= BLOCK_ROWS:
                    yield from block.batches()
                block.add(rows[i], part_keys(np.sort(np.array(hs[i], np.int64).view(np.uint64)), sizes[i]))
                if block.full:
                    yield from block.batches()
            yield from block.batches()

    return sets.select("row", "n", "hs").mapInArrow(run, FOUND)


def meetings(found: DataFrame) -> DataFrame:
    """(a, b): the first row of a key and another that has it, rows of different blocks, once a bucket.

    A key that many rows share has reached its bucket once a block.
    """

    def run(table):
        parts = [_unpack(x.as_py()) for x in table.column("blob")]
        _, _, pairs = _groups(np.concatenate([k for k, _ in parts]), np.concatenate([r for _, r in parts]))
        return pa.table({"a": pa.array(pairs[0], pa.int64()), "b": pa.array(pairs[1], pa.int64())})

    return found.where("blob is not null").select("bucket", "blob").groupBy("bucket").applyInArrow(run, "a long, b long")


def met_pairs(found: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(all pairs of rows that meet, those of them that meet in one block), each once, a < b: written."""
    inside = materialize(found.where("lead is not null").select(F.col("lead").alias("a"), F.explode("members").alias("b")).distinct(), "block-pairs")
    return materialize(meetings(found).unionAll(inside).distinct(), "met-pairs"), inside


def fits(a, b):
    """Whether sizes alone allow a link."""
    return (F.least(a, b) * 100).cast("long") >= F.greatest(a, b).cast("long") * PERCENT


def sifted(big: DataFrame, of: str, few: DataFrame, by: str) -> DataFrame:
    """Rows of big that may be among few: those whose key falls into one of SIEVE classes that few's keys need.

    What is sent to all are class numbers, SIEVE at most; a later join leaves no false row.
    """
    sieve = lambda c: F.pmod(F.xxhash64(F.col(c)), F.lit(SIEVE)).cast("int")
    return big.withColumn("sieve", sieve(of)).join(F.broadcast(few.select(sieve(by).alias("sieve")).distinct()), "sieve", "left_semi").drop("sieve")


def near(pairs: DataFrame, sketches: DataFrame) -> DataFrame:
    """The pairs (a, b) that sizes and sketches allow to be linked: written.

    Sizes go first; only the rows of pairs that these leave open send their sketches.
    """

    def run(batches):
        for batch in (whole.slice(lo, 512) for whole in batches for lo in range(0, whole.num_rows, 512)):
            na, nb, sa, sb = (c.to_pylist() for c in batch.columns[2:])
            keep = [(100 + PERCENT) * hamming(x, y) <= (100 - PERCENT) * (m + n) for m, n, x, y in zip(na, nb, sa, sb, strict=True)]
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(keep, pa.bool_())) for c in batch.columns[:2]], names=["a", "b"])

    of = lambda end, frame, c: frame.select(F.col("row").alias(end), F.col(c).alias(c[0] + end))
    sized = pairs.join(of("b", sketches, "n"), "b").join(of("a", sketches, "n"), "a").where(fits(F.col("na"), F.col("nb")))
    sized = materialize(sized.select("a", "b", "na", "nb"), "sized-pairs")
    ends = materialize(sized.select(F.explode(F.array("a", "b")).alias("end")).distinct(), "ends")
    some = sifted(sketches.select("row", "sketch"), "row", ends, "end")
    both = sized.join(of("b", some, "sketch"), "b").join(of("a", some, "sketch"), "a").select("a", "b", "na", "nb", "sa", "sb")
    out = materialize(both.mapInArrow(run, "a long, b long"), "near-pairs")
    release(sized, ends)
    return out


def verified(pairs: DataFrame, sketches: DataFrame, texts: DataFrame) -> DataFrame:
    """The pairs (a, b) whose whole shingle sets are linked; their texts are found by id and told apart by digest. Written."""

    def hash_sets(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 1024):
                part = batch.slice(lo, 1024)
                found = shingle_sets(part.column(1).to_pylist())
                keep = pa.array([digest(x) == d for x, d in zip(found, part.column(2).to_pylist(), strict=True)], pa.bool_())
                yield pa.RecordBatch.from_arrays([part.column(0).filter(keep), pa.array([x.astype("<u8").tobytes() for x in found], pa.binary()).filter(keep)], names=["row", "h"])

    def run(batches):
        for batch in batches:
            keep = []
            for i in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(c)[i].as_buffer(), "<u8") for c in (2, 3))
                if len(x) > len(y):
                    x, y = y, x
                at = np.searchsorted(y, x)
                both = int((y[np.minimum(at, len(y) - 1)] == x).sum()) if len(y) else 0
                keep.append(100 * both >= PERCENT * (len(x) + len(y) - both) and both > 0)
            yield pa.RecordBatch.from_arrays([c.filter(pa.array(keep, pa.bool_())) for c in batch.columns[:2]], names=["a", "b"])

    ends = pairs.select(F.explode(F.array("a", "b")).alias("row")).distinct()
    ends = materialize(ends.join(sketches.select("row", "doc", "digest"), "row"), "ends")
    some = sifted(texts, "doc", ends, "doc").join(ends, "doc").select("row", "text", "digest")
    sets = some.mapInArrow(hash_sets, "row long, h binary").dropDuplicates(["row"])
    of = lambda end: sets.select(F.col("row").alias(end), F.col("h").alias(f"h{end}"))
    links = materialize(pairs.join(of("b"), "b").join(of("a"), "a").select("a", "b", "ha", "hb").mapInArrow(run, "a long, b long"), "links")
    release(ends, pairs)
    return links


def alike(rows: DataFrame, by: str) -> DataFrame:
    """(a, b): rows that share a value with the first row that has it: written. Counted before they meet by value."""
    first = rows.groupBy(by).agg(F.min("row").alias("a"), F.count("*").alias("k")).where("k > 1").select(by, "a")
    return materialize(rows.join(first, by).where("row <> a").select("a", F.col("row").alias("b")), f"same-{by}")


def join(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row.

    Null and empty texts have no shingles and meet nobody. Texts of fewer than five words are one shingle. Rows
    that repeat an id are one document, linked by any of its texts; each shows the size of its own. A null id keeps
    a null component and links nothing. No rows give no rows.
    """
    spark = docs.sparkSession
    ship_package(spark)
    texts = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text"))
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = max(spark.sparkContext.defaultParallelism, -(-size // BUCKET_BYTES))
    found = materialize(sketched(texts, buckets), "sketches")
    sketches = found.where("row is not null").select("row", "doc", "n", "sketch", "digest")
    named = sketches.where("doc is not null")
    tried, inside = met_pairs(found)
    # Rows of one set are linked to its first row, which then stands for them; so are rows of one id.
    twins, repeated = alike(named.where("n > 0").select("row", "digest"), "digest"), alike(named.select("row", "doc"), "doc")
    labels = tried.unionAll(twins).unionAll(repeated).select(F.explode(F.array("a", "b")).alias("doc")).distinct()
    labels = extend(materialize(labels.select("doc", F.col("doc").alias("comp")), "labels"), twins.unionAll(repeated))
    heads = twins.select(F.col("b").alias("row"), F.col("a").alias("head"))
    stands = lambda end: heads.select(F.col("row").alias(end), F.col("head").alias(f"h{end}"))
    single = tried.join(stands("a"), "a", "left").join(stands("b"), "b", "left").select(F.coalesce("ha", "a").alias("x"), F.coalesce("hb", "b").alias("y"))
    single = single.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    labels = extend(labels, verified(near(single, named), named, texts))
    mixed = mixed_lists(tried, inside, labels, named, heads)
    labels = settle(mixed.where(F.col("m") <= CROWD), labels, named, texts)
    crowded = materialize(mixed.where(F.col("m") > CROWD).select("row", "n").distinct().join(labels.withColumnRenamed("doc", "row"), "row"), "crowded")
    if not crowded.isEmpty():
        again = materialize(rekeyed(without_common(crowded, named, texts), buckets), "sketches")
        pairs, inside_again = met_pairs(again)
        labels = extend(labels, verified(near(pairs.join(tried, ["a", "b"], "left_anti"), named), named, texts))
        labels = settle(mixed_lists(pairs, inside_again, labels, named, heads), labels, named, texts)
        release(again, inside_again, pairs)
    release(inside, tried, twins, repeated, mixed, crowded)
    least = labels.join(named.select(F.col("row").alias("doc"), F.col("doc").alias("id")), "doc").groupBy("comp").agg(F.min("id").alias("least"))
    of_row = labels.join(least, "comp").select(F.col("doc").alias("row"), "least")
    out = sketches.select("row", "doc", F.col("n").cast("long").alias("n_shingles")).join(of_row, "row", "left")
    return out.select(F.col("doc").alias("doc_id"), "n_shingles", F.coalesce("least", "doc").alias("component_id"))


def settle(members: DataFrame, labels: DataFrame, named: DataFrame, texts: DataFrame) -> DataFrame:
    """labels after all links among rows of different components that meet in a list.

    First each row tries the nearest one of another component; whatever is near and still apart then is tried in full,
    in the lists that held a near pair at first: components only grow, so that others hold none later. members show
    the components of labels.
    """
    found = materialize(compared(members, False), "near-in-lists")
    if found.isEmpty():
        return labels
    nearest = found.groupBy("b").agg(F.min_by("a", F.struct("h", "a")).alias("a")).select("a", "b")
    before, labels = labels, extend(labels, verified(materialize(nearest, "pairs"), named, texts))
    joined = before.join(labels.withColumnRenamed("comp", "into"), "doc").where("comp <> into").select("comp", "into").distinct()  # whole components join
    again = members.join(found.select("lead").distinct(), "lead", "left_semi").join(materialize(joined, "joined"), "comp", "left")
    again = again.withColumn("comp", F.coalesce("into", "comp")).drop("into")
    pairs = materialize(compared(again, True).select("a", "b").distinct(), "pairs")
    release(found)
    return labels if pairs.isEmpty() else extend(labels, verified(pairs, named, texts))


def mixed_lists(pairs: DataFrame, inside: DataFrame, labels: DataFrame, named: DataFrame, heads: DataFrame) -> DataFrame:
    """(lead, m, row, n, comp, sketch): rows that meet one lead, where components still meet there: written.

    The pairs of a key join all of its rows: those of a block with their first, and the blocks' firsts with the first
    of all. Where one of these pairs lies in two components, all rows that meet its lead, and all that meet these in
    their own block, are compared; rows of one set leave their first alone.
    """
    of = lambda end: labels.select(F.col("doc").alias(end), F.col("comp").alias(f"c_{end}"))
    crossing = materialize(pairs.join(of("b"), "b").join(of("a"), "a").where("c_a <> c_b").select("a").distinct(), "crossing")
    above = pairs.join(crossing.withColumnRenamed("a", "b"), "b", "left_semi").select("a")
    leads = materialize(crossing.unionAll(above).distinct(), "mixed-leads")
    direct = materialize(pairs.join(leads, "a", "left_semi"), "mixed-pairs")
    behind = direct.withColumnRenamed("b", "via").join(inside.withColumnRenamed("a", "via"), "via").select("a", "b")
    members = direct.unionAll(behind).unionAll(leads.select("a", F.col("a").alias("b"))).distinct().select(F.col("a").alias("lead"), F.col("b").alias("row"))
    members = members.join(heads, "row", "left").select("lead", F.coalesce("head", "row").alias("row")).distinct()
    members = materialize(members, "mixed-members")
    sizes = members.groupBy("lead").agg(F.count("*").alias("m")).where("m > 1")
    some = sifted(named.select("row", "n", "sketch"), "row", members, "row")
    each = labels.withColumnRenamed("doc", "row").join(some, "row")  # what a row brings is put together before its lists multiply it
    out = members.join(sizes, "lead").join(each, "row").select("lead", "m", "row", "n", "comp", "sketch")
    out = materialize(out, "mixed-lists")
    release(crossing, leads, direct, members)
    return out


def _nearest(a: np.ndarray, b: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the pairs of each b the one of least (h, a)."""
    order = np.lexsort((a, h, b))
    order = order[np.flatnonzero(np.diff(b[order], prepend=-1 - b[order[:1]]))]
    return a[order], b[order], h[order]


def _near_in_block(table, full: bool):
    """Pairs (lead, a, b, h) of one block whose components differ and whose sketches allow a link; unless full, a document's nearest."""
    doc, n, comp, block = (table.column(c).to_numpy().astype(np.int64) for c in ("row", "n", "comp", "block"))
    raw = table.column("sketch").to_pylist()
    words = min(len(x) for x in raw) // 8
    bits = np.stack([np.bitwise_xor.reduce(np.frombuffer(x, np.uint64).reshape(-1, words), axis=0) for x in raw])
    cross, out = bool((block != block[0]).any()), []
    step = max(1, (1 << 21) // (len(doc) * words))
    for lo in range(0, len(doc), step):
        part = slice(lo, lo + step)
        ok = (comp[part, None] != comp) & (doc[part, None] < doc)
        if cross:
            ok &= block[part, None] != block
        i, j = np.nonzero(ok)
        for at in range(0, len(i), 1 << 20):
            x, y = i[at : at + (1 << 20)] + lo, j[at : at + (1 << 20)]
            h = np.zeros(len(x), np.int64)
            for w in range(words):
                h += np.bitwise_count(bits[x, w] ^ bits[y, w])
            fit = 100 * np.minimum(n[x], n[y]) >= PERCENT * np.maximum(n[x], n[y])
            keep = fit & ((100 + PERCENT) * h <= (100 - PERCENT) * (n[x] + n[y]))
            found = doc[x[keep]], doc[y[keep]], h[keep]
            out.append(found if full else _nearest(*found))
    a, b, h = (np.concatenate([o[k] for o in out] or [np.zeros(0, np.int64)]) for k in range(3))
    if not full:
        a, b, h = _nearest(a, b, h)
    lead = table.column("lead")[0].as_py()
    return pa.table({"lead": np.full(len(a), lead, np.int64), "a": a, "b": b, "h": h.astype(np.int32)})


def compared(members: DataFrame, full: bool) -> DataFrame:
    """Pairs (lead, a, b, h) of rows that meet, from different components and with near sketches, lead by lead in blocks.

    Unless full, only the pair of each b with the nearest a of its block.
    """
    blocks = (F.col("m") / BLOCK).cast("int") + 1
    rows = members.withColumn("block", F.pmod(F.xxhash64("row"), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    rows = rows.select("row", "n", "comp", "sketch", "block", "lead", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))
    return rows.groupBy("lead", "i", "j").applyInArrow(lambda table: _near_in_block(table, full), "lead long, a long, b long, h int")


def without_common(crowded: DataFrame, named: DataFrame, texts: DataFrame) -> DataFrame:
    """(row, n, hs) of crowded rows (row, n, comp) without the shingles that more than CROWD components hold."""

    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 512):
                part = batch.slice(lo, 512)
                sets = shingle_sets(part.column(4).to_pylist())
                sets = [x if digest(x) == d else x[:0] for x, d in zip(sets, part.column(3).to_pylist(), strict=True)]
                at = np.repeat(np.arange(part.num_rows), [len(x) for x in sets])
                hashes = np.concatenate([*sets, np.zeros(0, np.uint64)]).view(np.int64)
                yield pa.RecordBatch.from_arrays([*(part.column(c).take(pa.array(at)) for c in (0, 1, 2)), pa.array(hashes)], names=["row", "n", "comp", "h"])

    rows = crowded.join(named.select("row", "doc", "digest"), "row").join(texts, "doc").select("row", "n", "comp", "digest", "text")
    each = materialize(rows.mapInArrow(run, "row long, n int, comp long, h long").distinct(), "crowded-shingles")
    common = each.select("h", "comp").distinct().groupBy("h").agg(F.count("*").alias("m")).where(F.col("m") > CROWD).select("h")
    left = each.join(common, "h", "left_anti").groupBy("row").agg(F.collect_list("h").alias("hs"))
    sets = crowded.select("row", "n").join(left, "row", "left").select("row", "n", F.coalesce("hs", F.array().cast("array<long>")).alias("hs"))
    sets = materialize(sets, "uncommon-sets")
    release(each)
    return sets
