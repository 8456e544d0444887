"""Repeated substrings by a distributed, common-prefix-aware merge sort of suffixes.

Every ``length``-byte string has one anchor inside it, the first of its GRAM-byte grams with the least hash, so
equal strings have equal anchors at equal places and only suffixes that start at anchors need to be sorted. An
anchor owns the run of strings that it anchors; its suffix reaches to the end of the last of them, and the bytes
before it to the start of the first.

Anchors whose gram occurs once in the corpus are done with. Anchors that agree in all that they own repeat each
other. What is left, one of each kind, is sorted: tasks sort their suffixes into runs, front-code them (each entry
only holds what follows the prefix shared with the entry before) and send them to the part of their gram, where a
loser tree merges the runs. Entries of the tree carry the length of the prefix that they share with the last
winner; a longer shared prefix wins unseen, and equal ones are compared from there on only. The merged order and its
shared lengths, with the same for the bytes before the anchors, give for each place of a string around the anchor
which entries agree there. Grams with more kinds than one part may hold are counted by string hashes instead.
"""

from __future__ import annotations

import hashlib
import struct

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, release, ship_package

from .jaccard import _tables, mix

LENGTH, GRAM = 200, 16
BLOCK_BYTES = 1 << 20
PART_ENTRIES, HOT_KINDS = 20_000, 200_000


def _words(raw: np.ndarray) -> np.ndarray:
    """The eight bytes from each place as one number; raw ends in seven bytes of padding."""
    w = raw.astype(np.uint64)
    for shift in (1, 2, 4):
        w = w[:-shift] | (w[shift:] << np.uint64(8 * shift))
    return w


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    reach = 1
    while 2 * reach <= width:
        x = np.minimum(x[:-reach], x[reach:])
        reach *= 2
    return np.minimum(x[: len(x) - (width - reach)], x[width - reach :]) if width > reach else x


def prefix_hash(raw: np.ndarray) -> np.ndarray:
    up, _ = _tables(len(raw) + 1)
    return np.concatenate([np.zeros(1, np.uint64), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], dtype=np.uint64)])


def range_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    _, down = _tables(len(sums))
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


def anchors(block: list[bytes], length: int = LENGTH) -> tuple[np.ndarray, ...]:
    """(text number, anchor, first and last string start, gram hash, hash of all it owns) of each anchor, places within texts."""
    sizes = np.array([len(b) for b in block], np.int64)
    ends = np.cumsum(sizes)
    raw = np.frombuffer(b"".join(block), np.uint8)
    strings = len(raw) - length + 1
    if strings <= 0 or sizes.max() < length:
        none = np.zeros(0, np.int64)
        return none, none, none, none, none.view(np.uint64), none.view(np.uint64)
    w = _words(np.concatenate([raw, np.zeros(7, np.uint8)]))
    gram = mix(mix(w[: len(raw) - GRAM + 1]) + w[GRAM - 8 : len(raw) - 7] * np.uint64(0x9E3779B97F4A7C15))
    order = (gram & np.uint64(0xFFFFFFFF00000000)) | np.arange(len(gram), dtype=np.uint64)
    at = (_sliding_min(order, length - GRAM + 1) & np.uint64(0xFFFFFFFF)).astype(np.int64)
    start = np.arange(strings)
    text = np.searchsorted(ends, start, side="right")
    inside = start + length <= ends[text]
    start, text, at = start[inside], text[inside], at[inside]
    first = np.flatnonzero((np.diff(at, prepend=-1) != 0) | (np.diff(text, prepend=-1) != 0))
    last = np.append(first[1:], len(start)) - 1
    text, anchor, lo, hi = text[first], at[first], start[first], start[last]
    owned = mix(range_hash(prefix_hash(raw), lo, hi + length) + (anchor - lo).astype(np.uint64) * np.uint64(0xA24BAED4963EE407))
    base = ends[text] - sizes[text]
    return text, anchor - base, lo - base, hi - base, gram[anchor], owned


def _blocks(ids, texts, length: int):
    """Texts as bytes in blocks of about BLOCK_BYTES; longer ones in pieces that overlap by one string less a byte."""
    block, size = [], 0
    for i, t in zip(ids, texts, strict=True):
        raw = (t or "").encode("utf-8")
        for at in range(0, max(1, len(raw) - length + 1), BLOCK_BYTES):
            piece = raw[at : at + BLOCK_BYTES + length - 1]
            if size + len(piece) > BLOCK_BYTES and block:
                yield block
                block, size = [], 0
            block.append((i, at, piece))
            size += len(piece)
    if block:
        yield block


ANCHORS = "g long, c long, doc long, a int, lo int, hi int"


def anchor_table(rows: DataFrame, length: int) -> DataFrame:
    def run(batches):
        for batch in batches:
            for block in _blocks(batch.column(0).to_pylist(), batch.column(1).to_pylist(), length):
                text, a, lo, hi, g, c = anchors([p for _, _, p in block], length)
                doc, base = (np.array([b[k] for b in block], np.int64)[text] for k in (0, 1))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(g.view(np.int64)), pa.array(c.view(np.int64)), pa.array(doc), *(pa.array((x + base).astype(np.int32)) for x in (a, lo, hi))],
                    names=["g", "c", "doc", "a", "lo", "hi"],
                )

    return rows.select("doc", "text").mapInArrow(run, ANCHORS)


# --- sorted runs -----------------------------------------------------------------------------------------------


def shared(x: bytes, y: bytes, known: int = 0) -> int:
    """Length of the common prefix of x and y, whose first ``known`` bytes are known to agree."""
    n = min(len(x), len(y)) - known
    if n <= 0:
        return known
    differ = int.from_bytes(x[known : known + n], "big") ^ int.from_bytes(y[known : known + n], "big")
    return known + n - (differ.bit_length() + 7) // 8


_ENTRY = struct.Struct("<qqHHHH")


def encode_run(entries: list[tuple[bytes, bytes, int, int]]) -> bytes:
    """Front-code entries (suffix, bytes before, gram, kind) that stand in order of their suffixes."""
    out, last = [], b""
    for suffix, before, g, c in entries:
        n = shared(last, suffix)
        out += [_ENTRY.pack(g, c, n, len(suffix) - n, len(before), 0), suffix[n:], before]
        last = suffix
    return b"".join(out)


def decode_run(run: bytes):
    """(suffix, prefix shared with the entry before, bytes before, gram, kind) in order."""
    at, last = 0, b""
    while at < len(run):
        g, c, n, more, left, _ = _ENTRY.unpack_from(run, at)
        at += _ENTRY.size
        last = last[:n] + run[at : at + more]
        yield last, n, run[at + more : at + more + left], g, c
        at += more + left


class LoserTree:
    """Merges sorted runs; yields entries with the prefix that each shares with the one before.

    A node keeps the run that lost there and the prefix it shares with the winner that passed. Two candidates that
    share different lengths with the last winner are told apart by these alone; equal lengths are compared from
    there on, and the comparison's own result is kept with the loser.
    """

    def __init__(self, runs):
        self.runs = [iter(r) for r in runs]
        self.compared = 0  # bytes' comparisons made
        self.size = max(1, len(self.runs))
        self.heads: list = [next(r, None) for r in self.runs] + [None] * (self.size - len(self.runs))
        self.lcp = [0] * self.size
        self.losers = [0] * self.size
        self.winner = self._build(1)

    def _build(self, node: int) -> int:
        if node >= self.size:
            return node - self.size
        won, lost = self._play(self._build(2 * node), self._build(2 * node + 1))
        self.losers[node] = lost
        return won

    def _play(self, i: int, j: int) -> tuple[int, int]:
        x, y = self.heads[i], self.heads[j]
        if x is None or y is None:
            return (i, j) if y is None else (j, i)
        if self.lcp[i] != self.lcp[j]:
            return (i, j) if self.lcp[i] > self.lcp[j] else (j, i)
        known = self.lcp[i]
        self.compared += 1
        n = shared(x[0], y[0], known)
        first = x[0][n:] <= y[0][n:]
        won, lost = (i, j) if first else (j, i)
        self.lcp[lost] = n
        return won, lost

    def __iter__(self):
        while self.heads[self.winner] is not None:
            w = self.winner
            suffix, _, before, g, c = self.heads[w]
            yield suffix, self.lcp[w], before, g, c
            self.heads[w] = nxt = next(self.runs[w], None)
            self.lcp[w] = nxt[1] if nxt is not None else 0
            node = (w + self.size) // 2
            while node:
                w, self.losers[node] = self._play(w, self.losers[node])
                node //= 2
            self.winner = w


def agreeing(entries, length: int = LENGTH) -> list[tuple[int, int, int, int]]:
    """(gram, kind, least, greatest) distances from string start to anchor at which an entry's string repeats.

    entries: (suffix, shared prefix, before, gram, kind) in order of suffix. At distance d a string is the last d
    bytes before the anchor and the first length - d after it; entries agree if they are in one class of each.
    """
    rows = list(entries)
    n = len(rows)
    if n < 2:
        return []
    right = np.array([r[1] for r in rows], np.int64)
    right[0] = 0
    reach, behind = np.array([len(r[0]) for r in rows]), np.array([len(r[2]) for r in rows])
    group = np.cumsum(right < GRAM)
    # The same order for the bytes before anchors, read backwards within each gram's group.
    back = [r[2][::-1] for r in rows]
    order = sorted(range(n), key=lambda i: (group[i], back[i]))
    left = np.full(n, -1, np.int64)
    for p in range(1, n):
        if group[order[p]] == group[order[p - 1]]:
            left[p] = shared(back[order[p - 1]], back[order[p]])
    order = np.array(order)
    repeats = np.zeros((n, length - GRAM + 1), bool)
    for d in range(length - GRAM + 1):
        has = np.flatnonzero((behind >= d) & (reach >= length - d))
        if len(has) < 2:
            continue
        of_left = np.empty(n, np.int64)
        of_left[order] = np.cumsum(left < d)
        both = of_left[has] * (n + 1) + np.cumsum(right < length - d)[has]
        _, at, times = np.unique(both, return_inverse=True, return_counts=True)
        repeats[has[times[at] > 1], d] = True
    out = []
    for i in np.flatnonzero(repeats.any(axis=1)):
        steps = np.flatnonzero(np.diff(np.concatenate([[0], repeats[i].astype(np.int8), [0]])))
        out += [(rows[i][3], rows[i][4], int(a), int(b) - 1) for a, b in zip(steps[::2], steps[1::2], strict=True)]
    return out


# --- the whole -------------------------------------------------------------------------------------------------


def _examined(rows: DataFrame, kinds: DataFrame, length: int) -> DataFrame:
    """(g, c, near, far): distances at which one of several kinds of a gram repeats another."""
    hot = F.col("k") > HOT_KINDS
    todo = kinds.where("k > 1").select("rep.*", "g", "c", hot.alias("hot"))
    todo = materialize(todo, "suffixes-to-sort")
    count = todo.where("not hot").count()
    parts = max(1, -(-count // PART_ENTRIES))
    wanted = todo.groupBy("doc").agg(F.collect_list(F.struct("g", "c", "a", "lo", "hi", "hot")).alias("xs"))
    source = rows.join(wanted, "doc").select("text", "xs")

    def to_runs(batches):
        held: dict[int, list] = {}
        size = 0

        def flush():
            parts_now = sorted(held)
            runs = [encode_run(sorted(held[p])) for p in parts_now]
            return pa.RecordBatch.from_arrays([pa.array(parts_now, pa.int32()), pa.array(runs, pa.binary())], names=["part", "run"])

        for batch in batches:
            for text, xs in zip(batch.column(0), batch.column(1), strict=True):
                raw = (text.as_py() or "").encode("utf-8")
                for x in xs.as_py():
                    if not x["hot"]:
                        entry = raw[x["a"] : x["hi"] + length], raw[x["lo"] : x["a"]], x["g"], x["c"]
                        held.setdefault(x["g"] % parts, []).append(entry)
                        size += 400
                if size > 24 << 20:
                    yield flush()
                    held, size = {}, 0
        if held:
            yield flush()

    def merge(key, table):
        runs = (decode_run(x.as_py()) for x in table.column("run"))
        found = agreeing(LoserTree(runs), length)
        return pa.table({n: pa.array([f[k] for f in found], t) for k, (n, t) in enumerate((("g", pa.int64()), ("c", pa.int64()), ("near", pa.int32()), ("far", pa.int32())))})

    runs = source.mapInArrow(to_runs, "part int, run binary")
    out = runs.groupBy("part").applyInArrow(merge, "g long, c long, near int, far int")
    if count == todo.count():
        return out

    def to_strings(batches):
        for batch in batches:
            for text, xs in zip(batch.column(0), batch.column(1), strict=True):
                raw = np.frombuffer((text.as_py() or "").encode("utf-8"), np.uint8)
                for x in xs.as_py():
                    if x["hot"]:
                        start = np.arange(x["lo"], x["hi"] + 1)
                        sums = prefix_hash(raw[x["lo"] : x["hi"] + length])
                        h = range_hash(sums, start - x["lo"], start - x["lo"] + length)
                        n = len(start)
                        yield pa.RecordBatch.from_arrays([pa.array(np.full(n, x["g"])), pa.array(np.full(n, x["c"])), pa.array((x["a"] - start).astype(np.int32)), pa.array(h.view(np.int64))], names=["g", "c", "d", "h"])

    strings = materialize(source.where(F.exists("xs", lambda x: x["hot"])).mapInArrow(to_strings, "g long, c long, d int, h long"), "hot-strings")
    again = strings.groupBy("g", "d", "h").agg(F.count("*").alias("n")).where("n > 1").select("g", "d", "h")
    return out.unionAll(strings.join(again, ["g", "d", "h"], "left_semi").select("g", "c", F.col("d").alias("near"), F.col("d").alias("far")))


def spans(rows: DataFrame, length: int = LENGTH) -> DataFrame:
    """(doc, spans array<struct<start, stop>>): byte ranges covered by strings that start anywhere else, not yet united.

    rows: (doc, text). Documents without a repeat have no row.
    """
    found = materialize(anchor_table(rows, length), "anchors")
    repeated = found.groupBy("g").agg(F.count("*").alias("n")).where("n > 1").select("g")
    every, found = found, materialize(found.join(repeated, "g", "left_semi"), "repeated-anchors")
    release(every)
    kinds = found.groupBy("g", "c").agg(F.count("*").alias("n"), F.min(F.struct("doc", "a", "lo", "hi")).alias("rep"))
    ks = kinds.groupBy("g").agg(F.count("*").alias("k"))
    kinds = materialize(kinds.join(ks, "g"), "anchor-kinds")
    same = found.join(kinds.where("n > 1").select("g", "c"), ["g", "c"], "left_semi").select("doc", F.col("lo").alias("start"), (F.col("hi") + length).alias("stop"))
    lone = kinds.where("n = 1 and k > 1").select("g", "c", "rep.doc", "rep.a")
    some = _examined(rows, kinds, length).join(lone, ["g", "c"]).select("doc", (F.col("a") - F.col("far")).alias("start"), (F.col("a") - F.col("near") + length).alias("stop"))
    # Written, so that the exchanges of the sort are gone before texts are exchanged again.
    return materialize(same.unionAll(some).groupBy("doc").agg(F.collect_list(F.struct("start", "stop")).alias("spans")), "spans")


SIEVE = 1 << 20


def _keyed(docs: DataFrame, id_col: str, text_col: str, name: str = "doc") -> DataFrame:
    """docs with a key of each (id, text): the id, or a negative number from both where the id is null or may repeat.

    Whether an id may repeat is told by its class among SIEVE; the classes of those that do, at most SIEVE numbers,
    are sent to all.
    """
    own, other = F.col(id_col).cast("long"), f"{name}_class"
    sieve = F.pmod(F.xxhash64(own), F.lit(SIEVE)).cast("int")
    ids = docs.where(own.isNotNull()).groupBy(own.alias("i")).agg(F.count("*").alias("n")).where("n > 1")
    many = F.broadcast(ids.select(F.pmod(F.xxhash64("i"), F.lit(SIEVE)).cast("int").alias(other)).distinct())
    marked = F.xxhash64(own, text_col).bitwiseOR(F.lit(-(1 << 63)))
    return docs.join(many, sieve == F.col(other), "left").withColumn(name, F.when(F.col(other).isNotNull() | own.isNull(), marked).otherwise(own)).drop(other)


def _fresh(docs: DataFrame, name: str) -> str:
    """A column name that docs does not have."""
    while any(c.lower().startswith(name) for c in docs.columns):
        name += "_"
    return name


def united(found) -> list[tuple[int, int]]:
    """Maximal runs of overlapping or touching ranges."""
    out: list[list[int]] = []
    for a, b in sorted((s["start"], s["stop"]) for s in (() if found is None else found)):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def kept(raw: bytes, runs: list[tuple[int, int]]) -> bytes:
    at, out = 0, []
    for a, b in runs:
        out.append(raw[at:a])
        at = b
    return b"".join(out) + raw[at:]


def _removed(docs: DataFrame, fn, schema: str, length: int, id_col: str, text_col: str) -> DataFrame:
    """fn(text, spans) columns after doc id for every row of docs."""
    ship_package(docs.sparkSession)
    rows = _keyed(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")), "id", "text")
    return rows.join(spans(rows.select("doc", "text"), length), "doc", "left").select("id", "text", "spans").mapInArrow(fn, schema)


def digests(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row.

    Null and empty texts have no bytes; texts shorter than ``length`` lose none. Rows that
    repeat an id are documents of their own. No rows give no rows.
    """

    def run(batches):
        for batch in batches:
            rows = []
            for i in range(batch.num_rows):
                raw = (batch.column(1)[i].as_py() or "").encode("utf-8")
                runs = united(batch.column(2)[i].as_py())
                rows.append((batch.column(0)[i].as_py(), len(raw), sum(b - a for a, b in runs), len(runs), hashlib.sha256(kept(raw, runs)).hexdigest()))
            if rows:
                kinds = [pa.int64()] * 4 + [pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return _removed(docs, run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string", length, id_col, text_col)


def without_repeats(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with the repeated bytes taken out of their texts; characters that a cut leaves broken go with it.

    Other columns stay; ``n_chars``, where there is one, counts the new text. A null text stays null.
    """
    ship_package(docs.sparkSession)
    key, marks = _fresh(docs, "suffix_doc"), _fresh(docs, "suffix_spans")
    rows = _keyed(docs, id_col, text_col, key)
    found = spans(rows.select(F.col(key).alias("doc"), F.col(text_col).alias("text")), length).withColumnsRenamed({"doc": key, "spans": marks})

    @F.pandas_udf("string")
    def cut(texts, all_spans):
        import pandas as pd

        return pd.Series([t if t is None or s is None or not len(s) else kept(t.encode("utf-8"), united(s)).decode("utf-8", "ignore") for t, s in zip(texts, all_spans, strict=True)], dtype=object)

    out = rows.join(found, key, "left").withColumn(text_col, cut(F.col(text_col), F.col(marks)))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length(text_col).cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)
