"""Hierarchical weighted hash tree: a row descends region, rack and shard levels by weighted hash draws.

At each level every child draws -ln(u) / weight with u hashed from (row key, child name), and the smallest draw
wins. A draw depends on that child alone, so a changed weight moves rows only into or out of its own subtree, and
a new subtree takes rows only into itself. Trees are described by their leaves; weights add up towards the root.
"""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize

Tree = dict[int, tuple[tuple[str, ...], float]]
RACKS, SHARDS_A_RACK = 3, 4


def base_tree(shards: int, racks: int = RACKS, per_rack: int = SHARDS_A_RACK) -> Tree:
    """Leaves 0..shards-1, filled rack by rack and region by region, of weight 1 each."""
    return {s: ((f"region{s // (racks * per_rack)}", f"rack{s // per_rack}"), 1.0) for s in range(shards)}


def grown(tree: Tree, weight: float = 1.0) -> Tree:
    """One more shard, in a region of its own: the rows that move all move into it."""
    new = max(tree, default=-1) + 1
    return {**tree, new: ((f"region+{new}", f"rack+{new}"), weight)}


def reweighted(tree: Tree, weights: dict[int, float]) -> Tree:
    return {s: (path, weights.get(s, w)) for s, (path, w) in tree.items()}


def _draw(key: Column, name: str, weight: float) -> Column:
    bits = F.shiftrightunsigned(F.xxhash64(key, F.lit(name)), 11)
    return -F.log((bits.cast("double") + 0.5) / float(1 << 53)) / weight


def _winner(key: Column, options: list[tuple[str, float, int]]) -> Column:
    """The number of the option with the smallest draw; ties go to the smaller number."""
    if len(options) == 1:
        return F.lit(options[0][2])
    return F.array_min(F.array(*(F.struct(_draw(key, name, w).alias("d"), F.lit(n).alias("n")) for name, w, n in options)))["n"]


def shard_of(key: Column, tree: Tree) -> Column:
    """The shard that a key descends to. A null key hashes as such and so goes to one shard; no weight gives null.

    The winners of all racks stand in an array and the rack's number picks one, and so on up: each draw is one
    term of one expression, which stays small enough to be compiled.
    """
    if not any(w > 0 for _, w in tree.values()):
        return F.lit(None).cast("int")
    levels: dict[str, dict[str, list[int]]] = defaultdict(lambda: defaultdict(list))
    for s, ((region, rack), w) in tree.items():
        if w > 0:
            levels[region][rack].append(s)
    weight = lambda shards: sum(tree[s][1] for s in shards)
    shard_winners, rack_winners, regions, rack_no = [], [], [], 0
    for region, racks in levels.items():
        inner = []
        for rack, shards in racks.items():
            inner.append((f"{region}/{rack}", weight(shards), rack_no))
            shard_winners.append(_winner(key, [(f"shard{s}", tree[s][1], s) for s in shards]))
            rack_no += 1
        regions.append((region, sum(w for _, w, _ in inner), len(regions)))
        rack_winners.append(_winner(key, inner))
    rack = F.get(F.array(*rack_winners), _winner(key, regions))
    return F.get(F.array(*shard_winners), rack).cast("int")


def assign(docs: DataFrame, tree: Tree, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot, grown_shard) of every row.

    ``slot`` counts a shard's rows in order of document id, from 0 without gaps: rows are numbered inside
    (range partition, shard) and moved on by prefix sums of those counts, so that no task holds a whole shard.
    Null text has size 8 and the crc of nothing; repeated ids keep a slot each; no rows give no rows.
    """
    key, text = F.col("doc_id"), F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).select(
        "doc_id",
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text.cast("binary")).cast("long").alias("text_crc32"),
        shard_of(key, tree).alias("shard"),
        shard_of(key, grown(tree)).alias("grown_shard"),
    )
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text_crc32", "size")
    rows = materialize(rows.withColumn("part", F.spark_partition_id()), "shards")
    counts = rows.groupBy("part", "shard").agg(F.count("*").alias("n"))  # a row a partition and shard
    before = Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("part", "shard", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = Window.partitionBy("part", "shard").orderBy("doc_id", "text_crc32", "size")
    slots = rows.withColumn("at", F.row_number().over(inside) - 1).join(counts, ["part", "shard"])
    return slots.select("doc_id", "size", "text_crc32", "shard", (F.col("before") + F.col("at")).cast("long").alias("slot"), "grown_shard")
