"""Models against plain versions, and the defined results of odd inputs: null and repeated ids, empty tables, clashing names."""

import math
import struct

import numpy as np
import pytest
import xxhash

from nestpath.llm import chat, neighbours, sharding, suffixes, toxicity


def likelihood(x, y, w, theta, ridge=1e-3):
    """Mean negative log likelihood of the proportional-odds model with the fit's penalty, one row at a time."""
    sig = lambda z: 1 / (1 + math.exp(-max(-40, min(40, z))))
    total = 0.0
    for row, g in zip(x, y, strict=True):
        z = sum(a * b for a, b in zip(row, w, strict=True))
        hi = 1.0 if g == len(theta) else sig(theta[g] - z)
        lo = 0.0 if g == 0 else sig(theta[g - 1] - z)
        total -= math.log(max(hi - lo, 1e-12))
    return total / len(y) + ridge / 2 * sum(a * a for a in w)


def test_ordinal_fit_is_no_worse_than_any_step_away():
    r = np.random.default_rng(2)
    x = r.normal(size=(120, 3))
    y = np.digitize(x @ [1.5, -1.0, 0.0] + r.logistic(size=120), [-0.5, 1.0, 2.0])
    w, theta = toxicity.fit_ordinal(x, y, np.ones(len(y)), 4, 2000)
    best = likelihood(x, y, w, theta)
    assert list(theta) == sorted(theta)
    for k in range(3):
        for step in (-0.05, 0.05):
            moved, at = w.copy(), theta.copy()
            moved[k] += step
            at[k] += step
            assert likelihood(x, y, moved, theta) > best - 1e-4 and likelihood(x, y, w, np.sort(at)) > best - 1e-4


def descend(key, tree):
    """The shard of a key, level by level, by hashing each child's name after the key."""
    draw = lambda name, w: -math.log(((xxhash.xxh64_intdigest(name.encode(), seed=xxhash.xxh64_intdigest(struct.pack("<q", key), seed=42)) >> 11) + 0.5) / (1 << 53)) / w
    alive = {s: (path, w) for s, (path, w) in tree.items() if w > 0}
    total = lambda want: sum(w for path, w in alive.values() if path[: len(want)] == want)
    region = min(dict.fromkeys(p[0] for p, _ in alive.values()), key=lambda n: draw(n, total((n,))))
    racks = dict.fromkeys(p for p, _ in alive.values() if p[0] == region)
    rack = min(racks, key=lambda p: draw("/".join(p), total(p)))
    return min((s for s, (p, _) in alive.items() if p == rack), key=lambda s: draw(f"shard{s}", alive[s][1]))


def test_shards_are_those_of_a_plain_descent(spark):
    tree = sharding.reweighted(sharding.base_tree(24), {3: 0.0, 5: 2.5, 17: 0.25})
    keys = spark.range(-40, 400)
    got = {r["id"]: r["s"] for r in keys.select("id", sharding.shard_of(keys["id"], tree).alias("s")).collect()}
    assert got == {k: descend(k, tree) for k in got}
    none = {s: (p, 0.0) for s, (p, _) in tree.items()}
    assert keys.select(sharding.shard_of(keys["id"], none).alias("s")).where("s is not null").count() == 0


def test_cosine_ties_go_to_smaller_ids_and_short_vectors_count_as_padded(spark):
    rows = [(i, [0.1 * i, 0.3 * i, 0.7 * i]) for i in range(1, 9)] + [(0, [0.1, 0.3, 0.7]), (50, [1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {}
    for r in neighbours.search(df, df.where("vec_id % 50 = 0")).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = r["vec_id"]
    assert got == {0: dict(enumerate([1, 2, 3, 4, 5], 1)), 50: dict(enumerate([0, 1, 2, 3, 4], 1))}
    none = df.where("vec_id is null")
    assert neighbours.search(none, none).count() == 0


def test_hot_buckets_in_blocks_lose_nothing(spark, monkeypatch):
    r = np.random.default_rng(4)
    df = spark.createDataFrame([(i, (v / np.linalg.norm(v)).tolist()) for i, v in enumerate(r.normal(size=(300, 8)))], "vec_id long, embedding array<double>")
    few = lambda: sorted(tuple(x) for x in neighbours.search(df, df.where("vec_id % 50 = 0")).collect())
    want = few()
    monkeypatch.setattr(neighbours, "SPLIT_ROWS", 7)
    assert few() == want


def test_rows_of_one_id_are_cut_apart_whatever_columns_are_called(spark):
    t = "abcdefghij" * 21 + "klm"
    docs = spark.createDataFrame([(1, t, 1, 2), (1, "short", 3, 4), (2, t, 5, 6), (None, t, 7, 8), (3, None, 9, 9)], "doc_id long, text string, suffix_doc int, __spans int")
    got = sorted((r["doc_id"] or 0, r["n_bytes"], r["n_removed"]) for r in suffixes.digests(docs).collect())
    assert got == [(0, 213, 213), (1, 5, 0), (1, 213, 213), (2, 213, 213), (3, 0, 0)]
    left = suffixes.without_repeats(docs)
    assert left.columns == docs.columns and sorted((r["suffix_doc"], r["text"]) for r in left.collect() if r["text"] is not None) == [(1, ""), (3, "short"), (5, ""), (7, "")]


def test_empty_tables_give_no_rows(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, rejected int, grade string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert toxicity.rated(docs, labels).count() == 0
    assert chat.digests(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_pipeline_stages_take_empty_tables(spark):
    import corpus_pipeline as p

    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for name, stage in p.STAGES:
        out = stage(spark, docs, "/root/testdata/sf0.001")
        assert out.count() == 0 and (name == "packing" or out.columns == docs.columns)


@pytest.mark.parametrize("grade", [0, 1])
def test_rated_replaces_clashing_columns(spark, grade):
    docs = spark.createDataFrame([(1, "some text", True, grade), (None, None, False, grade)], "doc_id long, text string, rejected boolean, grade int")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    out = toxicity.rated(docs, labels)
    assert sorted(out.columns) == sorted(["doc_id", "text", "expected_severity", "grade", "rejected"]) and not out.where("rejected").count()
