"""Spark plans on small tables: every engine gives the same answer, and the registered SQL agrees."""

import os

import duckdb
import pytest

DATA = "/root/testdata/sf0.001"


def rows(df, cols):
    return sorted((tuple(str(r[c]) for c in cols) for r in df.collect()), key=repr)


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for f in os.listdir(DATA):
        c.execute(f"create view {f.split('.')[0]} as select * from '{DATA}/{f}'")
    return c


@pytest.mark.parametrize("name", ["ns4", "ns4_sequential", "ns4_enumerate", "ns4_spec20", "ns4_prescan", "ns4_bounded", "dp3", "xm2", "xm3_spec40", "xm1_jvm_fold", "xm3_relational", "dialogue_user_text", "stream_out_of_order_chunks", "li3", "library_labelled_learned", "feed_entry_id_dom", "set_trade_20", "feasible_running_example", "udtf_path_matches", "learned_edges_pages", "stream_tumbling", "join_asof"])
def test_query_equals_its_sql(spark, db, name):
    import __spark_entry__ as e

    df = e.queries()[name](spark, DATA)
    got = db.execute(e.oracle_sql()[name])
    cols = [x[0] for x in got.description]
    want = sorted((tuple(str(v) for v in r) for r in got.fetchall()), key=repr)
    assert rows(df, cols) == want


@pytest.mark.parametrize("name", ["set_trade_20_tests", "set_trade_80_tests"])
def test_sets_with_predicates_equal_their_sql(spark, db, name):
    import __spark_entry__ as e

    got = {(r["query"], r["matches"]) for r in e.queries()[name](spark, DATA).collect()}
    plain = {(r["query"], r["matches"]) for r in e.queries()[name.removesuffix("_tests")](spark, DATA).collect()}
    assert got == set(db.execute(e.oracle_sql()[name]).fetchall()) and len(got - plain) > 5


@pytest.mark.parametrize("family", ["flatrows", "catalog", "pages"])
def test_sets_with_predicates_equal_the_sequential_engine(spark, family):
    from nestpath.operators.paths import generate
    from nestpath.plans.paths_catalogue import P_TEST, query_set
    from nestpath.sources.builders import grammar

    counts = lambda mode: {(r["query"], r["matches"]) for r in query_set(spark, DATA, family, 20, P_TEST, mode).collect()}
    assert sum("[" in q for q in generate(grammar(family), 20, 20, p_test=P_TEST)) > 0
    assert counts("auto") == counts("sequential")


@pytest.mark.parametrize("name", ["dp1", "dp4"])
def test_replicated_catalog_counts_are_multiples(spark, db, name):
    import __spark_entry__ as e

    counts = lambda n: {r["value"]: r["matches"] for r in e.queries()[n](spark, DATA).collect()}
    many = counts(f"{name}_replicated_4")
    assert many == {v: 4 * m for v, m in counts(name).items()} == dict(db.execute(e.oracle_sql()[f"{name}_replicated_4"]).fetchall())


def test_bench_runs_over_core_counts(monkeypatch):
    import bench

    monkeypatch.setattr(bench, "measured", lambda sf_dir, cpus, names, runs: {n: 8.0 / cpus if n == "ns4" else 8.0 for n in names})
    got = bench.scaling("/root/testdata/sf0.001", [1, 2, 4], ("ns4", "ns4_sequential"))
    assert [r["cpus"] for r in got] == [1, 2, 4] and [r["speedup"] for r in got] == [{"ns4": k, "ns4_sequential": 1.0} for k in (1.0, 2.0, 4.0)]
    assert [r["over_sequential"] for r in got] == [{"ns4": k} for k in (1.0, 2.0, 4.0)]


def test_recursive_pages(spark):
    import __spark_entry__ as e

    assert sum(r["matches"] for r in e.queries()["xm3_recursive"](spark, DATA).collect()) == 369


def test_pruning_never_starts_with_more_paths(spark):
    from nestpath.operators import measure
    from nestpath.operators.engine import PathEngine
    from nestpath.plans.paths_catalogue import WORKLOADS, chunks
    from nestpath.sources.builders import grammar

    parts = chunks(spark, DATA, "pages")
    of = lambda mode: measure.starting_paths(PathEngine([WORKLOADS["xm1"][1]], grammar("pages"), mode).segments(parts)).first()["avg_paths"]
    assert of("pruned") < of("enumerate")


def test_speculation_reports_misses_and_repairs_them(spark):
    from nestpath.operators import measure
    from nestpath.operators.engine import PathEngine
    from nestpath.operators.grammar import from_text
    from nestpath.plans.paths_catalogue import WORKLOADS
    from nestpath.sources import builders as B

    parts = B.document_chunks(B.feed(spark, DATA), 5)
    g = from_text("feed: id entry*; entry: type value props; props: k")
    engine = PathEngine([WORKLOADS["feed_entry_id"][1]], g, "speculative")
    assert engine.matches(parts).count() == 1000
    first = engine.segments(parts)
    m = measure.speculation(first, engine.repaired(parts, first, False)[0]).first()
    assert m["accuracy"] < 1 and 0 < m["redone"] < 1


def test_empty_and_null_documents(spark):
    from nestpath.operators.engine import PathEngine
    from nestpath.sources.builders import document_chunks, grammar

    docs = spark.createDataFrame([(1, None), (2, ""), (3, "<feed><id>1</id></feed>")], "doc_id long, payload string")
    assert PathEngine(["/feed/id"], grammar("feed")).matches(document_chunks(docs, 2)).count() == 1


def test_parts_and_row_groups_follow_the_text(spark, monkeypatch):
    """However long the text, a task sorts and a reader decodes only about PART_CHARS of it at once."""
    import pyarrow as pa
    import pyarrow.parquet as pq

    from nestpath.operators.engine import slices
    from nestpath.plans.scratch import materialize
    from nestpath.sources import builders as B

    monkeypatch.setattr(B, "PART_CHARS", 1 << 16, raising=False)
    chunks = B.fragment_chunks(B.flatrows(spark, DATA), 2, 1 << 12)
    files = [pq.ParquetFile(f.removeprefix("file://")) for f in chunks.inputFiles()]
    groups = [f.metadata.row_group(i).num_rows for f in files for i in range(f.num_row_groups)]
    assert len(files) > 10 and max(groups) <= 16
    text = "".join(r.text for r in chunks.orderBy("chunk_no").collect())
    assert text.startswith("<table><row>") and text.endswith("</row></table>") and text.count("<row>") == spark.read.parquet(f"{DATA}/lineitem.parquet").count()
    one = B.fragment_chunks(B.flatrows(spark, DATA), 1, 1 << 30)
    assert one.count() == 1

    long = spark.range(2000).selectExpr("id", "transform(sequence(1, 200), x -> hash(id, x)) as xs").coalesce(1)
    file = pq.ParquetFile(materialize(long, "long", group_bytes=1 << 16).inputFiles()[0].removeprefix("file://"))
    assert file.num_row_groups > 5
    batch = pa.RecordBatch.from_pydict({"x": ["a" * (1 << 20)] * 20})
    assert [b.num_rows for b in slices([batch])] == [3] * 6 + [2]


def test_chunks_go_to_python_in_small_batches(spark, monkeypatch):
    import pyarrow as pa
    from nestpath.operators import engine
    from nestpath.plans.scratch import materialize

    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    before, long = spark.conf.get(key), spark.range(0, 12, 1, 1).selectExpr("repeat('a', 1 << 20) AS x")
    sizes = long.mapInArrow(lambda bs: (pa.RecordBatch.from_pydict({"n": [b.num_rows]}) for b in bs), "n long")
    assert max(r.n for r in materialize(sizes, "sizes", batch_bytes=1 << 22).collect()) <= 5
    assert spark.conf.get(key) == before

    asked = []
    monkeypatch.setattr(engine, "materialize", lambda df, label, **options: asked.append((label, options.get("batch_bytes"))) or materialize(df, label, **options))
    chunks = spark.createDataFrame([(0, 0, "<a><b>1</b>"), (0, 1, "<b>2</b></a>")], "doc_id long, chunk_no long, text string")
    for mode in ("enumerate", "sequential", "prescan", "speculative"):
        assert engine.PathEngine(["/a/b"], None, mode).matches(chunks).count() == 2
    assert len([x for x in asked if x[0] in ("segments", "tags")]) >= 5 and all(n == engine.BATCH_BYTES for label, n in asked if label in ("segments", "tags"))


def test_late_rows_are_dropped(spark, db):
    from nestpath.plans.catalogue import core_oracles, core_queries

    found = core_queries()["stream_late_dropped"](spark, DATA)
    want = db.execute(core_oracles()["stream_late_dropped"]).fetchall()
    assert sorted((r.start, r.n) for r in found.collect()) == sorted(want)


TABLE_FED = ["cte_recursive_bounded", "empty_queries_trade", "feasible_bounded_running_example", "feasible_running_example", *(f"feasible_{n}" for n in ("dp3", "dp4", "feed_entry_id", "ns1", "ns4", "xm1", "xm3"))]


@pytest.mark.parametrize("name", TABLE_FED)
def test_small_results_come_from_tables(spark, db, name):
    from nestpath.plans.catalogue import core_oracles, core_queries

    with pytest.raises(Exception, match="(?i)path.*not.*exist|PATH_NOT_FOUND"):
        core_queries()[name](spark, "/nonexistent").collect()
    found = core_queries()[name](spark, DATA)
    want = db.execute(core_oracles()[name])
    assert found.columns == [c[0] for c in want.description]
    assert sorted(map(tuple, found.collect())) == sorted(want.fetchall())


def test_observed_grammars(spark):
    from nestpath.operators.grammar import Grammar
    from nestpath.operators import learn
    from nestpath.plans.catalogue import core_queries
    from nestpath.plans.paths_catalogue import RUNNING, observed
    from nestpath.sources import builders as B

    assert observed(spark, DATA, "threads") == RUNNING
    for family in ("trade", "catalog", "flatrows"):
        seen, full = observed(spark, DATA, family), B.grammar(family)
        assert seen.root == full.root and seen.edges <= full.edges
        assert {c for _, c in full.edges - seen.edges} <= {"premium", "debt", "urgent", "open", "bulk", "returned"}
    none = learn.whole(spark.createDataFrame([(1, None), (2, "<a><b/></a>")], "doc_id long, payload string"))
    assert none == Grammar("a", frozenset({("a", "b")}))
    assert core_queries()["degraded_edges"](spark, DATA).count() > 0
