"""Path-query workloads, engines, measures and grammars as registered queries."""

from __future__ import annotations

import time
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestpath.functions.udf import path_count, register
from nestpath.operators import baselines, learn, measure
from nestpath.operators.automaton import Dfa
from nestpath.operators.engine import BATCH_BYTES, GROUP_BYTES, Mode, PathEngine
from nestpath.operators.grammar import Grammar, degrade, from_text, missing, read_dtd, static_tree, tree_rows, violations
from nestpath.operators.infer import bounded, closure
from nestpath.operators.paths import generate, parse
from nestpath.sources import builders as B

from .scratch import materialize

TAGS_A_CHUNK = 24
P_TEST = 0.2
SEEDS, SET_SIZES = (1, 2), (20, 80)
COPIES = (2, 4, 8)
FRAGMENTS = {"trade": B.trade, "catalog": B.catalog, "flatrows": B.flatrows}
DOCUMENTS = {"pages": B.pages, "library": B.library, "feed": B.feed, "dialogue": B.dialogue, "vectors": B.vectors, "threads": B.threads, "pages_recursive": lambda s, d: B.pages(s, d, "pop_to_match")}


def chunks(spark: SparkSession, sf_dir: str, family: str) -> DataFrame:
    if family in FRAGMENTS:
        return B.fragment_chunks(FRAGMENTS[family](spark, sf_dir), max(8, spark.sparkContext.defaultParallelism))
    return B.document_chunks(DOCUMENTS[family](spark, sf_dir), TAGS_A_CHUNK)


KINDS = [(k, c) for k in ("customer", "supplier", "part", "nation", "region", "order", "item") for p, c in sorted(B.grammar("catalog").edges) if p == k]
WORKLOADS = {
    "ns1": ("trade", "/world/region/nation/customer/order/status"),
    "ns2": ("trade", "//region/nation/name"),
    "ns3": ("trade", "/world/region/nation/customer[descendant::bulk or descendant::premium or descendant::debt]/name"),
    "ns4": ("trade", "/world/region/nation/customer[debt and order]/order/item/part/name"),
    "pt1": ("trade", "/world/region/nation/customer/order/item/qty"),
    "pt2": ("trade", "/world/region//qty"),
    "pt3": ("trade", "/world/region/nation/customer/order[item/bulk or urgent or premium or open]/item/part/brand"),
    "dp1": ("catalog", "/catalog/customer/name"),
    "dp2": ("catalog", "//catalog//brand"),
    "dp3": ("catalog", f"/catalog[{' or '.join(f'{k}/{c}' for k, c in KINDS[:41])}]/customer/name"),
    "dp4": ("catalog", "/catalog/customer[debt]/segment"),
    "xm1": ("pages", "/html/*/nav[parent::body]/ul/li"),
    "xm2": ("pages", "//html[head]/*/nav[parent::body or parent::article]/ul/li/a | //html[head]/body/article/h1"),
    "xm3": ("pages", "//a/ancestor::ul/li"),
    "xm3_recursive": ("pages_recursive", "//br/ancestor::b/p"),
    "li1": ("flatrows", "/table/row/qty"),
    "li2": ("flatrows", "//row[returned]/price"),
    "li3": ("flatrows", "/table/row[returned and bulk]/key"),
    "feed_entry_id": ("feed", "/feed/entry/id"),
    "dialogue_user_text": ("dialogue", "/dialogue/turns[role = 'user']/text"),
    "library_labelled": ("library", "/doc/label/toxic"),
    "vectors_dims": ("vectors", "/vec/dim"),
}
_TRADE = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey"
_GOOD_ORDERS = "(o_orderpriority = '1-URGENT' OR o_totalprice >= 495000 OR o_orderstatus = 'O' OR o_orderkey IN (SELECT l_orderkey FROM lineitem WHERE l_quantity >= 50))"
_BODY = "regexp_extract(html, '<body\\b.*', 0, 's')"  # cut-off pages lack their last end tags
_NAV = f"regexp_extract({_BODY}, '^<body[^>]*><nav\\b.*?</nav>', 0, 's')"  # the nav that is the body's own child


def _values(value: str, source: str) -> str:
    return f"SELECT {value} AS value, count(*) AS matches FROM {source} GROUP BY 1"


_LISTS = f"list_filter(regexp_extract_all({_BODY}, '<ul\\b.*?</ul>', 0, 's'), lambda x: regexp_matches(x, '<a\\b'))"  # lists that hold a link


def _page(n: str, where: str = "TRUE") -> str:
    """Pages with matches; n: DuckDB's count on a page's text."""
    return f"SELECT page_id AS doc_id, n::BIGINT AS matches FROM (SELECT page_id, {n} AS n FROM pages WHERE {where}) WHERE n > 0"


SQL = {
    "ns1": _values("o_orderstatus", "orders"),
    "ns2": _values("n_name", "nation"),
    "ns3": _values("c_name", "customer WHERE c_acctbal < 0 OR c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice >= 495000) OR c_custkey IN (SELECT o_custkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE l_quantity >= 50)"),
    "ns4": _values("p_name", f"{_TRADE} WHERE c_acctbal < 0"),
    "pt1": _values("l_quantity::DECIMAL(12,2)::VARCHAR", "lineitem"),
    "pt2": _values("l_quantity::DECIMAL(12,2)::VARCHAR", "lineitem"),
    "pt3": _values("p_brand", f"{_TRADE} WHERE {_GOOD_ORDERS}"),
    "dp1": _values("c_name", "customer"),
    "dp2": _values("p_brand", "part"),
    "dp3": _values("c_name", "customer"),
    "dp4": _values("c_mktsegment", "customer WHERE c_acctbal < 0"),
    "xm1": _page(f"len(regexp_extract_all({_NAV}, '<li\\b'))"),
    "xm2": _page(f"len(regexp_extract_all({_NAV}, '<li\\b[^>]*><a\\b')) + len(regexp_extract_all({_BODY}, '<article[^>]*><h1\\b'))", "regexp_matches(html, '<html\\b[^>]*><head\\b')"),
    "xm3": _page(f"list_sum(list_transform({_LISTS}, lambda x: len(regexp_extract_all(x, '<li\\b'))))"),
    "li1": _values("l_quantity::DECIMAL(12,2)::VARCHAR", "lineitem"),
    "li2": _values("l_extendedprice::DECIMAL(12,2)::VARCHAR", "lineitem WHERE l_returnflag = 'R'"),
    "li3": _values("l_orderkey::VARCHAR", "lineitem WHERE l_returnflag = 'R' AND l_quantity >= 50"),
    "feed_entry_id": "SELECT user_id AS doc_id, count(*) AS matches FROM events GROUP BY 1",
    "dialogue_user_text": "SELECT conv_id AS doc_id, count(*) AS matches FROM conversations WHERE role = 'user' GROUP BY 1",
    "library_labelled": "SELECT doc_id, 1::BIGINT AS matches FROM labels SEMI JOIN documents USING (doc_id)",
    "vectors_dims": "SELECT vec_id AS doc_id, len(embedding)::BIGINT AS matches FROM embeddings",
}


def _customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, payload): each customer of the trade document with all below it as a document of its own."""
    rows = B.trade(spark, sf_dir).where(f"k2 > 0 and k2 < {B.END}")
    rows = rows.groupBy("k2").agg(F.sort_array(F.collect_list(F.struct("k3", "k4", "payload"))).alias("xs"))
    return rows.select(F.col("k2").alias("doc_id"), F.array_join("xs.payload", "").alias("payload"))


def _records(build, mark: str):
    """(doc_id, payload): each fragment that is one whole record."""
    return lambda s, d: build(s, d).where(F.startswith("payload", F.lit(mark))).select(F.monotonically_increasing_id().alias("doc_id"), "payload")


RECORDS = {  # how baselines that need small documents see the huge ones: records, and the query inside one
    "ns4": (_customers, "/customer[debt and order]/order/item/part/name", "/customer[debt and order]/order/item/part/name"),
    "dp4": (_records(B.catalog, "<customer>"), "/customer[debt]/segment", "/customer[debt]/segment"),
    "li2": (_records(B.flatrows, "<row>"), "/row[returned]/price", "//row[returned]/price"),
    "xm3": (B.pages, "", ""),
}
EMPTY = ["/world/nation", "/world//qty", "/world/region[qty]/name", "/world/region[nation or qty]/name", "//part/customer"]  # 0, 2 and 4 can never match
_TAGS = "(SELECT count(*) FROM {}{})"
_FLAGS = "(SELECT count(*) FROM lineitem WHERE l_returnflag = 'R') + (SELECT count(*) FROM lineitem WHERE l_quantity >= 50)"
_DEBT = "(SELECT count(*) FROM customer WHERE c_acctbal < 0)"
_URGENT = "(SELECT count(*) FROM orders WHERE o_orderpriority = '1-URGENT') + (SELECT count(*) FROM orders WHERE o_totalprice >= 495000)"
_N = {t: f"(SELECT count(*) FROM {t})" for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem")}


def _profile_sql(levels: dict[int, str]) -> str:
    """Tags and their mean depth from the number of tags at each depth."""
    tags = " + ".join(f"({n})" for n in levels.values())
    return f"SELECT ({tags})::BIGINT AS tags, {max(levels)}::INTEGER AS max_depth, round(({' + '.join(f'{d} * ({n})' for d, n in levels.items())}) / ({tags}), 4) AS avg_depth"


PROFILES = {
    "flatrows": _profile_sql({1: "1", 2: _N["lineitem"], 3: f"11 * {_N['lineitem']} + {_FLAGS}"}),
    "catalog": _profile_sql({
        1: "1",
        2: " + ".join(_N.values()),
        3: f"5 * {_N['customer']} + {_DEBT} + 4 * {_N['supplier']} + (SELECT count(*) FROM supplier WHERE s_acctbal < 0) + 6 * {_N['part']} + 3 * {_N['nation']} + 2 * {_N['region']} + 6 * {_N['orders']} + {_URGENT} + 11 * {_N['lineitem']} + {_FLAGS}",
    }),
    "trade": _profile_sql({
        1: "1", 2: _N["region"], 3: f"{_N['region']} + {_N['nation']}", 4: f"{_N['nation']} + {_N['customer']}", 5: f"3 * {_N['customer']} + {_DEBT} + {_N['orders']}",
        6: f"5 * {_N['orders']} + {_URGENT} + (SELECT count(*) FROM orders WHERE o_orderstatus = 'O') + {_N['lineitem']}", 7: f"4 * {_N['lineitem']} + {_FLAGS}", 8: f"4 * {_N['lineitem']}",
    }),
}


def fragment_profile(spark: SparkSession, sf_dir: str, family: str) -> DataFrame:
    """Tags, greatest and mean depth of one huge document, by the fold over its chunks' tags."""
    parts = chunks(spark, sf_dir, family)
    return measure.chunk_profile(parts, PathEngine(["/*"], B.grammar(family)))


def unforeseen(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(tag, before, after) of moves that documents make and the table of feasible states lacks: none, if it is sound."""
    family, query = WORKLOADS[name]
    engine = PathEngine([query], B.grammar(family))
    seen = measure.moves(chunks(spark, sf_dir, family), engine)
    known = spark.createDataFrame(sorted(engine.table.triples), "tag string, before int, after int")
    return seen.join(F.broadcast(known), ["tag", "before", "after"], "left_anti")  # a row a triple


def answer(spark: SparkSession, sf_dir: str, name: str, mode: str | Mode = "auto", grammar: Grammar | None = None) -> DataFrame:
    """(value, matches) of one huge document, (doc_id, matches) of many."""
    family, query = WORKLOADS[name]
    found = PathEngine([query], grammar or B.grammar(family), mode).matches(chunks(spark, sf_dir, family))
    by = "value" if family in FRAGMENTS else "doc_id"
    return found.groupBy(by).agg(F.count("*").alias("matches"))


def replicated(spark: SparkSession, sf_dir: str, name: str, copies: int) -> DataFrame:
    """A catalog query over a document that holds every record so many times, in so many times the chunks."""
    n = copies * max(8, spark.sparkContext.defaultParallelism)
    found = PathEngine([WORKLOADS[name][1]], B.grammar("catalog")).matches(B.fragment_chunks(B.catalog(spark, sf_dir), n, copies=copies))
    return found.groupBy("value").agg(F.count("*").alias("matches"))


def spec(keep: float, seed: int = 1):
    return lambda s, d, n: answer(s, d, n, "speculative", degrade(B.grammar(WORKLOADS[n][0]), keep, seed))


ENGINES = {m: (lambda s, d, n, m=m: answer(s, d, n, m)) for m in ("sequential", "enumerate", "prescan", "bounded")}
ENGINES |= {f"spec{p}": spec(p / 100) for p in (20, 40, 80)}
ABLATIONS = {m: (lambda s, d, n, m=m: answer(s, d, n, m)) for m in ("no_prune1", "no_prune2", "no_prune3", "no_switch")}
ABLATIONS["whole_chunk_redo"] = lambda s, d, n: answer(s, d, n, "whole_chunk_redo", degrade(B.grammar(WORKLOADS[n][0]), 0.4, 1))


def set_of(family: str, n: int, p_test: float = 0.0) -> list[str]:
    """n different queries; a grammar too small for so many without predicates gives them some."""
    g = B.grammar(family)
    try:
        return generate(g, n, n, p_test=p_test)
    except ValueError:
        return generate(g, n, n, p_test=p_test or P_TEST)


def query_set(spark: SparkSession, sf_dir: str, family: str, n: int, p_test: float = 0.0, mode: str = "auto") -> DataFrame:
    return PathEngine(set_of(family, n, p_test), B.grammar(family), mode).counts(chunks(spark, sf_dir, family))


_COUNTS = {  # how many elements of each label path the trade document has
    "world": "1", "region": "(SELECT count(*) FROM region)", "nation": "(SELECT count(*) FROM nation)", "customer": "(SELECT count(*) FROM customer)",
    "order": "(SELECT count(*) FROM orders)", "item": "(SELECT count(*) FROM lineitem)", "part": "(SELECT count(*) FROM lineitem)",
    "debt": "(SELECT count(*) FROM customer WHERE c_acctbal < 0)", "urgent": "(SELECT count(*) FROM orders WHERE o_orderpriority = '1-URGENT')",
    "premium": "(SELECT count(*) FROM orders WHERE o_totalprice >= 495000)", "open": "(SELECT count(*) FROM orders WHERE o_orderstatus = 'O')",
    "returned": "(SELECT count(*) FROM lineitem WHERE l_returnflag = 'R')", "bulk": "(SELECT count(*) FROM lineitem WHERE l_quantity >= 50)",
}


def set_sql(n: int) -> str:
    """Counts of a generated trade set from the base tables: each query's label paths, added up."""
    tree = [p for p, _, _ in tree_rows(static_tree(B.grammar("trade")))]
    rows = []
    for i, q in enumerate(set_of("trade", n)):
        dfa = Dfa(parse(q))
        terms = []
        for path in tree:
            state, tags = 1, path.split("/")
            for t in tags:
                state = dfa.move(state, t)
            if dfa.accept[state]:
                own = _COUNTS.get(tags[-1]) or _COUNTS[tags[-2]]
                terms.append(own)
        rows.append(f"SELECT {i}::INTEGER AS query, ({' + '.join(terms) or '0'})::BIGINT AS matches")
    return " UNION ALL ".join(rows)


_LEVELS = {"world": "(SELECT 1)", "region": "region", "nation": "region JOIN nation ON n_regionkey = r_regionkey"}
_LEVELS["customer"] = f"{_LEVELS['nation']} JOIN customer ON c_nationkey = n_nationkey"
_LEVELS["order"] = f"{_LEVELS['customer']} JOIN orders ON o_custkey = c_custkey"
_LEVELS["item"] = f"{_LEVELS['order']} JOIN lineitem ON l_orderkey = o_orderkey"
_LEVELS["part"] = f"{_LEVELS['item']} JOIN part ON p_partkey = l_partkey"
_HOLDS = {  # when an element of the trade document has a child that not all of its kind have
    "debt": "c_acctbal < 0", "urgent": "o_orderpriority = '1-URGENT'", "premium": "o_totalprice >= 495000", "open": "o_orderstatus = 'O'", "returned": "l_returnflag = 'R'", "bulk": "l_quantity >= 50",
    "region": "EXISTS (SELECT 1 FROM region)", "nation": "r_regionkey IN (SELECT n_regionkey FROM nation)", "customer": "n_nationkey IN (SELECT c_nationkey FROM customer)",
    "order": "c_custkey IN (SELECT o_custkey FROM orders)", "item": "o_orderkey IN (SELECT l_orderkey FROM lineitem)",
}


def _tested(steps, tags, at: int = 0) -> set[frozenset]:
    """The ways steps fit a label path, each as the (parent, child) pairs that its tests ask for."""
    if not steps:
        return {frozenset()} if at == len(tags) else set()
    first, out = steps[0], set()
    for j in range(at, len(tags) if first.deep else min(at + 1, len(tags))):
        if first.name in ("*", tags[j]):
            asked: set[frozenset] = {frozenset()}
            for test in first.tests:
                asked = {a | w for a in asked for w in _ways(test, tags[j])}
            out |= {a | rest for a in asked for rest in _tested(steps[1:], tags, j + 1)}
    return out


def _ways(test, tag: str) -> set[frozenset]:
    """The sets of (parent, child) pairs of which one must be there for a test at an element."""
    if test[0] == "path":
        return {frozenset([(tag, test[1][0].name)])}
    if test[0] == "or":
        return set().union(*(_ways(t, tag) for t in test[1]))
    out: set[frozenset] = {frozenset()}
    for t in test[1]:
        out = {a | w for a in out for w in _ways(t, tag)}
    return out


def set_tests_sql(n: int, p_test: float) -> str:
    """As set_sql, of sets with predicates: rows of each label path under the conditions of its steps' tests."""
    g = B.grammar("trade")
    tree = [p.split("/") for p, _, _ in tree_rows(static_tree(g))]
    rows = []
    for i, q in enumerate(set_of("trade", n, p_test)):
        terms = []
        for tags in tree:
            ways = set().union(*(_tested(steps, tags) for steps in parse(q)))
            if not ways:
                continue
            ways = {frozenset("FALSE" if pair not in g.edges else _HOLDS.get(pair[1], "TRUE") for pair in way) or frozenset(["TRUE"]) for way in ways}
            level = tags[-1] if tags[-1] in _LEVELS else tags[-2]
            own = "TRUE" if tags[-1] in _LEVELS else _HOLDS.get(tags[-1], "TRUE")
            terms.append(f"(SELECT count(*) FROM {_LEVELS[level]} WHERE {own} AND ({' OR '.join(sorted(' AND '.join(sorted(w)) for w in ways))}))")
        rows.append(f"SELECT {i}::INTEGER AS query, ({' + '.join(terms) or '0'})::BIGINT AS matches")
    return " UNION ALL ".join(rows)


def _kernel_segments(spark, sf_dir, family, queries, mode, grammar=None):
    engine = PathEngine(queries, grammar or B.grammar(family), mode)
    return engine.segments(chunks(spark, sf_dir, family), engine.wants(count=True))


def starting_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Starting paths of one query and of 80 at once, without and with predicates, by family and engine."""
    out = None
    for family, one in (("trade", "ns1"), ("flatrows", "li1"), ("catalog", "dp1"), ("pages", "xm1")):
        g = B.grammar(family)
        parts = materialize(chunks(spark, sf_dir, family), "chunks")
        for label, qs in (("single", [WORKLOADS[one][1]]), ("80", set_of(family, 80)), ("80_tests", set_of(family, 80, P_TEST))):
            for mode, grammar in (("enumerate", g), ("pruned", g), *((f"spec{p}", degrade(g, p / 100, 1)) for p in (20, 40, 80))):
                engine = PathEngine(qs, grammar, "speculative" if mode.startswith("spec") else mode)
                row = measure.starting_paths(engine.segments(parts, engine.wants(count=True)))
                row = row.select(F.lit(family).alias("family"), F.lit(label).alias("queries"), F.lit(mode).alias("mode"), "avg_paths", "max_paths", "chunks")
                out = row if out is None else out.unionAll(row)
    return out


def path_reduction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Geometric mean of starting paths over the families, and how many times fewer they are than when enumerating."""
    rows = starting_paths(spark, sf_dir).groupBy("queries", "mode").agg(measure.geometric_mean("avg_paths").alias("geomean_paths"))
    base = rows.where("mode = 'enumerate'").select("queries", F.col("geomean_paths").alias("base"))
    return rows.join(F.broadcast(base), "queries").select("queries", "mode", "geomean_paths", (F.col("base") / F.col("geomean_paths")).alias("reduction"))  # a row a set


def speculation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Accuracy of lookups and what was run again, on grammars that lack places of elements and on one learned without labels.

    Catalog chunks are small here, so that many begin inside records.
    """
    rows = []
    parts = {"catalog": B.fragment_chunks(B.catalog(spark, sf_dir), max(8, spark.sparkContext.defaultParallelism), 5000, broken=True)}
    parts |= {f: materialize(chunks(spark, sf_dir, f), "chunks") for f in ("pages", "library")}
    cases = [(n, [WORKLOADS[n][1]], p, seed) for n in ("dp1", "dp3", "dp4", "xm1", "xm2") for p, seed in product((20, 40), SEEDS)]
    cases += [(f"{f}_{n}", set_of(f, n, P_TEST), p, 1) for f, n, p in product(("catalog", "pages"), SET_SIZES, (20, 40))]
    cases.append(("library_labelled", [WORKLOADS["library_labelled"][1]], 0, 0))
    for name, queries, p, seed in cases:
        family = WORKLOADS[name][0] if name in WORKLOADS else name.rpartition("_")[0]
        g = degrade(B.grammar(family), p / 100, seed, places=True) if p else learned_library(spark, sf_dir)
        engine = PathEngine(queries, g, "speculative")
        first = materialize(engine.segments(parts[family], engine.wants(count=True)), "segments", group_bytes=GROUP_BYTES, batch_bytes=BATCH_BYTES)
        row = measure.speculation(first, engine.repaired(parts[family], first, engine.wants(count=True))[0]).first()  # one row
        rows.append((name, p, seed, *row))
    return spark.createDataFrame(rows, "name string, share int, seed int, accuracy double, redone double, redone_time double, lookups long, missed long")


def learned_library(spark: SparkSession, sf_dir: str) -> Grammar:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return learn.learn(B.library(spark, sf_dir).join(labels, "doc_id", "left_anti"))


def switch_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for n in ("ns1", "dp1", "xm1"):
        row = measure.switches(_kernel_segments(spark, sf_dir, WORKLOADS[n][0], [WORKLOADS[n][1]], "pruned")).select(F.lit(n).alias("name"), "*")
        out = row if out is None else out.unionAll(row)
    return out


def moves_by_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Moves a token and most live states for 1 to 200 queries at once, without and with predicates, pruned and enumerating."""
    out, parts = None, chunks(spark, sf_dir, "trade")
    for n, p_test, mode in product((1, 20, 40, 80, 200), (0.0, P_TEST), ("pruned", "enumerate")):
        engine = PathEngine(set_of("trade", n, p_test), B.grammar("trade"), mode)
        seg = engine.segments(parts, engine.wants(count=True))
        row = seg.agg((F.sum("moves") / F.sum(F.col("last") - F.col("first"))).alias("moves_a_token"), F.max("most").alias("most_states")).select(F.lit(n).alias("queries"), F.lit(p_test).alias("p_test"), F.lit(mode).alias("mode"), "*")
        out = row if out is None else out.unionAll(row)
    return out


def query_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Subqueries, automaton states and feasible triples of every workload, and its matches on these tables."""
    rows = []
    for n, (family, q) in WORKLOADS.items():
        engine = PathEngine([q], B.grammar(family))
        found = answer(spark, sf_dir, n).agg(F.sum("matches")).first()[0] or 0
        rows.append((n, engine.n_subs, len(engine.dfa), len(engine.table.triples), found))
    return spark.createDataFrame(rows, "name string, subqueries int, states int, triples int, matches long")


def table_builds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Driver milliseconds and sizes of building automata and tables of feasible states, by number of queries."""
    rows = []
    for family, n in product(("trade", "catalog", "pages"), (1, 20, 80, 200)):
        queries = set_of(family, n, P_TEST)
        began = time.perf_counter()
        engine = PathEngine(queries, B.grammar(family))
        rows.append((family, n, len(engine.dfa), len(engine.table.triples), round(1000 * (time.perf_counter() - began), 3)))
    return spark.createDataFrame(rows, "family string, queries int, states int, triples int, milliseconds double")


def speedups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Seconds of each engine on the same written chunks, and over the sequential one: one query, 20 and 200."""
    rows = []
    parts = chunks(spark, sf_dir, "trade")
    for label, queries in (("ns4", [WORKLOADS["ns4"][1]]), ("20", set_of("trade", 20, P_TEST)), ("200", set_of("trade", 200, P_TEST))):
        took = {}
        for mode in ("sequential", "enumerate", "pruned", "spec20"):
            g = degrade(B.grammar("trade"), int(mode[4:]) / 100, 1) if mode.startswith("spec") else B.grammar("trade")
            engine = PathEngine(queries, g, "speculative" if mode.startswith("spec") else mode)
            began = time.perf_counter()
            engine.counts(parts).collect()  # a row a query
            took[mode] = time.perf_counter() - began
        rows += [(label, mode, round(t, 3), round(took["sequential"] / t, 3)) for mode, t in took.items()]
    return spark.createDataFrame(rows, "queries string, mode string, seconds double, speedup double")


def skew(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Forks, merged paths and time skew of chunks, enumerating and pruned."""
    out = None
    for n, mode in product(("ns4", "xm2"), ("enumerate", "pruned")):
        row = measure.spread(_kernel_segments(spark, sf_dir, WORKLOADS[n][0], [WORKLOADS[n][1]], mode)).select(F.lit(n).alias("name"), F.lit(mode).alias("mode"), "*")
        out = row if out is None else out.unionAll(row)
    return out


def _edges(g: Grammar):
    return lambda s, d: g.to_df(s)


def _edges_sql(g: Grammar) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in sorted(g.edges)) + ") t(parent, child)"


def _dtd(g: Grammar) -> str:
    kids = g.children()
    return "\n".join(f"<!ELEMENT {t} ({'|'.join(kids[t])})*>" if t in kids else f"<!ELEMENT {t} (#PCDATA)>" for t in (g.root, *(x for x in g.tags if x != g.root)))


RUNNING = from_text("a: b c; b: a")
RUNNING_QUERY = "/a/b/a/c"


def observed(spark: SparkSession, sf_dir: str, family: str) -> Grammar:
    """The grammar of a family as the documents that these tables make show it."""
    return learn.of_fragments(FRAGMENTS[family](spark, sf_dir)) if family in FRAGMENTS else learn.whole(DOCUMENTS[family](spark, sf_dir))


def _feasible(family: str, query: str):
    return lambda s, d: s.createDataFrame(closure(observed(s, d, family), PathEngine([query]).dfa).rows(), "tag string, kind string, state int")


_SEEN = {  # when tables make a place of an element that not all documents of these families have
    ("customer", "debt"): "customer WHERE c_acctbal < 0", ("supplier", "debt"): "supplier WHERE s_acctbal < 0",
    **{("order", t): f"orders WHERE {_HOLDS[t]}" for t in ("urgent", "premium", "open")}, **{("item", t): f"lineitem WHERE {_HOLDS[t]}" for t in ("returned", "bulk")},
}


def _feasible_sql(g: Grammar, query: str) -> str:
    """The closure as a recursive query over the edges of the grammar that the tables show and the automaton's table."""
    dfa = PathEngine([query]).dfa
    moves = ", ".join(f"({s}, '{t}', {dfa.move(s, t)})" for s in range(len(dfa)) for t in g.tags)
    edges = " UNION ALL ".join(f"SELECT '{a}', '{b}'" + (f" WHERE EXISTS (SELECT 1 FROM {_SEEN[a, b]})" if (a, b) in _SEEN else "") for a, b in sorted(g.edges))
    return (
        f"WITH RECURSIVE m(s, t, n) AS (VALUES {moves}), e(p, c) AS ({edges}), r(tag, before, after) AS ("
        f"SELECT '{g.root}', 1, {dfa.move(1, g.root)} UNION SELECT e.c, r.after, m.n FROM r JOIN e ON e.p = r.tag JOIN m ON m.s = r.after AND m.t = e.c) "
        "SELECT tag, 'start' AS kind, before::INTEGER AS state FROM r UNION SELECT tag, 'end', after::INTEGER FROM r"
    )


def path_queries() -> dict:
    """name -> (query, SQL or None)."""
    out = {n: ((lambda s, d, n=n: answer(s, d, n)), SQL.get(n)) for n in WORKLOADS}
    for n in ("ns4", "dp4", "xm3", "li2"):
        for m, f in ENGINES.items():
            out[f"{n}_{m}"] = (lambda s, d, n=n, f=f: f(s, d, n)), SQL[n]
    for n, k in product(("dp1", "dp3", "dp4"), COPIES):
        out[f"{n}_replicated_{k}"] = (lambda s, d, n=n, k=k: replicated(s, d, n, k)), f"SELECT value, matches * {k} AS matches FROM ({SQL[n]})"
    for m, f in ABLATIONS.items():
        out[f"ns4_{m}"] = (lambda s, d, f=f: f(s, d, "ns4")), SQL["ns4"]
    for n, (records, xpath, query) in RECORDS.items():
        if n == "xm3":
            out["xm3_dom"] = (lambda s, d: baselines.dom(B.pages(s, d), WORKLOADS["xm3"][1]).where("matches > 0")), SQL["xm3"]
            out["xm3_relational"] = (lambda s, d: baselines.structural(B.pages(s, d), WORKLOADS["xm3"][1]).groupBy("doc_id").agg(F.count("*").alias("matches"))), SQL["xm3"]
            continue
        tally = lambda df: df.groupBy("value").agg(F.count("*").alias("matches"))
        out[f"{n}_dom"] = (lambda s, d, r=records, x=xpath: tally(baselines.dom_values(r(s, d), x))), SQL[n]
        out[f"{n}_relational"] = (lambda s, d, r=records, q=query: tally(baselines.structural(r(s, d), q))), SQL[n]
    out["join_structural"] = (
        (lambda s, d: baselines.structural(B.pages(s, d), "/html/body/nav/ul/li").groupBy("doc_id").agg(F.count("*").alias("matches"))),
        SQL["xm1"],
    )
    fold = lambda n, q: lambda s, d: baselines.jvm_fold(DOCUMENTS[WORKLOADS[n][0]](s, d), Dfa(parse(q))).where("matches > 0")
    out["xm1_jvm_fold"] = fold("xm1", "/html/body/nav/ul/li"), SQL["xm1"]
    out["feed_entry_id_jvm_fold"] = fold("feed_entry_id", "/feed/entry/id"), SQL["feed_entry_id"]
    out["feed_entry_id_dom"] = (lambda s, d: baselines.dom(B.feed(s, d), "/feed/entry/id")), SQL["feed_entry_id"]
    out["vectors_dims_dom"] = (lambda s, d: baselines.dom(B.vectors(s, d), "/vec/dim")), SQL["vectors_dims"]
    out["vectors_dims_shredded"] = (lambda s, d: baselines.shredded(B.vectors(s, d), "id bigint, label int, dim array<string>", "dim")), SQL["vectors_dims"]
    for family in ("trade", "flatrows", "catalog", "pages"):
        for n in (20, 40, 80):
            out[f"set_{family}_{n}"] = (lambda s, d, f=family, n=n: query_set(s, d, f, n)), set_sql(n) if family == "trade" else None
    out["set_trade_200"] = (lambda s, d: query_set(s, d, "trade", 200)), set_sql(200)
    out["set_trade_20_sequential"] = (lambda s, d: query_set(s, d, "trade", 20, mode="sequential")), set_sql(20)
    for family, n in [*product(("trade", "flatrows", "catalog", "pages"), (20, 40, 80)), ("trade", 200)]:
        out[f"set_{family}_{n}_tests"] = (lambda s, d, f=family, n=n: query_set(s, d, f, n, P_TEST)), set_tests_sql(n, P_TEST) if family == "trade" else None
    for family in ("trade", "flatrows", "catalog", "pages"):
        out[f"set_{family}_20_tests_sequential"] = (lambda s, d, f=family: query_set(s, d, f, 20, P_TEST, "sequential")), set_tests_sql(20, P_TEST) if family == "trade" else None
    for family in ("trade", "catalog", "pages", "feed", "library"):
        g = B.grammar(family)
        out[f"grammar_edges_{family}"] = _edges(read_dtd(_dtd(g), g.root)), _edges_sql(g)
    for n in ("ns1", "ns4", "dp3", "dp4", "xm1", "xm3", "feed_entry_id"):
        g, q = B.grammar(WORKLOADS[n][0]), WORKLOADS[n][1]
        out[f"feasible_{n}"] = _feasible(WORKLOADS[n][0], q), _feasible_sql(g, q)
    out["feasible_running_example"] = _feasible("threads", RUNNING_QUERY), _feasible_sql(RUNNING, RUNNING_QUERY)
    table = [("a", "start", 1), ("a", "start", 3), ("a", "end", 2), ("a", "end", 4), ("b", "start", 2), ("b", "end", 3), ("c", "start", 2), ("c", "start", 4), ("c", "end", 0), ("c", "end", 5)]
    out["feasible_bounded_running_example"] = (
        (lambda s, d: s.createDataFrame(bounded(static_tree(observed(s, d, "threads")), Dfa(parse(RUNNING_QUERY))).rows(), "tag string, kind string, state int")),
        "SELECT * FROM (VALUES " + ", ".join(map(str, table)) + ") t(tag, kind, state)",
    )
    out["static_tree_trade"] = (
        (lambda s, d: s.createDataFrame([(p, k) for p, k, _ in tree_rows(static_tree(B.grammar("trade")))], "path string, depth int")),
        f"WITH RECURSIVE e(p, c) AS ({_edges_sql(B.grammar('trade'))}), r(path, tag, depth) AS (SELECT 'world', 'world', 1 UNION ALL SELECT r.path || '/' || e.c, e.c, r.depth + 1 FROM r JOIN e ON e.p = r.tag) SELECT path, depth::INTEGER AS depth FROM r",
    )
    out["learned_edges_pages"] = (lambda s, d: learn.edges_of(learn.label_paths(B.pages(s, d)))), _edges_sql(B.grammar("pages"))
    out["learned_edges_feed"] = (lambda s, d: learn.edges_of(learn.label_paths(B.feed(s, d)))), _edges_sql(B.grammar("feed"))
    out["learned_paths_pages"] = (lambda s, d: learn.label_paths(B.pages(s, d)).select("path")), None
    known = Grammar("doc", frozenset(e for e in B.grammar("library").edges if "label" not in e))
    out["learned_edges_library_unlabelled"] = (lambda s, d: learned_library(s, d).to_df(s)), _edges_sql(known)
    out["coverage_library"] = (
        (lambda s, d: s.createDataFrame(sorted(missing(learned_library(s, d), B.grammar("library"))), "parent string, child string")),
        "SELECT * FROM (VALUES ('doc', 'label'), ('label', 'quality'), ('label', 'toxic')) t(parent, child)",
    )
    out["library_labelled_learned"] = (lambda s, d: answer(s, d, "library_labelled", "speculative", learned_library(s, d))), SQL["library_labelled"]
    out["degraded_edges"] = (lambda s, d: degrade(observed(s, d, "catalog"), 0.4, 1).to_df(s)), None
    out["profile_vectors"] = (lambda s, d: measure.profile(B.vectors(s, d))), "SELECT sum(3 + len(embedding))::BIGINT AS tags, 2::INTEGER AS max_depth, round(sum(1 + 2 * (2 + len(embedding))) / sum(3 + len(embedding)), 4) AS avg_depth FROM embeddings"
    out["profile_feed"] = (
        (lambda s, d: measure.profile(B.feed(s, d))),
        "SELECT sum(2 + 6 * n)::BIGINT AS tags, 4::INTEGER AS max_depth, round(sum(3 + n * (2 + 4 * 3 + 4)) / sum(2 + 6 * n), 4) AS avg_depth FROM (SELECT count(*) AS n FROM events GROUP BY user_id)",
    )
    out["profile_pages"] = (lambda s, d: measure.profile(B.pages(s, d))), None
    out["profile_library"] = (lambda s, d: measure.profile(B.library(s, d))), None
    for family in FRAGMENTS:
        out[f"profile_{family}"] = (lambda s, d, f=family: fragment_profile(s, d, f)), PROFILES[family]
    out["grammar_violations_library"] = (
        (lambda s, d: violations(known, learn.edges_of(learn.label_paths(B.library(s, d))))),
        "SELECT * FROM (VALUES ('doc', 'label'), ('label', 'quality'), ('label', 'toxic')) t(parent, child)",
    )
    out["learned_edges_offline_feed"] = (lambda s, d: learn.offline(B.feed(s, d), 0.3, 1).to_df(s)), _edges_sql(B.grammar("feed"))
    out["learned_edges_online_library"] = (
        (lambda s, d: learn.online(learned_library(s, d), B.library(s, d)).to_df(s)),
        _edges_sql(B.grammar("library")),
    )
    for n in ("ns1", "xm1", "feed_entry_id"):
        out[f"observed_states_{n}"] = (lambda s, d, n=n: unforeseen(s, d, n)), "SELECT '' AS tag, 0::INTEGER AS before, 0::INTEGER AS after WHERE FALSE"
    out["empty_queries_trade"] = (
        (lambda s, d: s.createDataFrame([(i,) for i in sorted(PathEngine(EMPTY, observed(s, d, "trade")).empty())], "query int")),
        "SELECT * FROM (VALUES (0), (2), (4)) t(query)",
    )
    for f in (starting_paths, path_reduction, speculation, switch_counts, moves_by_queries, query_profile, table_builds, speedups, skew):
        out[f.__name__] = f, None
    out["udf_path_count"] = (lambda s, d: B.feed(s, d).select("doc_id", path_count(F.col("payload"), "/feed/entry/id").alias("matches"))), SQL["feed_entry_id"]

    def udtf(s, d):
        register(s)
        B.feed(s, d).createOrReplaceTempView("feed_documents")
        return s.sql("SELECT doc_id, count(*) AS matches FROM feed_documents, LATERAL path_matches(payload, '/feed/entry/id') GROUP BY doc_id")

    out["udtf_path_matches"] = udtf, SQL["feed_entry_id"]
    return out


