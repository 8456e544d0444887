"""Grammars learned from documents: label paths, parent-child edges, from samples or as a stream goes by."""

from __future__ import annotations

import re
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, release, ship_package

from . import lex
from .grammar import Grammar


def label_paths(docs: DataFrame) -> DataFrame:
    """(path, documents) of each distinct label path: a set a task, united by one small aggregation.

    docs: (doc_id, payload). A document whose end tags do not match is an error.
    """
    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            seen: dict[str, int] = {}
            for x in b.column(0).to_pylist():
                here: set[str] = set()
                stack: list[str] = []
                for slash, name, _, own, _ in lex.markup(x or ""):
                    if slash:
                        if not stack or stack.pop().rpartition("/")[2] != name:
                            raise ValueError(f"</{name}> closes nothing")
                    else:
                        path = f"{stack[-1]}/{name}" if stack else name
                        here.add(path)
                        if not own:
                            stack.append(path)
                for p in here:
                    seen[p] = seen.get(p, 0) + 1
            yield pa.RecordBatch.from_arrays([pa.array(list(seen)), pa.array(list(seen.values()), pa.int64())], names=["path", "n"])

    return docs.select("payload").mapInArrow(run, "path string, n long").groupBy("path").agg(F.sum("n").alias("documents"))


def edges_of(paths: DataFrame) -> DataFrame:
    """(parent, child) pairs of label paths: less exact than the tree of paths, but holds at every depth."""
    steps = F.split("path", "/")
    return paths.where(F.size(steps) > 1).select(F.element_at(steps, -2).alias("parent"), F.element_at(steps, -1).alias("child")).distinct()


def learn(docs: DataFrame) -> Grammar:
    """A grammar, taken to be incomplete, from documents. Only distinct edges reach the driver."""
    paths = materialize(label_paths(docs), "label-paths")
    root = paths.where(~F.contains("path", F.lit("/"))).select(F.min("path")).first()[0]
    out = Grammar(root or "", frozenset((r["parent"], r["child"]) for r in edges_of(paths).collect()), partial=True)
    release(paths)
    return out


def whole(docs: DataFrame) -> Grammar:
    """The grammar of all documents at hand, taken to be complete. Keeps a stack, not paths: documents may be deep."""
    ship_package(docs.sparkSession)

    def run(batches):
        for b in batches:
            seen: set[tuple[str, str]] = set()
            for x in b.column(0).to_pylist():
                stack = [""]
                for slash, name, _, own, _ in lex.markup(x or ""):
                    if slash:
                        if stack.pop() != name:
                            raise ValueError(f"</{name}> closes nothing")
                    else:
                        seen.add((stack[-1], name))
                        if not own:
                            stack.append(name)
            yield pa.RecordBatch.from_pylist([{"parent": p, "child": c} for p, c in sorted(seen)], pa.schema([("parent", pa.string()), ("child", pa.string())]))

    edges = {(r["parent"], r["child"]) for r in docs.select("payload").mapInArrow(run, "parent string, child string").distinct().collect()}
    return Grammar(min((c for p, c in edges if not p), default=""), frozenset(e for e in edges if e[0]))


def of_fragments(fragments: DataFrame) -> Grammar:
    """The grammar of one huge document from its fragments' distinct shapes, their texts taken out; no order is needed.

    A fragment that leaves a tag open has -1 in the key at its level; all others stand in the deepest of these.
    """
    keys = [c for c in fragments.columns if c != "payload"]
    level = F.coalesce(*(F.when(F.col(k) == -1, i) for i, k in enumerate(keys)), F.lit(len(keys)))
    shapes = fragments.where(~F.startswith("payload", F.lit("</"))).select(level.alias("level"), F.regexp_replace("payload", ">[^<]+", ">").alias("shape")).distinct()
    edges, holds = set(), [""]  # what is open at each level, outermost first
    for _, rows in groupby(sorted((r["level"], r["shape"]) for r in shapes.collect()), key=lambda r: r[0]):
        left = ""
        for _, shape in rows:
            stack = [holds[-1]]
            for slash, name in re.findall(r"<(/?)([\w.:-]+)>", shape):
                if slash:
                    stack.pop()
                else:
                    edges.add((stack[-1], name))
                    stack.append(name)
            left = stack[-1] if len(stack) > 1 else left
        if left:
            holds.append(left)
    return Grammar(min((c for p, c in edges if not p), default=""), frozenset(e for e in edges if e[0]))


def offline(docs: DataFrame, fraction: float, seed: int) -> Grammar:
    """Learn from a seeded sample of earlier documents, the same ones whatever their order."""
    return learn(docs.where(F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(1 << 20)) < int(fraction * (1 << 20))))


def online(known: Grammar, docs: DataFrame) -> Grammar:
    """What a run over more documents adds to a grammar learned so far; the next run, or micro-batch, starts with it."""
    more = learn(docs)
    return Grammar(known.root or more.root, known.edges | more.edges, partial=True)
