"""Nesting grammars: which tags may stand directly inside which, read from schemas, built, learned or degraded."""

from __future__ import annotations

import json
import random
import re
import xml.etree.ElementTree as ET
from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class Grammar:
    """Edges parent -> child and the root. Only nesting is kept: neither order nor number of children."""

    root: str
    edges: frozenset[tuple[str, str]] = frozenset()
    partial: bool = False

    @property
    def tags(self) -> tuple[str, ...]:
        return tuple(sorted({self.root, *(x for e in self.edges for x in e)}))

    def children(self) -> dict[str, list[str]]:
        out: dict[str, list[str]] = defaultdict(list)
        for a, b in sorted(self.edges):
            out[a].append(b)
        return out

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(sorted(self.edges), "parent string, child string")


def from_text(text: str, root: str | None = None) -> Grammar:
    """``parent: child child? child*`` a line or between semicolons; the first parent is the root unless named."""
    edges, first = set(), None
    for line in re.split(r"[;\n]", text):
        if ":" in line:
            parent, _, rest = line.partition(":")
            first = first or parent.strip()
            edges |= {(parent.strip(), c.rstrip("?*+")) for c in rest.split()}
    return Grammar(root or first or "", frozenset(edges))


def _root_of(edges: set[tuple[str, str]], declared: list[str], root: str | None) -> str:
    """The named root, else the only element without a parent, else the first declared."""
    top = [t for t in declared if t not in {c for _, c in edges}]
    return root or (top[0] if len(top) == 1 else declared[0] if declared else "")


def read_dtd(text: str, root: str | None = None) -> Grammar:
    """Element declarations of a DTD, external or inside a DOCTYPE (whose name is then the root)."""
    text = re.sub(r"<!--.*?-->", "", text, flags=re.S)
    if m := re.search(r"<!DOCTYPE\s+([\w.:-]+)\s*\[", text):
        root = root or m[1]
    declared, models = [], {}
    for name, model in re.findall(r"<!ELEMENT\s+([\w.:-]+)\s+([^>]*)>", text):
        declared.append(name)
        models[name] = model
    edges = set()
    for name, model in models.items():
        if model.strip() == "ANY":
            edges |= {(name, d) for d in declared}
        elif model.strip() != "EMPTY":
            edges |= {(name, c) for c in re.findall(r"(?<!#)\b[A-Za-z_][\w.:-]*", model)}
    return Grammar(_root_of(edges, declared, root), frozenset(edges))


def read_xsd(text: str, root: str | None = None) -> Grammar:
    """Elements, named types, groups and references of an XML schema."""
    doc = ET.fromstring(text)
    local = lambda x: x.rpartition("}")[2].rpartition(":")[2]
    types = {x.get("name"): x for x in doc if local(x.tag) in ("complexType", "group")}
    edges, declared, seen = set(), [], set()

    def inside(node, parent):
        for x in node:
            kind = local(x.tag)
            if kind == "element":
                name = x.get("name") or local(x.get("ref", ""))
                edges.add((parent, name))
                element(x, name)
            elif kind == "group" and x.get("ref"):
                if (g := types.get(local(x.get("ref")))) is not None:
                    inside(g, parent)
            else:
                if kind == "extension" and (base := types.get(local(x.get("base", "")))) is not None:
                    inside(base, parent)
                inside(x, parent)

    def element(x, name):
        kind = local(x.get("type", ""))
        if (name, kind) in seen:
            return
        if kind in types:
            seen.add((name, kind))
            inside(types[kind], name)
        inside(x, name)

    for x in doc:
        if local(x.tag) == "element":
            declared.append(x.get("name"))
            element(x, x.get("name"))
    return Grammar(_root_of(edges, declared, root), frozenset(edges))


def read_json_schema(text: str, root: str = "$") -> Grammar:
    """Object keys as tags; array items nest under the array's own key; $ref may point anywhere in the schema."""
    schema, edges, seen = json.loads(text), set(), set()

    def walk(node, parent):
        if "$ref" in node:
            if (node["$ref"], parent) in seen:
                return
            seen.add((node["$ref"], parent))
            target = schema
            for step in node["$ref"].lstrip("#/").split("/"):
                target = target[step] if step else target
            walk(target, parent)
        for key, sub in node.get("properties", {}).items():
            edges.add((parent, key))
            walk(sub, key)
        if isinstance(node.get("items"), dict):
            walk(node["items"], parent)
        for way in ("anyOf", "oneOf", "allOf"):
            for sub in node.get(way, ()):
                walk(sub, parent)

    walk(schema, root)
    return Grammar(root, frozenset(edges))


def from_struct(schema: T.StructType, root: str) -> Grammar:
    """A Spark schema as a grammar: struct fields are children, arrays repeat."""
    edges = set()

    def walk(kind, parent):
        if isinstance(kind, T.ArrayType):
            walk(kind.elementType, parent)
        elif isinstance(kind, T.StructType):
            for f in kind.fields:
                edges.add((parent, f.name))
                walk(f.dataType, f.name)

    walk(schema, root)
    return Grammar(root, frozenset(edges))


@dataclass
class Node:
    tag: str
    depth: int
    path: tuple[str, ...]
    children: list[Node] = field(default_factory=list)
    back: list[Node] = field(default_factory=list)


def static_tree(g: Grammar, max_nodes: int = 100_000) -> Node:
    """The grammar unfolded from its root; a child that already stands above becomes an edge back to it.

    An element with several parents becomes a node under each; beyond max_nodes the unfolding is refused and the
    edges remain the form to use.
    """
    kids, count = g.children(), 1
    root = Node(g.root, 1, (g.root,))
    todo = [(root, {g.root: root})]
    while todo:
        node, above = todo.pop()
        for tag in kids.get(node.tag, ()):
            if tag in above:
                node.back.append(above[tag])
                continue
            count += 1
            if count > max_nodes:
                raise ValueError(f"more than {max_nodes} nodes: use the edges")
            child = Node(tag, node.depth + 1, (*node.path, tag))
            node.children.append(child)
            todo.append((child, {**above, tag: child}))
    return root


def tree_rows(root: Node) -> list[tuple[str, int, str]]:
    """(path, depth, tags that edges lead back to) of every node."""
    out, todo = [], [root]
    while todo:
        n = todo.pop()
        out.append(("/".join(n.path), n.depth, " ".join(sorted(b.tag for b in n.back))))
        todo += n.children
    return sorted(out)


def degrade(g: Grammar, keep: float, seed: int, places: bool = False) -> Grammar:
    """Delete random elements without children, again and again, until this share of the elements is left.

    places: delete one place of an element, an edge, instead. Its tag may then still be known elsewhere, so that a
    lookup finds too few states, where a tag that is gone altogether makes a run enumerate.
    """
    rng, edges = random.Random(seed), set(g.edges)
    if places:
        want = round(keep * len(edges))
        while len(edges) > want:
            inner = {a for a, _ in edges}
            edges.discard(rng.choice(sorted(e for e in edges if e[1] not in inner) or sorted(edges)))
        return Grammar(g.root, frozenset(edges), partial=edges != g.edges)
    tags, want = set(g.tags), max(1, round(keep * len(g.tags)))
    while len(tags) > want:
        inner = {a for a, b in edges if b != a}
        leaves = sorted(t for t in tags - inner if t != g.root) or sorted(tags - {g.root})
        gone = rng.choice(leaves)
        tags.discard(gone)
        edges = {e for e in edges if gone not in e}
    return Grammar(g.root, frozenset(edges), partial=len(tags) < len(g.tags))


def merge(a: Grammar, b: Grammar) -> Grammar:
    return Grammar(a.root or b.root, a.edges | b.edges, a.partial or b.partial)


def violations(g: Grammar, edges: DataFrame) -> DataFrame:
    """(parent, child) pairs seen in documents that the grammar does not have. edges: as ``learn.edges_of`` gives them."""
    known = edges.sparkSession.createDataFrame(sorted(g.edges), "parent string, child string")
    return edges.join(F.broadcast(known), ["parent", "child"], "left_anti")  # a row an edge of the grammar


def missing(a: Grammar, truth: Grammar) -> frozenset[tuple[str, str]]:
    return truth.edges - a.edges
