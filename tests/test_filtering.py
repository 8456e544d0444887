"""Predicates and reverse axes: a plain walk over the document's tree against the engine, on random grammars and texts."""

import random

import pytest

from nestpath.operators.engine import PathEngine
from nestpath.operators.grammar import Grammar
from nestpath.operators.lex import markup
from nestpath.operators.paths import _Parser, compares


class Element:
    def __init__(self, name, pos, parent, text):
        self.name, self.pos, self.parent, self.text, self.kids = name, pos, parent, text, []

    def below(self):
        for k in self.kids:
            yield k
            yield from k.below()

    def above(self):
        e = self.parent
        while e is not None and e.name:
            yield e
            e = e.parent


def tree(text):
    from nestpath.operators.lex import unescape

    top = now = Element("", -1, None, "")
    for i, (slash, name, _, own, after) in enumerate(markup(text)):
        if slash:
            now = now.parent
        else:
            e = Element(name, i, now, unescape(after))
            now.kids.append(e)
            if not own:
                now = e
    return top


def follow(e, s):
    if s.axis == "parent":
        found = [e.parent] if e.parent.name else []
    elif s.axis == "ancestor":
        found = list(e.above())
    elif s.axis == "self":
        found = [*([e] if e.name else []), *e.below()]
    else:
        found = list(e.below()) if s.deep else e.kids
    return [x for x in found if s.name in ("*", x.name) and all(holds(x, t) for t in s.tests)]


def walk(e, steps):
    at = {e}
    for s in steps:
        at = {x for y in at for x in follow(y, s)}
    return at


def holds(e, test):
    kind = test[0]
    if kind == "path":
        return bool(walk(e, test[1]))
    if kind == "value":
        return any(compares(x.text, *test[2:]) for x in walk(e, test[1]))
    if kind == "not":
        return not holds(e, test[1][0])
    return (all if kind == "and" else any)(holds(e, t) for t in test[1])


def plainly(text, query):
    top = tree(text)
    return sorted({(x.pos, x.text) for path in _Parser(query).union() for x in walk(top, path)})


CASES = [
    ("//b[y]/c", "<r><b><y/><b><c/></b></b></r>", 0),
    ("//br/ancestor::b/p", "<b><br/><p/><b><p/></b></b>", 1),
    ("//a[x]//b[y]/c", "<a><x/><a><b><c/></b></a><b><y/></b></a>", 0),
    ("/r[a[x]/b]/a", "<r><a><b/></a></r>", 0),
    ("/r/a/b/parent::a", "<r><a><b/><b/></a></r>", 1),
    ("/r/a/b/..", "<r><a><b/><b/></a></r>", 1),
    ("//b[parent::a and c]", "<r><a><b><c/></b><b/></a><b><c/></b></r>", 1),
    ("//b[ancestor::r]", "<r><a><b/></a></r>", 1),
    ("//b[ancestor::a[x]]/c", "<r><a><x/><b><c/></b></a><a><b><c/></b></a></r>", 1),
    ("//a/descendant-or-self::a/b", "<a><b/><a><b/></a></a>", 2),
    ("/r/a", "<r><!-- <a> --><a>1</a><?p <a>?></r>", 1),
    ("//a", "<r><![CDATA[<a>]]><a></a></r>", 1),
    ("/r/a[not(b)]", "<r><a/><a><b/></a></r>", 1),
    ("/r/a[b = 'x & y']", "<r><a><b>x &amp; y</b></a><a><b>z</b></a></r>", 1),
    ("/r/a[. >= 5]", "<r><a>4</a><a>5.5</a><a>x</a></r>", 1),
    ("/r/a[b]", "<r><a><b/></a><a/></r>", 1),
    ("/r/a | //a[b]", "<r><a><b/></a><a/></r>", 2),
]


@pytest.mark.parametrize("query,text,n", CASES)
def test_worked_cases(query, text, n):
    got = PathEngine([query]).answers_in(text)
    assert len(got) == n and [(p, v) for _, p, v in got] == plainly(text, query)


def test_entities_are_read():
    assert PathEngine(["/r/a"]).answers_in("<r><a>x &amp;amp; y &#65;&lt;</a></r>")[0][2] == "x &amp; y A<"


@pytest.mark.parametrize("text", ["/r/a[1]", "/r/@id", "/r/following::a", "/r/text()", "/r/a[/b]", "/r/a[]", "/../a", "r/a", "/r/a[b", "/r//parent::a"])
def test_what_cannot_be_asked_raises(text):
    with pytest.raises(ValueError):
        PathEngine([text])


def random_query(rng, tags, depth=0):
    def steps(n, relative):
        out = ""
        for k in range(n):
            axis = rng.random()
            name = rng.choice([*tags, "*"])
            if (k or relative) and axis < 0.12:
                out += ("/" if k else "") + rng.choice(["parent::", "ancestor::"]) + name
            elif k or relative:
                sep = "" if relative and not k else "/"
                out += rng.choice([sep, "//" if k else "descendant::", sep, f"{sep}descendant-or-self::"]) + name
            else:
                out += rng.choice(["/", "//"]) + name
            if depth < 2 and rng.random() < 0.35:
                out += f"[{condition()}]"
        return out

    def condition():
        one = lambda: random_relative(rng, tags, depth + 1)
        kind = rng.random()
        if kind < 0.5:
            return one()
        if kind < 0.7:
            return f"{one()} and {one()}"
        if kind < 0.85:
            return f"{one()} or {one()}"
        return f"not({one()})" if kind < 0.93 else f"{one()} = 'x'"

    return steps, condition


def random_relative(rng, tags, depth):
    steps, _ = random_query(rng, tags, depth)
    return steps(rng.randint(1, 2), True)


def random_case(seed):
    rng = random.Random(seed)
    tags = [f"t{i}" for i in range(rng.randint(2, 5))]
    edges = {(tags[rng.randint(0, i)], tags[i]) for i in range(1, len(tags))} | {(rng.choice(tags), rng.choice(tags)) for _ in range(rng.randint(1, 5))}
    g = Grammar("t0", frozenset(edges))

    def document(tag, depth=0):
        kids = g.children().get(tag, [])
        noise = rng.choice(["", "", "", "<!-- <t1> -->", "<![CDATA[<t0>]]>", "<?x <t0>?>"])
        inner = "".join(document(rng.choice(kids), depth + 1) for _ in range(rng.randint(0, 3))) if kids and depth < 6 else ""
        if not inner and not noise and rng.random() < 0.2:
            return f"<{tag}/>"
        return f"<{tag}>{rng.choice(['x', '', 'a &amp; b'])}{noise}{inner}</{tag}>"

    queries = [random_query(rng, tags)[0](rng.randint(1, 4), False) for _ in range(4)]
    return g, document("t0"), queries, rng


@pytest.mark.parametrize("seed", range(150))
def test_one_document_equals_the_plain_walk(seed):
    g, text, queries, _ = random_case(seed)
    for grammar in (None, g):
        got = PathEngine(queries, grammar).answers_in(text)
        for i, q in enumerate(queries):
            assert [(p, v) for k, p, v in got if k == i] == plainly(text, q), q


def test_every_engine_equals_the_plain_walk(spark, monkeypatch):
    """Many random documents at once under one grammar, in chunks of a few tags, for all engines; the fold as a tree too."""
    from nestpath.operators import engine as E
    from nestpath.operators.grammar import degrade
    from nestpath.sources.builders import document_chunks

    for seed in (5,):
        g, _, queries, rng = random_case(seed)
        docs = [random_text(g, rng) for _ in range(12)]
        table = spark.createDataFrame(list(enumerate(docs)), "doc_id long, payload string")
        want = sorted((i, d, p, v) for i, q in enumerate(queries) for d, text in enumerate(docs) for p, v in plainly(text, q))
        for mode, size, fan in (("pruned", 3, 4096), ("enumerate", 5, 2), ("speculative", 3, 3)):
            monkeypatch.setattr(E, "FAN", fan)
            monkeypatch.setattr(E, "FAN_BITS", 1)
            parts = document_chunks(table, size)
            engine = PathEngine(queries, degrade(g, 0.4, seed) if mode == "speculative" else g, mode)
            flat = lambda pos, size=size: (pos >> 20) * size + (pos & ((1 << 20) - 1))
            got = sorted((r["query"], r["doc_id"], flat(r["pos"]), r["value"]) for r in engine.matches(parts).collect())
            assert got == want, (mode, size, fan)
            if mode != "speculative":
                continue
            counts = {r["query"]: r["matches"] for r in engine.counts(parts).collect()}
            assert counts == {i: sum(w[0] == i for w in want) for i in range(len(queries))}, mode


def random_text(g, rng, tag="t0", depth=0):
    kids = g.children().get(tag, [])
    inner = "".join(random_text(g, rng, rng.choice(kids), depth + 1) for _ in range(rng.randint(0, 3))) if kids and depth < 5 else ""
    return f"<{tag}>{rng.choice(['x', '', 'y'])}{inner}</{tag}>"


def test_broken_documents_are_left_out_or_fail(spark):
    from nestpath.operators.grammar import from_text
    from nestpath.sources.builders import document_chunks

    docs = spark.createDataFrame([(1, "<r><a>1</a><a>2</a></r>"), (2, "<r><a>1</a></a></r></r>"), (3, "<r><z><a>3</a></z></r>"), (4, None)], "doc_id long, payload string")
    parts = document_chunks(docs, 2)
    got = PathEngine(["/r/a"], from_text("r: a"), bad="skip").matches(parts).collect()
    assert {(r["doc_id"], r["value"]) for r in got if r["doc_id"] != 3} == {(1, "1"), (1, "2")}
    with pytest.raises(Exception, match="does not follow|fits no state"):
        PathEngine(["/r/a"], from_text("r: a")).matches(parts).collect()
