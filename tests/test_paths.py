"""Query sets, rewriting, degraded grammars and the fold's monoid, all on the driver."""

import json
import random

import pytest

from nestpath.operators.engine import PathEngine, Walk, combine, segment_row
from nestpath.operators.grammar import degrade, from_text
from nestpath.operators.kernel import run
from nestpath.operators.lex import json_tokens, markup
from nestpath.operators.paths import clauses, generate, parse
from nestpath.sources.builders import grammar


@pytest.mark.parametrize("family,n", [("trade", 200), ("catalog", 80), ("pages", 80), ("flatrows", 40)])
def test_query_sets_hold_different_queries(family, n):
    for p_test in (0.0, 0.2):
        queries = generate(grammar(family), n, n, p_test=p_test)
        assert len(set(queries)) == n and any("[" in q for q in queries) == bool(p_test)


def test_a_grammar_too_small_for_so_many_queries_says_so():
    with pytest.raises(ValueError):
        generate(from_text("a: b"), 50, 1)


def test_degraded_places_leave_tags_known_elsewhere():
    g = grammar("catalog")
    d = degrade(g, 0.4, 1, places=True)
    assert len(d.edges) == round(0.4 * len(g.edges)) and d.edges < g.edges and d.partial
    assert any(t in d.tags and {p for p, c in d.edges if c == t} < {p for p, c in g.edges if c == t} for t in ("key", "name", "nationkey", "price"))


def test_conditions_as_alternatives():
    assert clauses(("and", (("or", (("node", 1), ("node", 2))), ("not", (("node", 3),))))) == [(-4, 1), (-4, 2)]
    assert clauses(("not", (("and", (("node", 1), ("node", 2))),))) == [(-2,), (-3,)]


def test_queries_that_no_valid_document_answers():
    assert PathEngine(["/world/nation", "/world/region/name", "/world/region[qty]/name", "/world/region[not(qty)]/name"], grammar("trade")).empty() == {0, 2}


@pytest.mark.parametrize("seed", range(20))
def test_composed_rows_move_the_walk_as_their_parts_do(seed):
    rng = random.Random(seed)
    text = "<a>" + "".join(rng.choice(["<b><a>", "<c/>", "</a></b>"]) for _ in range(30)) + "</a>"
    tokens, depth, good = markup(text), 0, []
    for t in tokens[:-1]:  # drop what would close too much
        depth += -1 if t[0] else (not t[3])
        if depth < 1:
            depth += 1
            continue
        good.append(t)
    engine = PathEngine(["/a/b/a/c", "//c"], None)
    names = ["doc_id", "chunk_no", "seg", "first", "last", "starts", "maps", "left_at", "taken", "open_tags"]
    rows = [dict(zip(names, segment_row(0, k, 0, run(good[k : k + 4], k << 20, engine.dfa, engine.table, engine.mode.policy, first=not k)[0])[:10], strict=True)) for k in range(0, len(good), 4)]
    one, many = Walk(engine.dfa), Walk(engine.dfa)
    whole = rows[0]
    for r in rows:
        assert many.step(r) is not None
    for r in rows[1:]:
        whole = combine(whole, r)
    assert one.step(whole) is not None and (one.q, one.stack, one.tags) == (many.q, many.stack, many.tags)
    lost, tags = Walk(engine.dfa), {**whole, "maps": []}
    assert lost.step(tags) is None and (lost.q, lost.stack) == (many.q, many.stack)


def test_the_rewriting_keeps_what_it_cannot_say_plainly():
    assert [[s.axis for s in p] for p in parse("//a/b/ancestor::c")] == [["", "", "ancestor"]]
    assert [[s.name for s in p] for p in parse("/a/*/c[parent::x or parent::y]")] == [["a", "x", "c"], ["a", "y", "c"]]


def tree_tokens(value, tag):
    """JSON tokens by a walk of the parsed tree."""
    if isinstance(value, list):
        return [t for x in value for t in tree_tokens(x, tag)]
    if isinstance(value, dict):
        return [("", tag, "", "", ""), *(t for k, v in value.items() for t in tree_tokens(v, k)), ("/", tag, "", "", "")]
    return [("", tag, "", "", "" if value is None else value if isinstance(value, str) else json.dumps(value)), ("/", tag, "", "", "")]


@pytest.mark.parametrize("seed", range(60))
def test_json_is_read_without_a_tree(seed):
    rng = random.Random(seed)

    def value(depth):
        kind = rng.random()
        if depth < 4 and kind < 0.3:
            return {rng.choice(["a", "b", 'c"d', "e\\", "é"]) + str(k): value(depth + 1) for k in range(rng.randint(0, 3))}
        if depth < 4 and kind < 0.5:
            return [value(depth + 1) for _ in range(rng.randint(0, 3))]
        return rng.choice([None, True, False, 12, -0.5, 1e20, "", 'x"{},[]:\\', "\n\u20ac"])

    v = value(0)
    for text in (json.dumps(v), json.dumps(v, indent=1, ensure_ascii=False)):
        assert json_tokens(text, "r") == tree_tokens(v, "r")


@pytest.mark.parametrize("text", ["{", "[1}", "}", '{"a" 1', "nope", ""])
def test_broken_json_raises_or_is_empty(text):
    if text:
        with pytest.raises(ValueError):
            json_tokens(text)
    else:
        assert json_tokens(text) == []
