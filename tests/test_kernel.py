"""The machine: worked examples, and every engine against the sequential run on random grammars and documents."""

import random

import pytest

from nestpath.operators.automaton import START, Dfa
from nestpath.operators.grammar import Grammar, degrade, from_text, static_tree
from nestpath.operators.infer import automaton_only, bounded, closure
from nestpath.operators.kernel import Mapping, Policy, Violation, compose, run
from nestpath.operators.lex import markup
from nestpath.operators.paths import decompose, generate, parse

RUNNING = from_text("a: b c; b: a")
DFA = Dfa(parse("/a/b/a/c"))


def rows(t):
    return {(tag, kind): {s for x, k, s in t.rows() if (x, k) == (tag, kind)} for tag, kind, _ in t.rows()}


def test_closure_of_the_recursive_example():
    assert rows(closure(RUNNING, DFA)) == {("a", "start"): {0, 1, 3}, ("b", "start"): {0, 2, 4}, ("c", "start"): {0, 2, 4}, ("a", "end"): {0, 2, 4}, ("b", "end"): {0, 3}, ("c", "end"): {0, 5}}


def test_bounded_unfolding_of_the_recursive_example():
    assert rows(bounded(static_tree(RUNNING), DFA)) == {("a", "start"): {1, 3}, ("b", "start"): {2}, ("c", "start"): {2, 4}, ("a", "end"): {2, 4}, ("b", "end"): {3}, ("c", "end"): {0, 5}}


def test_five_pushes_and_two_matches():
    doc = markup("<a><b><a><c></c><c></c></a></b></a>")
    got = run(doc, 0, DFA, closure(RUNNING, DFA), Policy(), known=(START, []))[0]
    assert [o[3] for o in got.outs] == [3, 5]


def test_inner_b_is_lost_by_the_bounded_table_only():
    doc = markup("<a><b><a><b></b></a></b></a>")[3:]
    exact = run(doc, 3, DFA, closure(RUNNING, DFA), Policy())[0]
    assert any(m.q_in == 4 and m.need == (3, 2, 1) for m in exact.maps)
    with pytest.raises(Violation):
        run(doc, 3, DFA, bounded(static_tree(RUNNING), DFA), Policy())


def document(g, tag, rng, depth=0):
    kids = g.children().get(tag, [])
    inner = "".join(document(g, rng.choice(kids), rng, depth + 1) for _ in range(rng.randint(0, 3))) if kids and depth < 6 else "x"
    return f"<{tag}>{inner}</{tag}>"


def linked(parts, dfa, table, policy):
    q, stack, hits, redone = START, [], [], 0
    for tokens, base, segments in parts:
        for s in segments:
            fit = [m for m in s.maps if m.q_in == q and tuple(stack[::-1][: len(m.need)]) == m.need]
            if not fit:
                redone += 1
                s = run(tokens, base, dfa, table, policy, known=(q, stack), span=(s.first, s.last))[0]
                fit = s.maps
            assert len(fit) == 1
            m = fit[0]
            hits += [(o[2], o[3]) for o in s.outs if o[1] >> m.chain[o[0]] & 1]
            stack = stack[: len(stack) - len(m.need)] + list(m.left)
            q = m.q_out
    return sorted(hits), redone


@pytest.mark.parametrize("seed", range(25))
def test_engines_agree(seed):
    rng = random.Random(seed)
    n = rng.randint(2, 7)
    tags = [f"t{i}" for i in range(n)]
    edges = {(tags[rng.randint(0, i)], tags[i]) for i in range(1, n)} | {(rng.choice(tags), rng.choice(tags)) for _ in range(rng.randint(0, 4))}
    g = Grammar("t0", frozenset(edges))
    tokens = markup(document(g, "t0", rng))
    dfa = Dfa([parse(q)[0] for q in generate(g, rng.randint(1, 5), seed, 0.3, 0.2, distinct=False)])
    exact = closure(g, dfa)
    want = sorted((o[2], o[3]) for o in run(tokens, 0, dfa, exact, Policy(), known=(START, []))[0].outs)
    cases = {
        "none": (automaton_only(dfa, set(g.tags)), Policy("none")),
        "exact": (exact, Policy()),
        "no switch": (exact, Policy(switch=False)),
        "one point": (exact, Policy(points=(1,))),
        "partial": (closure(degrade(g, rng.choice([0.2, 0.4, 0.8]), seed), dfa), Policy("speculative")),
        "bounded": (bounded(static_tree(g), dfa), Policy("speculative")),
    }
    for size in (1, 2, 3, 7):
        for name, (table, policy) in cases.items():
            parts = [(tokens[c : c + size], c, run(tokens[c : c + size], c, dfa, table, policy, first=c == 0)) for c in range(0, len(tokens), size)]
            got, redone = linked(parts, dfa, table, policy)
            assert got == want, name
            if policy.mode != "speculative":
                assert redone == 0


def test_composition_is_associative_and_has_an_identity():
    a, b, c = Mapping(1, (), 4, (1, 2, 3)), Mapping(4, (3,), 3, (7, 8)), Mapping(3, (8, 7, 2), 2, ())
    left, right = compose(compose(a, b), c), compose(a, compose(b, c))
    assert left == right == Mapping(1, (), 2, (1,))
    assert compose(Mapping(1, (), 1, ()), a) == a and compose(a, Mapping(5, (), 5, ())) is None


@pytest.mark.parametrize("query,subs", [("/w/r/c[descendant::x or descendant::y or descendant::z]/n", 5), ("/w/c[d and o]/o/i", 4), ("/w/o[i/b or u or p or q]/i/p", 6), ("/c/k[d]/s", 3), ("//k/ancestor::li/t", 3), ("/h/*/n[parent::b]/u", 1)])
def test_number_of_subqueries(query, subs):
    assert sum(len(decompose(p).subs) for p in parse(query)) == subs


def test_degraded_grammars_keep_the_root_and_their_share():
    g = from_text("r: a b c d; a: e f; b: g h")
    for keep in (0.2, 0.4, 0.8):
        d = degrade(g, keep, 1)
        assert d.root == "r" and len(d.tags) == max(1, round(keep * len(g.tags))) and d.edges <= g.edges
