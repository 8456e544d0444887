"""The kernel over columns against the kernel that goes tag by tag, and against a text that only the latter can read."""

import random
import time

import pyarrow as pa
import pytest

from nestpath.operators import columns, engine, lex
from nestpath.operators.automaton import START
from nestpath.operators.engine import PathEngine
from nestpath.operators.grammar import Grammar, degrade
from nestpath.operators.kernel import Policy, Violation, run
from nestpath.operators.paths import generate


def document(g, tag, rng, depth=0):
    kids = g.children().get(tag, [])
    text = rng.choice(["", "x > 1", "é", "&lt;a&gt;", "\n'\" 7"])
    if rng.random() < 0.1:
        return f"<{tag}/>{text}"
    inner = "".join(document(g, rng.choice(kids), rng, depth + 1) for _ in range(rng.randint(1, 3))) if kids and depth < 4 else ""
    return f"<{tag}>{text}{inner}</{tag}>{text}"


def as_rows(s):
    outs = [*s.outs, *(o for b in s.blocks for o in b.rows())]
    maps = [(m.q_in, m.need, m.q_out, m.left, m.chain) for m in s.maps]
    return sorted(outs, key=repr), s.counts, maps, s.first, s.last, s.starts, s.lookups, s.left_at, s.taken, s.open_tags, s.moves, s.switches, s.most


@pytest.mark.parametrize("seed", range(20))
def test_columns_give_the_segments_of_the_kernel(seed, monkeypatch):
    monkeypatch.setattr(columns, "LEAST", 0)
    rng = random.Random(seed)
    tags = [f"{'long-name.of' * rng.randint(0, 2)}t{i}" for i in range(rng.randint(2, 7))]
    edges = {(tags[rng.randint(0, i)], tags[i + 1]) for i in range(len(tags) - 1)} | {(rng.choice(tags), rng.choice(tags)) for _ in range(rng.randint(0, 4))}
    g = Grammar(tags[0], frozenset(edges))
    text, done = document(g, tags[0], rng), 0
    at = [m.start() for m in lex.TAG.finditer(text)]
    queries = generate(g, rng.randint(1, 6), seed, 0.3, 0.2, rng.choice([0.0, 0.6]), distinct=False) + [f"//{rng.choice(tags)}[. = '<a>']", f"//{rng.choice(tags)}/{rng.choice(tags)}/.."]
    for mode in rng.sample(list(engine.MODES), 4):
        e = PathEngine(queries, degrade(g, 0.6, seed) if mode == "speculative" else g, mode)
        for count in (False, True):
            wants = e.wants(count=count)
            for size in (5, 40, len(at)):
                for k in range(0, len(at), size):
                    part = text[at[k] : (at + [len(text)])[min(k + size, len(at))]]
                    for options in ({"first": k == 0}, {"known": (START, [1, 0, 2])}):
                        got = columns.run(columns.read(part), 7 << 20, e.dfa, e.table, e.mode.policy, wants=wants, **options)
                        try:
                            want = run(lex.markup(part), 7 << 20, e.dfa, e.table, e.mode.policy, wants=wants, **options)
                        except Violation:
                            want = []
                        if got is not None:
                            assert [as_rows(got)] == [as_rows(s) for s in want]
                            done += 1
                            plain = got.outs + [o for b in got.blocks for o in b.rows()]
                            slow = engine.Segment(0, outs=plain)
                            assert engine._batch([engine.segment_row(0, 1, 0, got)]).column("outs").to_pylist() == engine._batch([engine.segment_row(0, 1, 0, slow)]).column("outs").to_pylist()
    assert done > 3


@pytest.mark.parametrize("text", ["<a b='1'>x</a>", "<a><!-- <b> --></a>", "<a><![CDATA[<b>]]></a>", "<a ><b></b></a>", "<a>< b></a>", "<a></a", "<é></é>", "<a>1 < 2</a>", "<></>"])
def test_other_texts_are_left_to_the_kernel(text):
    assert columns.read(text * 300) is None


def test_names_of_one_slot_are_told_apart(monkeypatch):
    monkeypatch.setattr(columns, "_ODD", columns.np.uint64(1))  # the slots of short names agree
    assert columns.read("<a><b></b></a>" * 300) is None


def test_a_large_chunk_takes_a_fraction_of_the_time():
    text = "<row>" + "".join(f"<{t}>17</{t}>" for t in ("key", "part", "supp", "line", "qty", "price", "discount", "tax")) + "</row>"
    e = PathEngine(["//row[tax]/price"], None, "enumerate")
    go, text = e._run(None), text * 5000
    go(text, 1)
    began = time.process_time()
    found = go(text, 1)[0]
    fast = time.process_time() - began
    began = time.process_time()
    run(lex.markup(text), 1 << 20, e.dfa, e.table, Policy("none"), wants=e.wants())
    assert fast * 2 < time.process_time() - began
    batch = engine._batch([engine.segment_row(0, 1, 0, found)])
    assert isinstance(batch, pa.RecordBatch) and len(batch.column("outs")[0]) == 5000 * 3


@pytest.mark.parametrize("seed", range(25))
def test_places_by_columns_are_those_of_the_emitter(seed, monkeypatch):
    monkeypatch.setattr(columns, "LEAST", 0)
    rng, done = random.Random(seed), 0
    tags = [f"t{i}" for i in range(rng.randint(2, 5))]
    edges = {(tags[rng.randint(0, i)], tags[i + 1]) for i in range(len(tags) - 1)} | {(rng.choice(tags), rng.choice(tags)) for _ in range(3)}
    g = Grammar(tags[0], frozenset(edges))
    text = document(g, tags[0], rng)
    queries = generate(g, 5, seed, 0.3, 0.2, 0.6, distinct=False) + [f"//{t}[{rng.choice(tags)} or {rng.choice(tags)}]/*/{rng.choice(tags)}" for t in tags] + ["//t0/t1/.."]
    e = PathEngine(queries, g, rng.choice(["pruned", "enumerate"]))
    emit, plain = e._emitter(), e._plain()
    at = [m.start() for m in lex.TAG.finditer(text)]
    for cut in {0, at[len(at) // 2], at[len(at) // 3]}:
        for options in ({"known": (START, [])}, {}):
            s = columns.run(columns.read(text[cut:]), 3 << 20, e.dfa, e.table, e.mode.policy, wants=e.wants(), **options)
            where, before = [5, 6, 7, 8, 9, 10, 11], [rng.choice(tags) for _ in range(7)]
            for m in s.maps[:3] if s else ():
                outs = engine._batch([engine.segment_row(4, 3, 0, s)]).column("outs")[0].values
                live = [o for o in outs.to_pylist() if int(o["mask"], 16) >> m.chain[o["epoch"]] & 1]
                want = {(4, *row) for o in live for row in emit(o, where, before)}
                tables, left = e._columns(4, outs, list(m.chain), plain, where, before)
                rest = [o for o in left.to_pylist() if int(o["mask"], 16) >> m.chain[o["epoch"]] & 1]
                fast = [tuple(r.values()) for t in tables for r in t.to_pylist()]
                assert len(fast) == len(set(fast)) and set(fast) | {(4, *row) for o in rest for row in emit(o, where, before)} == want
                done += len(fast)
    assert done or len(at) < 12
