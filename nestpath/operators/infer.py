"""Which states can occur at which tag: the exact closure, the bounded unfolding, and what the automaton alone says."""

from __future__ import annotations

from collections import defaultdict

from .automaton import DEAD, START, Dfa
from .grammar import Grammar, Node


class Feasible:
    """Triples (tag, state before the start tag, state after it), and the sets looked up from them."""

    def __init__(self, triples: set[tuple[str, int, int]], known: frozenset[str], exact: bool):
        self.triples, self.known, self.exact = triples, known, exact
        starts, ends, pops = defaultdict(set), defaultdict(set), defaultdict(set)
        for tag, before, after in triples:
            starts[tag].add(before)
            ends[tag].add(after)
            pops[tag, after].add(before)
        self.starts, self.ends = ({t: tuple(sorted(x)) for t, x in d.items()} for d in (starts, ends))
        self.pops = {k: tuple(sorted(x)) for k, x in pops.items()}

    def at_start(self, tag: str) -> tuple[int, ...] | None:
        """States in which the start tag can be read; None for a tag the grammar does not know."""
        return self.starts.get(tag) if tag in self.known else None

    def at_end(self, tag: str) -> tuple[int, ...] | None:
        """States in which the end tag can be read."""
        return self.ends.get(tag) if tag in self.known else None

    def popped(self, tag: str, state: int) -> tuple[int, ...]:
        """States that can come back when the end tag is read in this state: those before its start tag."""
        return self.pops.get((tag, state), ())

    def rows(self) -> list[tuple[str, str, int]]:
        """(tag, kind, state) as start and end sets."""
        return sorted([(t, "start", s) for t, x in self.starts.items() for s in x] + [(t, "end", s) for t, x in self.ends.items() for s in x])


def closure(g: Grammar, dfa: Dfa) -> Feasible:
    """Reachability over (element, state): sound for every valid document, and every entry occurs in one."""
    kids = g.children()
    first = (g.root, START, dfa.move(START, g.root))
    seen, todo = {first}, [first]
    while todo:
        tag, _, state = todo.pop()
        for child in kids.get(tag, ()):
            step = (child, state, dfa.move(state, child))
            if step not in seen:
                seen.add(step)
                todo.append(step)
    return Feasible(seen, frozenset(g.tags), not g.partial)


def bounded(root: Node, dfa: Dfa) -> Feasible:
    """The tree walked once, with cycles unfolded only as long as the automaton has a move that leads on.

    Recursive grammars allow more than this finds, so the table is treated as if its grammar were partial.
    """
    out: set[tuple[str, int, int]] = set()
    tags: set[str] = set()

    def cycle(node: Node, before: int, seen: set) -> None:
        state = dfa.move(before, node.tag)
        if state == DEAD or (id(node), before) in seen:
            return
        seen.add((id(node), before))
        out.add((node.tag, before, state))
        for n in (*node.children, *node.back):
            cycle(n, state, seen)

    todo = [(root, START)]
    while todo:
        node, before = todo.pop()
        state = dfa.move(before, node.tag)
        tags.add(node.tag)
        out.add((node.tag, before, state))
        for n in node.back:
            cycle(n, state, set())
        todo += [(n, state) for n in node.children]
    return Feasible(out, frozenset(tags), False)


def automaton_only(dfa: Dfa, tags: frozenset[str] | set[str]) -> Feasible:
    """Every state before every tag: what can be said without a grammar."""
    todo, done = list(range(len(dfa))), set()
    triples = set()
    while todo:
        s = todo.pop()
        if s in done:
            continue
        done.add(s)
        for t in tags:
            n = dfa.move(s, t)
            triples.add((t, s, n))
            if n not in done:
                todo.append(n)
    return Feasible(triples, frozenset(tags), True)
