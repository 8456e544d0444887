"""One chunk of a document through the stack automaton, from one known state or from every state that can be.

All paths of a chunk read the same tags, so their stacks have equal heights: a level is a map from state to the set
(a bit mask) of paths in that state, a start tag pushes the level and joins paths that reach one state, an end tag
takes the level back. Only an end tag above an empty stack forks paths, one for each state that may have been
pushed before the chunk. A lone state needs neither maps nor masks and runs on a plain stack.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass, field

from .automaton import START, Dfa
from .infer import Feasible
from .lex import Token, unescape


@dataclass(frozen=True)
class Want:
    """What is kept of a subquery's matches.

    count: their number alone. above: the place of the element so many levels up, once each, with no value (-1: the
    chain above the match, once each). Otherwise each match, with its chain if ``chain`` and its text if ``value``.
    """

    count: bool = False
    chain: bool = False
    value: bool = True
    above: int | None = None
    test: Callable[[str], bool] | None = None  # on the text before the first child


EACH = Want()


@dataclass(frozen=True)
class Policy:
    """mode: none (enumerate), exact or speculative; points: which of the three prunings act; switch: plain stacks."""

    mode: str = "exact"
    points: tuple[int, ...] = (1, 2, 3)
    switch: bool = True


@dataclass(frozen=True)
class Mapping:
    """Start state, states taken from the inherited stack (first first), end state, states left pushed (top last)."""

    q_in: int
    need: tuple[int, ...]
    q_out: int
    left: tuple[int, ...]
    chain: tuple[int, ...] = ()  # the path's number in each epoch, by which outputs are chosen


@dataclass
class Segment:
    first: int  # token
    last: int = 0
    starts: int = 0
    maps: list[Mapping] = field(default_factory=list)
    outs: list[tuple] = field(default_factory=list)  # (epoch, mask, sub, position, taken levels, chain positions, chain symbols, value)
    blocks: list = field(default_factory=list)  # outputs as columns, where the kernel over columns made them
    counts: Counter = field(default_factory=Counter)  # of (epoch, mask, sub)
    lookups: int = 0  # questions to the table of feasible states, at any of the three points
    left_at: tuple[int, ...] = ()
    taken: int = 0  # end tags that met an empty local stack
    open_tags: tuple[str, ...] = ()  # start tags left open, whatever the states
    moves: int = 0
    switches: int = 0
    most: int = 0


def compose(a: Mapping, b: Mapping) -> Mapping | None:
    """The mapping of a chunk after another, or None where they do not fit."""
    if a.q_out != b.q_in:
        return None
    n = min(len(a.left), len(b.need))
    if n and a.left[len(a.left) - n :][::-1] != b.need[:n]:
        return None
    return Mapping(a.q_in, a.need + b.need[n:], b.q_out, a.left[: len(a.left) - n] + b.left)


class Violation(ValueError):
    """The document breaks the grammar that was declared for it."""


def run(tokens: list[Token], base: int, dfa: Dfa, table: Feasible, policy: Policy, *, known: tuple[int, list[int]] | None = None, first: bool = False, wants: dict[int, Want] | None = None, span: tuple[int, int] | None = None) -> list[Segment]:
    """Segments of a chunk: one, or in speculative mode as many as lookups replaced the live set.

    known: the state and stack to start from, which makes the run sequential. base: the position of token 0.
    wants: what to keep of each subquery's matches; each, with its text, unless said.
    """
    wants = wants or {}
    places = any(w.chain or w.above is not None for w in wants.values())
    symbol = dfa.symbol.get
    everything = tuple(range(len(dfa)))
    begin, end = span or (0, len(tokens))
    move, accept = dfa.move, dfa.accept
    spec = policy.mode == "speculative"
    given = list(known[1]) if known else []

    def start_set(i: int) -> tuple[int, ...]:
        if known:
            return (known[0],)
        if first and i == begin:
            return (START,)
        if i >= end or policy.mode == "none" or 1 not in policy.points:
            return everything
        looked[0] += 1
        found = table.at_end(tokens[i][1]) if tokens[i][0] else table.at_start(tokens[i][1])
        return found if found else everything if spec else found or ()

    looked = [0]
    segments: list[Segment] = []
    i, todo = begin, start_set(begin)
    while True:
        seg = Segment(first=i, starts=len(todo))
        origins: list[tuple[int, tuple[int, ...], tuple[int, ...]]] = [(q, (), (k,)) for k, q in enumerate(todo)]
        level: dict[int, int] = {}
        for k, q in enumerate(todo):
            level[q] = level.get(q, 0) | 1 << k
        stack: list[dict[int, int]] = []
        at: list[int] = []
        names: list[str] = []
        epoch = taken = 0
        after_pop, plain, restart = False, False, None
        outs, moves, most, switches, seen = seg.outs, 0, len(level), 0, set()

        def record(mask: int, s: int, above: list[int]) -> None:
            """Keep a match of sub s at token i, whose open local ancestors stand at ``above``."""
            want, text = wants.get(s, EACH), tokens[i][4]
            if want.test and not want.test(unescape(text)):
                return
            if want.count:
                seg.counts[epoch, mask, s] += 1
            elif want.above is None:
                value = unescape(text) if want.value else None
                if want.chain:
                    outs.append((epoch, mask, s, base + i, taken, (*above, base + i), (*(symbol(x, 0) for x in names), symbol(tokens[i][1], 0)), value))
                else:
                    outs.append((epoch, mask, s, base + i, taken, (), (), value))
            elif want.above < 0:
                key = (epoch, mask, s, above[-1] if above else None, taken)
                if key not in seen:
                    seen.add(key)
                    outs.append((epoch, mask, s, base + i, taken, (*above, base + i), (*(symbol(x, 0) for x in names), symbol(tokens[i][1], 0)), None))
            elif not want.above:
                outs.append((epoch, mask, s, -1, taken, (base + i,), (), None))
            else:
                near = want.above <= len(above)
                key = (epoch, mask, s, above[-want.above], -1) if near else (epoch, mask, s, taken, want.above - len(above))
                if key not in seen:
                    seen.add(key)
                    outs.append((epoch, mask, s, -1, taken, (above[-want.above],), (), None) if near else (epoch, mask, s, len(above) - want.above - 1, taken, (), (), None))

        while i < end:
            slash, name, _, own, _ = tokens[i]
            if policy.switch and len(level) == 1 and not stack and not after_pop:
                # One state on an empty stack: run on a plain stack up to the next end tag that meets it empty.
                if not plain:
                    plain, switches = True, switches + 1
                (q, mask), pile, where = next(iter(level.items())), [], at
                while i < end:
                    slash, name, _, own, _ = tokens[i]
                    if slash:
                        if not pile:
                            break
                        q = pile.pop()
                        names.pop()
                        if places:
                            where.pop()
                    else:
                        got = move(q, name)
                        if accept[got]:
                            for s in accept[got]:
                                record(mask, s, where)
                        if not own:
                            pile.append(q)
                            names.append(name)
                            q = got
                            if places:
                                where.append(base + i)
                    i += 1
                    moves += 1
                level, stack = {q: mask}, [{p: mask} for p in pile]
                if i >= end:
                    break
            plain = False
            if slash:
                moves += len(level)
                if stack:
                    level = stack.pop()
                    names.pop()
                    if places:
                        at.pop()
                    i += 1
                    continue
                fresh: list = []
                nxt: dict[int, int] = {}
                for q, mask in level.items():
                    if known:
                        back = (given.pop(),) if given else ()
                    elif policy.mode != "none" and 2 in policy.points and name in table.known:
                        back = table.popped(name, q)
                        looked[0] += 1
                    else:
                        back = tuple(p for p in everything if move(p, name) == q)
                    for k, (q_in, need, chain) in enumerate(origins):
                        if mask >> k & 1:
                            for p in back:
                                nxt[p] = nxt.get(p, 0) | 1 << len(fresh)
                                fresh.append((q_in, (*need, p), (*chain, len(fresh))))
                if not fresh:
                    if not spec or known:
                        raise Violation(f"</{name}> at {base + i} fits no state")
                    found = table.at_end(name)
                    looked[0] += 1
                    restart = everything if found is None or i == seg.first else found
                    origins, level = [], {}
                    break
                origins, level, epoch, taken, after_pop = fresh, nxt, epoch + 1, taken + 1, True
                most = max(most, len(level))
                i += 1
                continue
            if after_pop:
                after_pop = False
                if policy.mode != "none" and 3 in policy.points and not known and not stack:
                    found = table.at_start(name)
                    looked[0] += 1
                    if spec:
                        if found is not None and set(found) != set(level) and i > seg.first:
                            restart = found
                            break
                    elif found is not None:
                        level = {q: m for q, m in level.items() if q in found}
                if len(level) == 1 and policy.switch:
                    continue
            new: dict[int, int] = {}
            for q, mask in level.items():
                got = move(q, name)
                new[got] = new.get(got, 0) | mask
            moves += len(level)
            for q, mask in new.items():
                for s in accept[q]:
                    record(mask, s, at)
            if not own:
                stack.append(level)
                names.append(name)
                level = new
                if places:
                    at.append(base + i)
            i += 1
        live = 0
        for m in level.values():
            live |= m
        for k, (q_in, need, chain) in enumerate(origins):
            if live >> k & 1:
                of = lambda lv, k=k: next((q for q, m in lv.items() if m >> k & 1), None)
                seg.maps.append(Mapping(q_in, need, of(level), tuple(of(lv) for lv in stack), chain))
        seg.lookups, looked[0] = looked[0], 0
        seg.taken, seg.open_tags = taken, tuple(names)
        seg.last, seg.left_at, seg.moves, seg.most, seg.switches = i, tuple(at), moves, most, switches
        segments.append(seg)
        if restart is None:
            return segments
        todo = restart
