"""The chunk kernel over whole columns of tags: the same segments as ``kernel.run``, made level by level.

A text is read into arrays of tags. All start tags of one depth are moved at once: what a tag finds is the level (a map
from state to paths) behind its parent's start tag, and a level with a name gives the next level, worked out once a
chunk and then looked up for each tag. ``moves`` still counts the moves of the paths, a level's states for each tag.
What does not fit (attributes, comments, failed speculation, broken documents, many forks or great depth) gives None, and
the kernel that goes tag by tag does the whole chunk.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from .automaton import START, Dfa
from .infer import Feasible
from .kernel import EACH, Mapping, Policy, Segment, Want
from .lex import unescape

LEAST = 256  # characters from which arrays are worth their making
FORKS, DEPTH, NAME = 64, 128, 64  # most end tags above an empty stack, levels, and bytes of a name that arrays are made for
NAMES = re.compile(r"[A-Za-z_][\w.:-]*", re.ASCII)
_MASKS = np.array([(1 << 8 * i) - 1 for i in range(9)], np.uint64)
_ODD = np.uint64(0x9E3779B97F4A7C15)


@dataclass
class Tags:
    """Tags of a text: what they are (0 end, 1 start, 2 both), numbers of their names, and where the text behind each stands."""

    raw: bytes
    kind: np.ndarray
    code: np.ndarray
    names: list[str]
    begin: np.ndarray
    end: np.ndarray

    def __len__(self) -> int:
        return len(self.kind)

    def value(self, i: int) -> str:
        return unescape(self.raw[self.begin[i] : self.end[i]].decode())


@dataclass
class Block:
    """Outputs of one segment that share all but places and texts; anc and syms have a row an output."""

    epoch: int
    mask: int
    sub: int
    pos: np.ndarray
    anc: np.ndarray
    syms: np.ndarray
    values: list[str] | None

    def rows(self) -> list[tuple]:
        values = self.values or [None] * len(self.pos)
        return [(self.epoch, self.mask, self.sub, p, self.epoch, tuple(a), tuple(y), v) for p, a, y, v in zip(self.pos.tolist(), self.anc.tolist(), self.syms.tolist(), values, strict=True)]

    def array(self, kind: pa.StructType) -> pa.StructArray:
        n = len(self.pos)
        lists = lambda rows, k: pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * rows.shape[1]), pa.array(rows.reshape(-1), k.value_type))
        same = {"epoch": self.epoch, "mask": f"{self.mask:x}", "sub": self.sub, "taken": self.epoch}
        own = {"pos": pa.array(self.pos, pa.int64()), "anc": lists(self.anc, kind.field("anc").type), "syms": lists(self.syms, kind.field("syms").type)}
        own["value"] = pa.nulls(n, pa.string()) if self.values is None else pa.array(self.values, pa.string())
        return pa.StructArray.from_arrays([own[f.name] if f.name in own else pa.repeat(pa.scalar(same[f.name], f.type), n) for f in kind], fields=list(kind))


def read(text: str) -> Tags | None:
    """The tags of a text as arrays, as ``lex.markup`` finds them, or None where some tag is more than a plain name."""
    if len(text) < LEAST:
        return None
    raw = text.encode()
    held = raw + bytes(NAME + 8)
    buf = np.frombuffer(held, np.uint8, len(raw))
    lt, gt = np.flatnonzero(buf == 60), np.flatnonzero(buf == 62)
    if not len(lt):
        return None
    if len(gt) != len(lt) or (gt < lt).any() or (gt[:-1] > lt[1:]).any():  # texts may have > in them
        at = np.searchsorted(gt, lt)
        if at[-1] >= len(gt):
            return None
        gt = gt[at]
        if (gt[:-1] > lt[1:]).any():
            return None
    close = buf[lt + 1] == 47
    own = (buf[gt - 1] == 47) & (gt - 1 > lt + close)
    first = lt + 1 + close
    size = gt - own - first
    if size.min() < 1 or size.max() > NAME:
        return None
    wide = np.ndarray((len(raw) + NAME,), "<u8", held, strides=(1,))
    words = [wide[first] & _MASKS[np.minimum(size, 8)]]
    for k in range(8, int(size.max()), 8):
        words.append(wide[first + k] & _MASKS[np.clip(size - k, 0, 8)])
    key = words[0] * _ODD
    for w in words[1:]:
        key = (key ^ (key >> np.uint64(29)) ^ w) * _ODD
    slot = (key >> np.uint64(48)).astype(np.int64)
    told = np.full(1 << 16, -1, np.int64)
    told[slot] = np.arange(len(slot))
    one = told[slot]  # some tag of the same slot
    if any((w != w[one]).any() for w in words):
        return None
    used = np.flatnonzero(told >= 0)
    names = [raw[first[i] : first[i] + size[i]] for i in told[used]]
    names = [n.decode("latin-1") for n in names]
    if not all(map(NAMES.fullmatch, names)):
        return None
    number = np.zeros(1 << 16, np.int32)
    number[used] = np.arange(len(used))
    kind = np.where(close, 0, np.where(own, 2, 1)).astype(np.int8)
    return Tags(raw, kind, number[slot], names, gt + 1, np.append(lt[1:], len(raw)))


class _Levels:
    """Levels by number, and which one a name leads to from each."""

    def __init__(self, dfa: Dfa, names: list[str]):
        self.dfa, self.names = dfa, names
        self.levels: list[dict[int, int]] = []
        self.number: dict[tuple, int] = {}
        self.to = np.full((16, len(names)), -1, np.int32)
        self.live = np.zeros(16, np.int64)
        self.hits: list[list[tuple[int, int]]] = []  # (mask, sub) that a start tag with this level behind it accepts

    def of(self, level: dict[int, int]) -> int:
        key = tuple(level.items())
        if (n := self.number.get(key)) is None:
            n = self.number[key] = len(self.levels)
            self.levels.append(level)
            self.hits.append([(mask, s) for q, mask in level.items() for s in self.dfa.accept[q]])
            if n >= len(self.to):
                self.to = np.concatenate([self.to, np.full_like(self.to, -1)])
                self.live = np.concatenate([self.live, np.zeros_like(self.live)])
            self.live[n] = len(level)
        return n

    def moved(self, before: np.ndarray, code: np.ndarray) -> np.ndarray:
        got = self.to[before, code]
        if (new := got < 0).any():
            for k in np.unique(before[new].astype(np.int64) * len(self.names) + code[new]).tolist():
                n, c = divmod(k, len(self.names))
                level: dict[int, int] = {}
                for q, mask in self.levels[n].items():
                    p = self.dfa.move(q, self.names[c])
                    level[p] = level.get(p, 0) | mask
                to = self.of(level)
                self.to[n, c] = to
            got = self.to[before, code]
        return got


def run(tags: Tags, base: int, dfa: Dfa, table: Feasible, policy: Policy, *, known: tuple[int, list[int]] | None = None, first: bool = False, wants: dict[int, Want] | None = None) -> Segment | None:
    """The one segment of a chunk, with its outputs in ``blocks``, or None where ``kernel.run`` has to do it."""
    wants = wants or {}
    places = any(w.chain or w.above is not None for w in wants.values())
    everything = tuple(range(len(dfa)))
    spec, given, n = policy.mode == "speculative", list(known[1]) if known else [], len(tags)
    looked = 0
    kind, code, names = tags.kind, tags.code, tags.names
    step = np.where(kind == 0, -1, np.where(kind == 1, 1, 0))
    depth = np.cumsum(step)
    lowest = np.minimum.accumulate(np.minimum(depth, 0))
    forks = np.flatnonzero(np.diff(lowest, prepend=0) < 0)
    if len(forks) > FORKS:
        return None
    if known:
        todo: tuple[int, ...] = (known[0],)
    elif first:
        todo = (START,)
    elif policy.mode == "none" or 1 not in policy.points:
        todo = everything
    else:
        looked += 1
        name = names[code[0]]
        found = table.at_end(name) if kind[0] == 0 else table.at_start(name)
        todo = found if found else everything if spec else found or ()
    seg = Segment(first=0, last=n, starts=len(todo))
    origins: list[tuple] = [(q, (), (k,)) for k, q in enumerate(todo)]
    level: dict[int, int] = {}
    for k, q in enumerate(todo):
        level[q] = level.get(q, 0) | 1 << k
    most, switches, moves = len(level), 0, 0
    seen = _Levels(dfa, names)
    opened: list[int] = []
    ends = [*forks.tolist(), n]
    begin = 0
    for epoch, end in enumerate(ends):
        if begin < end and kind[begin] and epoch and policy.mode != "none" and 3 in policy.points and not known:
            found = table.at_start(names[code[begin]])
            looked += 1
            if spec:
                if found is not None and set(found) != set(level):
                    return None
            elif found is not None:
                level = {q: m for q, m in level.items() if q in found}
        if not level:
            return None
        if policy.switch and len(level) == 1 and begin < n and (not epoch or begin < end):
            switches += 1
        top = seen.of(level)
        after, opened, moved = _forest(tags, begin, end, depth[begin:end] + epoch, seen, top, epoch, base, wants, seg)
        if after is None:
            return None
        moves += moved
        if end == n:
            break
        name = names[code[end]]
        moves += len(level)
        fresh: list = []
        nxt: dict[int, int] = {}
        for q, mask in level.items():
            if known:
                back = (given.pop(),) if given else ()
            elif policy.mode != "none" and 2 in policy.points and name in table.known:
                back = table.popped(name, q)
                looked += 1
            else:
                back = tuple(p for p in everything if dfa.move(p, name) == q)
            for k, (q_in, need, chain) in enumerate(origins):
                if mask >> k & 1:
                    for p in back:
                        nxt[p] = nxt.get(p, 0) | 1 << len(fresh)
                        fresh.append((q_in, (*need, p), (*chain, len(fresh))))
        if not fresh:
            return None
        origins, level = fresh, nxt
        most = max(most, len(level))
        begin = end + 1
    stack = [level, *(seen.levels[after[i - begin]] for i in opened)]
    level = stack.pop()
    live = 0
    for m in level.values():
        live |= m
    for k, (q_in, need, chain) in enumerate(origins):
        if live >> k & 1:
            of = lambda lv, k=k: next((q for q, m in lv.items() if m >> k & 1), None)
            seg.maps.append(Mapping(q_in, need, of(level), tuple(of(lv) for lv in stack), chain))
    seg.lookups, seg.taken, seg.open_tags = looked, len(forks), tuple(names[code[i]] for i in opened)
    seg.left_at = tuple(base + i for i in opened) if places else ()
    seg.moves, seg.most, seg.switches = moves, most, switches
    return seg


def _forest(tags: Tags, begin: int, end: int, depth: np.ndarray, seen: _Levels, top: int, epoch: int, base: int, wants: dict[int, Want], seg: Segment):
    """Levels behind the start tags of a stretch that never goes below its floor, the tags still open, and the moves."""
    kind, code = tags.kind[begin:end], tags.code[begin:end]
    after = np.full(end - begin, -1, np.int32)
    starts = np.flatnonzero(kind)
    if not len(starts):
        return after, [], 0
    above = depth[starts] - (kind[starts] == 1)  # levels of the stretch above each start tag
    if above.max() >= DEPTH:
        return None, [], 0
    starts = starts[np.argsort(above.astype(np.uint8), kind="stable")]
    rows = np.split(starts, np.cumsum(np.bincount(above))[:-1])
    parents: list[np.ndarray] = []  # of each row, numbers in the row above
    moves, last = 0, None
    for r, row in enumerate(rows):
        if r:
            holders = rows[r - 1]
            which = np.flatnonzero(kind[holders] == 1)
            cuts = np.append(np.searchsorted(row, holders[which]), len(row))
            parent = np.repeat(which, np.diff(cuts))
            before = last[parent]
        else:
            parent, before = None, np.full(len(row), top, np.int32)
        last = seen.moved(before, code[row])
        after[row] = last
        parents.append(parent)
        moves += int(seen.live[before].sum()) + int(seen.live[last[kind[row] == 1]].sum())
    floor = int(depth[-1])  # tags that stay open
    opened = [int(rows[r][kind[rows[r]] == 1][-1]) for r in range(floor)]
    moves -= sum(int(seen.live[after[i]]) for i in opened)
    hit = np.array([bool(h) for h in seen.hits])
    for r, row in enumerate(rows):
        accepts = np.flatnonzero(hit[after[row]])
        if len(accepts):
            _record(tags, begin, code, rows, parents, r, accepts, after, seen, epoch, base, wants, seg)
    return after, [begin + i for i in opened], moves


def _record(tags, begin, code, rows, parents, r, accepts, after, seen, epoch, base, wants, seg) -> None:
    """Outputs and counts of accepting start tags, numbers ``accepts`` of row r."""
    symbol = np.array([seen.dfa.symbol.get(x, 0) for x in seen.names], np.int32)
    none, level = np.zeros((0, 0), np.int64), after[rows[r][accepts]]

    def chain(which: np.ndarray) -> np.ndarray:
        """Tags of the stretch from the outermost open one down to each of the row's tags."""
        cols = [rows[r][which]]
        for k in range(r, 0, -1):
            which = parents[k][which]
            cols.append(rows[k - 1][which])
        return np.stack(cols[::-1], axis=1)

    def put(mask, s, pos, anc=none, syms=none, values=None):
        m = len(pos)
        seg.blocks.append(Block(epoch, mask, s, pos, anc if len(anc) else np.zeros((m, 0), np.int64), syms if len(syms) else np.zeros((m, 0), np.int32), values))

    hits: dict[tuple[int, int], list[int]] = {}
    for n in np.unique(level).tolist():
        for mask, s in seen.hits[n]:
            hits.setdefault((mask, s), []).append(n)
    for (mask, s), levels in hits.items():
        want = wants.get(s, EACH)
        which = accepts if len(levels) == 1 and (level == levels[0]).all() else accepts[np.isin(level, levels)]
        if want.test:
            which = which[[want.test(tags.value(begin + i)) for i in rows[r][which].tolist()]]
            if not len(which):
                continue
        at = base + begin + rows[r][which]
        if want.count:
            seg.counts[epoch, mask, s] += len(which)
        elif want.above is None:
            lines = chain(which) if want.chain else none
            values = None
            if want.value:
                here = begin + rows[r][which]
                values = [tags.raw[i:j].decode() for i, j in zip(tags.begin[here].tolist(), tags.end[here].tolist(), strict=True)]
                if b"&" in tags.raw:
                    values = list(map(unescape, values))
            put(mask, s, at, base + begin + lines if want.chain else none, symbol[code[lines]] if want.chain else none, values)
        elif want.above < 0:
            once = which[np.unique(parents[r][which], return_index=True)[1]] if r else which[:1]
            lines = chain(once)
            put(mask, s, base + begin + rows[r][once], base + begin + lines, symbol[code[lines]])
        elif want.above <= r:
            holders = which
            for k in range(r, r - want.above, -1):
                holders = parents[k][holders]
            anc = base + begin + rows[r - want.above][np.unique(holders)]
            put(mask, s, np.full(len(anc), -1), anc[:, None])
        else:
            put(mask, s, np.array([r - want.above - 1]))
