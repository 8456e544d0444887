"""Path queries over chunked documents as Spark plans: parallel kernels, a fold of small mappings, emitted matches.

chunks: (doc_id, chunk_no, text), in order within a document. Only mapping rows, a few numbers a chunk, are
exchanged by document; matches stay where they were found until the fold says which paths were real. The fold is a
tree: where a document has more than ``FAN`` segments, neighbours are composed first, and the states that the
composed rows begin in are handed down again. Predicates are finished level by level, for all queries of a set at
once, by semi-joins of places with the places that they hang on, so that all parts of a match lie on one chain.
"""

from __future__ import annotations

import time
from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import materialize, release, ship_package

from . import columns, lex
from .automaton import START, Dfa
from .grammar import Grammar, static_tree
from .infer import Feasible, automaton_only, bounded, closure
from .kernel import Mapping, Policy, Segment, Violation, Want, compose, run
from .paths import Node, Plan, Step, clauses, compares, decompose, parse

SHIFT = 20  # bits of a position that number the tokens of a chunk
FAN, FAN_BITS = 4096, 10  # most segments of a document that one task links, and bits of chunk numbers that a composed row spans
GROUP_BYTES, SLICE_BYTES = 1 << 20, 1 << 22  # encoded segments of a row group; what is turned into Python objects at once
BATCH_BYTES = 1 << 23  # chunk text that goes to Python at once
MANY = 64  # outputs of a segment from which they are read by columns
MAPS = "array<struct<q_in: int, need: array<int>, q_out: int, left: array<int>, chain: array<int>>>"
OUTS = "array<struct<epoch: int, mask: string, sub: int, pos: long, taken: int, anc: array<long>, syms: array<int>, value: string>>"
COUNTS = "array<struct<epoch: int, mask: string, sub: int, n: long>>"
SEGMENTS = (
    f"doc_id long, chunk_no long, seg int, first int, last int, starts int, maps {MAPS}, left_at array<long>, taken int, open_tags array<string>, outs {OUTS}, counts {COUNTS}, "
    "lookups long, moves long, switches int, most int, redone boolean, micros long"
)
FOLD = "doc_id long, chunk_no long, seg int, ok boolean, chain array<int>, open_at array<long>, open_tags array<string>, state int, stack array<int>"
FOUND = "doc_id long, rel int, pos long, anchor long, value string"
_INTS, _LONGS, _TEXTS = pa.list_(pa.int32()), pa.list_(pa.int64()), pa.list_(pa.string())
_MAPS = pa.list_(pa.struct([("q_in", pa.int32()), ("need", _INTS), ("q_out", pa.int32()), ("left", _INTS), ("chain", _INTS)]))
_OUTS = pa.list_(pa.struct([("epoch", pa.int32()), ("mask", pa.string()), ("sub", pa.int32()), ("pos", pa.int64()), ("taken", pa.int32()), ("anc", _LONGS), ("syms", _INTS), ("value", pa.string())]))
_COUNTS = pa.list_(pa.struct([("epoch", pa.int32()), ("mask", pa.string()), ("sub", pa.int32()), ("n", pa.int64())]))
_NAMES = ["doc_id", "chunk_no", "seg", "first", "last", "starts", "maps", "left_at", "taken", "open_tags", "outs", "counts", "lookups", "moves", "switches", "most", "redone", "micros"]
_KINDS = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), _MAPS, _LONGS, pa.int32(), _TEXTS, _OUTS, _COUNTS, pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.bool_(), pa.int64()]
_FOLD_KINDS = [pa.int64(), pa.int64(), pa.int32(), pa.bool_(), _INTS, _LONGS, _TEXTS, pa.int32(), _INTS]
BROKEN = 1 << 30  # levels taken by a segment that no path of its document can follow


def _map_rows(maps) -> list[dict]:
    return [{"q_in": m.q_in, "need": m.need, "q_out": m.q_out, "left": m.left, "chain": m.chain} for m in maps]


def segment_row(doc: int, chunk: int, n: int, s: Segment, redone: bool = False, micros: int = 0) -> list:
    outs = [{"epoch": e, "mask": f"{m:x}", "sub": sub, "pos": p, "taken": t, "anc": a, "syms": y, "value": v} for e, m, sub, p, t, a, y, v in s.outs]
    if s.blocks:
        outs = pa.concat_arrays([b.array(_OUTS.value_type) for b in s.blocks])
    counts = [{"epoch": e, "mask": f"{m:x}", "sub": sub, "n": n} for (e, m, sub), n in s.counts.items()]
    return [doc, chunk, n, s.first, s.last, s.starts, _map_rows(s.maps), s.left_at, s.taken, s.open_tags, outs, counts, s.lookups, s.moves, s.switches, s.most, redone, micros]


def _table(rows: list, names: list[str], kinds: list) -> pa.Table:
    return pa.table({n: pa.array(c, k) for n, c, k in zip(names, zip(*rows, strict=True) if rows else [[]] * len(names), kinds, strict=True)})


def _batch(rows: list[list]) -> pa.RecordBatch:
    def column(values: tuple, kind: pa.DataType) -> pa.Array:
        if not any(isinstance(v, pa.Array) for v in values):
            return pa.array(values, kind)
        parts = [v if isinstance(v, pa.Array) else pa.array(v, kind.value_type) for v in values]
        return pa.ListArray.from_arrays(pa.array(np.cumsum([0, *map(len, parts)]), pa.int32()), pa.concat_arrays(parts))

    return pa.RecordBatch.from_arrays([column(c, k) for c, k in zip(zip(*rows, strict=True), _KINDS, strict=True)], names=_NAMES)


def slices(batches):
    """Batches cut so that each holds about SLICE_BYTES, a row at least: nested rows are many times as large as Python objects."""
    for b in batches:
        step = max(1, b.num_rows * SLICE_BYTES // max(1, b.get_total_buffer_size()))
        for i in range(0, b.num_rows, step):
            yield b.slice(i, step)


class Walk:
    """The machine between segments: state, stack, and what the open tags are, moved on by mapping rows or by tags."""

    def __init__(self, dfa: Dfa, q: int = START, stack=(), where=(), tags=()):
        self.dfa, self.q, self.stack, self.where, self.tags, self.broken = dfa, q, list(stack), list(where), list(tags), False

    def step(self, r: dict) -> dict | None:
        """The mapping of row r that fits here; without one its tags still say what stands behind it."""
        depth = len(self.stack)
        fit = next((m for m in r["maps"] if m["q_in"] == self.q and len(m["need"]) <= depth and list(m["need"]) == self.stack[::-1][: len(m["need"])]), None)
        keep = depth - r["taken"]
        if keep < 0 or self.broken:
            self.broken = True
            return None
        self.where = self.where[:keep] + list(r["left_at"])
        if fit is not None:
            self.q, self.stack = fit["q_out"], self.stack[:keep] + list(fit["left"])
        else:
            self.q, self.stack = self.stack[keep] if r["taken"] else self.q, self.stack[:keep]
            for name in r["open_tags"]:
                self.stack.append(self.q)
                self.q = self.dfa.move(self.q, name)
        self.tags = self.tags[:keep] + list(r["open_tags"])
        return fit


def combine(a: dict, b: dict) -> dict:
    """One row for two neighbours: compatible mappings composed, tags closed and left open likewise."""
    by_in = defaultdict(list)
    for m in b["maps"]:
        by_in[m["q_in"]].append(m)
    plain = lambda m: Mapping(m["q_in"], tuple(m["need"]), m["q_out"], tuple(m["left"]))
    maps = [c for m in a["maps"] for n in by_in[m["q_out"]] if (c := compose(plain(m), plain(n)))]
    closed = min(b["taken"], len(a["open_tags"]))
    left = len(a["left_at"]) - min(closed, len(a["left_at"]))
    return {
        "maps": _map_rows(dict.fromkeys(maps)),
        "taken": a["taken"] + b["taken"] - closed,
        "open_tags": list(a["open_tags"])[: len(a["open_tags"]) - closed] + list(b["open_tags"]),
        "left_at": list(a["left_at"])[:left] + list(b["left_at"]),
    }


@dataclass(frozen=True)
class Mode:
    """How chunks are run. engine: parallel, sequential or prescan."""

    engine: str = "parallel"
    policy: Policy = Policy()
    table: str = "closure"  # or bounded
    selective: bool = True


MODES = {
    "pruned": Mode(),
    "enumerate": Mode(policy=Policy("none")),
    "speculative": Mode(policy=Policy("speculative")),
    "bounded": Mode(policy=Policy("speculative"), table="bounded"),
    "sequential": Mode("sequential"),
    "prescan": Mode("prescan"),
    "no_prune1": Mode(policy=Policy(points=(2, 3))),
    "no_prune2": Mode(policy=Policy(points=(1, 3))),
    "no_prune3": Mode(policy=Policy(points=(1, 2))),
    "no_switch": Mode(policy=Policy(switch=False)),
    "whole_chunk_redo": Mode(policy=Policy("speculative"), selective=False),
}


@dataclass(frozen=True)
class Rel:
    """Places of one kind that a subquery's matches yield: (pos, anchor) pairs, or anchors alone for a leaf."""

    sub: int
    segment: tuple[Step, ...] = ()
    up: tuple[tuple[str, str], ...] = ()
    free: bool = True  # hangs on the document itself
    leaf: bool = False


class PathEngine:
    """A set of queries compiled to one automaton. Mode ``auto``: pruned with a whole grammar, speculative with a
    partial one, and enumerate without any, where nothing could be speculated on.

    bad: what a document does that its grammar or its own tags forbid: ``fail`` the run, or ``skip`` that document.
    """

    def __init__(self, queries: list[str], grammar: Grammar | None = None, mode: str | Mode = "auto", bad: str = "fail"):
        self.queries, self.grammar, self.bad = queries, grammar, bad
        self.plans: list[tuple[int, Plan]] = [(i, decompose(p)) for i, q in enumerate(queries) for p in parse(q)]
        numbers: dict = {}
        self.sub_of = {}  # (plan, node) -> subquery; nodes after reverse axes are read off the chains of an earlier one
        for k, (_, plan) in enumerate(self.plans):
            for j, node in enumerate(plan.nodes):
                self.sub_of[k, j] = self.sub_of[k, node.anchor] if node.up else numbers.setdefault((node.path, node.compare), len(numbers))
        self.compares = [c for _, c in numbers]
        back = frozenset(name for _, plan in self.plans for n in plan.nodes for _, name in n.up)
        self.dfa = Dfa([path for path, _ in numbers], also=back - {"*"})
        rels: dict[Rel, int] = {}
        self.rel_of = {kj: rels.setdefault(self._rel(*kj), len(rels)) for kj in self.sub_of}
        self.rels = list(rels)
        many = defaultdict(int)
        for q, _ in self.plans:
            many[q] += 1
        self.several = {q for q, n in many.items() if n > 1}
        auto = "enumerate" if grammar is None else "speculative" if grammar.partial else "pruned"
        self.mode = mode if isinstance(mode, Mode) else MODES[auto if mode == "auto" else mode]
        self.table = self._table()

    def _rel(self, k: int, j: int) -> Rel:
        plan = self.plans[k][1]
        node = plan.nodes[j]
        used = any(n.anchor == j for n in plan.nodes)
        return Rel(self.sub_of[k, j], node.segment, node.up, node.anchor < 0, node.role == "test" and not used and not node.up and node.anchor >= 0)

    def _table(self) -> Feasible:
        g = self.grammar
        if g is None:
            return automaton_only(self.dfa, set())
        return bounded(static_tree(g), self.dfa) if self.mode.table == "bounded" else closure(g, self.dfa)

    @property
    def n_subs(self) -> int:
        return sum(len(plan.nodes) for _, plan in self.plans)

    def counted(self) -> dict[int, int]:
        """Plans whose matches can be counted where they are found, and the subquery of each."""
        return {k: self.sub_of[k, 0] for k, (q, plan) in enumerate(self.plans) if len(plan.nodes) == 1 and q not in self.several}

    def empty(self) -> set[int]:
        """Queries that no valid document answers: a node of each of their plans is never reached under the grammar.

        Only predicates that must hold say so; nothing does without a whole grammar.
        """
        if self.grammar is None or self.grammar.partial:
            return set()
        reached = {s for q in {after for _, _, after in closure(self.grammar, self.dfa).triples} for s in self.dfa.accept[q]}
        dead = lambda k, plan: any(self.sub_of[k, j] not in reached for j in plan.spine)
        gone = lambda k, plan: dead(k, plan) or any(
            plan.nodes[j].tree and all(any(x >= 0 and self.sub_of[k, x] not in reached for x in c) for c in clauses(plan.nodes[j].tree)) for j in plan.spine
        )
        alive = {q for k, (q, plan) in enumerate(self.plans) if not gone(k, plan)}
        return set(range(len(self.queries))) - alive

    def wants(self, values: bool = True, count: bool = False) -> dict[int, Want]:
        """What the kernel keeps of each subquery. count: counts where they suffice, and no values."""
        counted = set(self.counted().values()) if count else set()
        results = {self.sub_of[k, plan.result] for k, (_, plan) in enumerate(self.plans)}
        out = {}
        for sub, compare in enumerate(self.compares):
            rels = [r for r in self.rels if r.sub == sub]
            test = (lambda x, c=compare: compares(x, *c)) if compare else None
            fixed = {None if any(s.deep for s in r.segment) else len(r.segment) for r in rels if r.leaf}
            if rels and all(r.leaf and not any(s.axis for s in r.segment) for r in rels):
                out[sub] = Want(above=fixed.pop() if len(fixed) == 1 and None not in fixed else -1, test=test)
            elif sub in counted and all(r.free and not r.up for r in rels) and len({kj for kj, s in self.sub_of.items() if s == sub}) == sum(s == sub for s in self.counted().values()):
                out[sub] = Want(count=True, test=test)
            else:
                out[sub] = Want(chain=any(not r.free or r.up for r in rels), value=values and not count and sub in results, test=test)
        return out

    # --- phases ------------------------------------------------------------------------------------------------

    def _run(self, wants: dict[int, Want] | None):
        """The kernel with this engine's automaton, table and policy; a broken chunk gives a segment that says so."""
        dfa, table, policy, bad = self.dfa, self.table, self.mode.policy, self.bad
        wants = self.wants() if wants is None else wants

        def go(text: str, chunk: int, **options) -> list[Segment]:
            tags = columns.read(text or "") if "span" not in options else None
            if tags is not None and len(tags) <= 1 << SHIFT and (found := columns.run(tags, chunk << SHIFT, dfa, table, policy, wants=wants, **options)):
                return [found]
            tokens = lex.markup(text or "")
            if len(tokens) > 1 << SHIFT:
                raise ValueError(f"chunk {chunk} has {len(tokens)} tags; positions have room for {1 << SHIFT}")
            if options.get("span") and options["span"][1] is None:
                options["span"] = options["span"][0], len(tokens)
            try:
                return run(tokens, chunk << SHIFT, dfa, table, policy, wants=wants, **options)
            except Violation:
                if bad == "fail":
                    raise
                return [Segment(0, len(tokens), taken=BROKEN)]

        return go

    def segments(self, chunks: DataFrame, wants: dict[int, Want] | None = None) -> DataFrame:
        """The parallel phase: SEGMENTS rows of every chunk, no exchange."""
        ship_package(chunks.sparkSession)
        go = self._run(wants)

        def work(batches):
            for b in slices(batches):
                for doc, chunk, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    began = time.perf_counter_ns()
                    found = go(text, chunk, first=chunk == 0)
                    took = (time.perf_counter_ns() - began) // 1000
                    yield _batch([segment_row(doc, chunk, k, s, micros=took if not k else 0) for k, s in enumerate(found)])

        return chunks.select("doc_id", "chunk_no", "text").mapInArrow(work, SEGMENTS)

    def folded(self, segments: DataFrame) -> DataFrame:
        """The join phase: FOLD rows, the mapping of each segment that is real and what stands before it.

        Where none fits, the segment has failed; the tags that it closed and left open still give the state and
        stack behind it, so that all failures of a document are found at once. A document that closes more than it
        opens has state -1 from there on. segments: written.
        """
        small = segments.select("doc_id", "chunk_no", "seg", "maps", "left_at", "taken", "open_tags")
        return self._linked(small, segments.groupBy("doc_id").count().agg(F.max("count")).first()[0] or 0)

    def _linked(self, small: DataFrame, widest: int, bits: int = FAN_BITS) -> DataFrame:
        dfa, kinds = self.dfa, ["doc_id", "chunk_no", "seg", "ok", "chain", "open_at", "open_tags", "state", "stack"]

        def link(rows, walk: Walk) -> pa.Table:
            out = []
            for r in rows:
                q, stack, where, tags = walk.q, list(walk.stack), list(walk.where), list(walk.tags)
                fit = walk.step(r)
                out.append((r["doc_id"], r["chunk_no"], r["seg"], fit is not None, fit["chain"] if fit else [], where, tags, -1 if walk.broken else q, stack))
            return _table(out, kinds, _FOLD_KINDS)

        in_order = lambda table: table.sort_by([("chunk_no", "ascending"), ("seg", "ascending")]).to_pylist()
        if widest <= FAN:
            return small.groupBy("doc_id").applyInArrow(lambda table: link(in_order(table), Walk(dfa)), FOLD)

        def up(key, table):
            rows = in_order(table)
            one = rows[0]
            for r in rows[1:]:
                one = combine(one, r)
            names = ["doc_id", "chunk_no", "seg", "maps", "left_at", "taken", "open_tags"]
            return _table([(key[0].as_py(), key[1].as_py(), 0, one["maps"], one["left_at"], one["taken"], one["open_tags"])], names, [pa.int64(), pa.int64(), pa.int32(), _MAPS, _LONGS, pa.int32(), _TEXTS])

        def down(rows, begin):
            r = begin.to_pylist()[0]
            walk = Walk(dfa, r["state"], r["stack"], r["open_at"], r["open_tags"])
            walk.broken = r["state"] < 0
            return link(in_order(rows), walk)

        part = F.shiftright("chunk_no", bits).alias("part")
        composed = small.groupBy("doc_id", part).applyInArrow(up, f"doc_id long, chunk_no long, seg int, maps {MAPS}, left_at array<long>, taken int, open_tags array<string>")
        composed = materialize(composed, "composed")
        begins = self._linked(composed, composed.groupBy("doc_id").count().agg(F.max("count")).first()[0])
        return small.groupBy("doc_id", part).cogroup(begins.groupBy("doc_id", F.col("chunk_no").alias("part"))).applyInArrow(down, FOLD)

    def repaired(self, chunks: DataFrame, segments: DataFrame, wants: dict[int, Want] | None = None) -> tuple[DataFrame, DataFrame]:
        """Segments and fold without misfits: failed segments run again, alone, from the state and stack now known.

        Without ``selective`` a chunk is run again from its first failed segment to its end.
        """
        go, whole = self._run(wants), not self.mode.selective
        segments = materialize(segments, "segments", group_bytes=GROUP_BYTES, batch_bytes=BATCH_BYTES)
        fold = materialize(self.folded(segments), "fold")
        bad = fold.where("not ok and state >= 0").select("doc_id", "chunk_no", "seg", "state", "stack")
        if bad.isEmpty():
            return segments, fold
        if whole:
            bad = bad.groupBy("doc_id", "chunk_no").agg(F.min_by(F.struct("seg", "state", "stack"), "seg").alias("x")).select("doc_id", "chunk_no", "x.*")
        text = bad.join(segments.select("doc_id", "chunk_no", "seg", "first", "last"), ["doc_id", "chunk_no", "seg"]).join(chunks, ["doc_id", "chunk_no"])

        def redo(batches):
            for b in slices(batches):
                for doc, chunk, seg, first, last, q, stack, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    began = time.perf_counter_ns()
                    done = go(text, chunk, known=(q, stack), span=(first, None if whole else last))
                    yield _batch([segment_row(doc, chunk, seg, done[0], True, (time.perf_counter_ns() - began) // 1000)])

        again = text.select("doc_id", "chunk_no", "seg", "first", "last", "state", "stack", "text").mapInArrow(redo, SEGMENTS)
        gone = bad.select("doc_id", "chunk_no", F.col("seg").alias("from_seg"))
        if whole:
            kept = segments.join(gone, ["doc_id", "chunk_no"], "left").where(F.col("from_seg").isNull() | (F.col("seg") < F.col("from_seg"))).drop("from_seg")
        else:
            kept = segments.join(gone.withColumnRenamed("from_seg", "seg"), ["doc_id", "chunk_no", "seg"], "left_anti")
        segments = materialize(kept.unionByName(again), "segments", group_bytes=GROUP_BYTES, batch_bytes=BATCH_BYTES)
        return segments, materialize(self.folded(segments), "fold")

    def _known(self, chunks: DataFrame, wants: dict[int, Want] | None) -> DataFrame:
        """Segments of chunks run from a known state: one after another, or after a scan for contexts."""
        ship_package(chunks.sparkSession)
        dfa, go = self.dfa, self._run(wants)
        if self.mode.engine == "sequential":

            def in_order(batches):
                doc_now, q, stack = None, START, []
                for b in slices(batches):
                    for doc, chunk, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                        if doc != doc_now:
                            doc_now, q, stack = doc, START, []
                        s = go(text, chunk, known=(q, stack))[0]
                        if s.maps:
                            m = s.maps[0]
                            q, stack = m.q_out, stack[: len(stack) - len(m.need)] + list(m.left)
                        yield _batch([segment_row(doc, chunk, 0, s)])

            # One task a document by definition: the baseline that others are measured against.
            return chunks.select("doc_id", "chunk_no", "text").repartition("doc_id").sortWithinPartitions("doc_id", "chunk_no").mapInArrow(in_order, SEGMENTS)

        def scan(batches):
            names = ["doc_id", "chunk_no", "seg", "maps", "left_at", "taken", "open_tags"]
            for b in slices(batches):
                for doc, chunk, text in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    closes, opens = 0, []
                    for slash, name, _, own, _ in lex.markup(text or ""):
                        if slash:
                            if opens:
                                opens.pop()
                            else:
                                closes += 1
                        elif not own:
                            opens.append(name)
                    yield from _table([(doc, chunk, 0, [], [], closes, opens)], names, [pa.int64(), pa.int64(), pa.int32(), _MAPS, _LONGS, pa.int32(), _TEXTS]).to_batches()

        def work(batches):
            for b in slices(batches):
                for doc, chunk, text, q, stack in zip(*(c.to_pylist() for c in b.columns), strict=True):
                    found = go(text, chunk, known=(q, stack)) if q >= 0 else [Segment(0, taken=BROKEN)]
                    yield _batch([segment_row(doc, chunk, 0, found[0])])

        small = f"doc_id long, chunk_no long, seg int, maps {MAPS}, left_at array<long>, taken int, open_tags array<string>"
        small = materialize(chunks.select("doc_id", "chunk_no", "text").mapInArrow(scan, small), "tags", batch_bytes=BATCH_BYTES)
        contexts = self.folded(small).select("doc_id", "chunk_no", "state", "stack")
        return chunks.join(contexts, ["doc_id", "chunk_no"]).select("doc_id", "chunk_no", "text", "state", "stack").mapInArrow(work, SEGMENTS)

    def settled(self, chunks: DataFrame, wants: dict[int, Want] | None = None) -> tuple[DataFrame, DataFrame]:
        """(segments, fold), written, in which every segment of every document has its real path."""
        if self.mode.engine != "parallel":
            segments = materialize(self._known(chunks, wants), "segments", group_bytes=GROUP_BYTES, batch_bytes=BATCH_BYTES)
            return segments, materialize(self.folded(segments), "fold")
        if self.mode.policy.mode == "speculative":
            return self.repaired(chunks, self.segments(chunks, wants), wants)
        segments = materialize(self.segments(chunks, wants), "segments", group_bytes=GROUP_BYTES, batch_bytes=BATCH_BYTES)
        return segments, materialize(self.folded(segments), "fold")

    def _emitter(self):
        """fn(out, fold row) -> (rel, pos, anchor, value) of an output on a real path."""
        symbol = self.dfa.symbol
        code = lambda name: -1 if name == "*" else symbol[name]
        rels = defaultdict(list)
        for k, r in enumerate(self.rels):
            steps = tuple((s.deep, s.axis == "self", code(s.name)) for s in r.segment)
            rels[r.sub].append((k, r, steps, tuple((axis, code(name)) for axis, name in r.up)))

        def anchors(steps, syms, end: int) -> set[int]:
            """Places in the chain from which the steps lead to its place ``end``, whose own name is known to fit."""
            at = {end}
            for j in range(len(steps) - 1, -1, -1):
                deep, stay, name = steps[j]
                at = {e for e in at if e >= 0 and (name < 0 or syms[e] == name)}
                at = {u for e in at for u in (range(-1, e + (1 if stay else 0)) if deep else (e - 1,))}
            return at

        def emit(o: dict, where, tags):
            sub, value = o["sub"], o["value"]
            if o["pos"] < 0:  # the place above a leaf, found in the kernel or still open before it
                keep = len(where) - o["taken"]
                place = o["anc"][0] if o["pos"] == -1 else where[keep + o["pos"] + 1]
                for k, *_ in rels[sub]:
                    yield k, None, place, None
                return
            chain = syms = None
            for k, r, steps, ups in rels[sub]:
                if r.free and not ups:
                    yield k, o["pos"], -1, value
                    continue
                if chain is None:
                    keep = len(where) - o["taken"]
                    chain, syms = [*where[:keep], *o["anc"]], [*(symbol.get(t, 0) for t in tags[:keep]), *o["syms"]]
                if not ups:
                    for u in anchors(steps, syms, len(chain) - 1):
                        if u >= 0:
                            yield (k, None, chain[u], None) if r.leaf else (k, o["pos"], chain[u], value)
                    continue
                at, pairs = {len(chain) - 1}, set()
                for axis, name in ups:
                    pairs = {(u, v) for v in at for u in ((v - 1,) if axis == "parent" else range(v)) if u >= 0 and (name < 0 or syms[u] == name)}
                    at = {u for u, _ in pairs}
                for u, v in pairs:
                    yield k, chain[u], chain[v], None

        return emit

    def _plain(self) -> dict[int, list]:
        """Relations by subquery, of those whose outputs give them by columns: (rel, leaf, names of the child steps from the anchor, or None where there is no anchor)."""
        out = defaultdict(list)
        for k, r in enumerate(self.rels):
            if not r.up and (r.free or not any(s.deep or s.axis for s in r.segment)):
                out[r.sub].append((k, r.leaf, None if r.free else [-1 if s.name == "*" else self.dfa.symbol[s.name] for s in r.segment]))
            else:
                out[r.sub].append(None)
        return {sub: found for sub, found in out.items() if None not in found}

    def _columns(self, doc: int, outs: pa.StructArray, chain: list[int], plain: dict[int, list], where: list[int], tags: list[str]) -> tuple[list[pa.Table], pa.StructArray]:
        """FOUND tables of a segment's outputs in plain relations, and the outputs left for the emitter."""
        epoch, sub, taken = (outs.field(i).to_numpy() for i in ("epoch", "sub", "taken"))
        masks = outs.field("mask").dictionary_encode()
        mask, n = masks.indices.to_numpy().astype(np.int64), len(masks.dictionary)
        texts, paths = masks.dictionary.to_pylist(), epoch.astype(np.int64) * n + mask
        real = np.isin(paths, [k for k in np.unique(paths).tolist() if int(texts[k % n], 16) >> chain[k // n] & 1])
        left, tables = real.copy(), []
        pos, value, anc, syms = outs.field("pos"), outs.field("value"), outs.field("anc"), outs.field("syms")
        at, places, symbols = pos.to_numpy(), anc.values.to_numpy(), syms.values.to_numpy()
        first, last = anc.offsets.to_numpy()[:-1], anc.offsets.to_numpy()[1:]
        syms_last = syms.offsets.to_numpy()[1:]

        def table(rel, which, pos, anchor, value):
            n, nothing = len(which), pa.nulls(len(which))
            tables.append(pa.table([pa.repeat(doc, n), pa.repeat(rel, n), nothing if pos is None else pos.take(which), pa.array(anchor), nothing if value is None else value.take(which)], names=["a", "b", "c", "d", "e"]))

        for s, rels in plain.items():
            own = real & (sub == s)
            if not own.any():
                continue
            above = own & (at == -1)  # the place above a leaf
            here = own & (at >= 0)
            left &= ~(above | here)
            if above.any():
                for k, *_ in rels:
                    anchor = np.unique(places[first[above]])
                    table(k, anchor, None, anchor, None)
            for k, leaf, steps in rels if here.any() else ():
                if steps is None:
                    which = np.flatnonzero(here)
                    table(k, which, pos, np.full(len(which), -1), value)
                    continue
                anchors = np.full(len(outs), -1)
                for t, n in np.unique(np.stack([taken[here], (last - first)[here]]), axis=1).T.tolist():
                    alike = here & (taken == t) & (last - first == n)  # as many places of the chain stand before the segment
                    keep, which = len(where) - t, np.flatnonzero(alike)
                    for j, name in enumerate(reversed(steps)):
                        if j >= n and not (keep > j - n and (name < 0 or self.dfa.symbol.get(tags[keep - 1 - (j - n)], 0) == name)):
                            which = which[:0]
                        elif j < n and name >= 0:
                            which = which[symbols[syms_last[which] - 1 - j] == name]
                    d = len(steps) + 1 - n
                    if d <= 0:
                        anchors[which] = places[last[which] - 1 - len(steps)]
                    elif keep >= d:
                        anchors[which] = where[keep - d]
                which = np.flatnonzero(anchors >= 0)
                anchor = anchors[which]
                if leaf:
                    which = anchor = np.unique(anchor)
                table(k, which, None if leaf else pos, anchor, None if leaf else value)
        return tables, outs.filter(pa.array(left))

    def places(self, segments: DataFrame, fold: DataFrame) -> DataFrame:
        """FOUND rows of real paths, each once a segment; counts of subqueries as rel = -1 - sub, pos = n."""
        emit, plain, bad = self._emitter(), self._plain(), self.bad

        def work(batches):
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.string()]
            names = ["doc_id", "rel", "pos", "anchor", "value"]
            for b in slices(batches):
                rows: dict = {}
                outs_at = b.column(1)
                for n_row, (doc, counts, chain, where, tags, ok) in enumerate(zip(*(b.column(i).to_pylist() for i in (0, 2, 3, 4, 5, 6)), strict=True)):
                    if not ok:
                        if bad == "skip":
                            continue
                        raise ValueError(f"document {doc} does not follow the grammar that was declared for it, or its own tags do not match")
                    n = defaultdict(int)
                    for c in counts:
                        if int(c["mask"], 16) >> chain[c["epoch"]] & 1:
                            n[c["sub"]] += c["n"]
                    rows.update({(doc, -1 - s, k, len(rows), None): None for s, k in n.items()})
                    outs = outs_at[n_row].values
                    if outs is not None and len(outs) >= MANY:
                        done, outs = self._columns(doc, outs, chain, plain, where, tags)
                        for t in done:
                            yield from t.rename_columns(names).cast(pa.schema(list(zip(names, kinds, strict=True)))).to_batches()
                    for o in outs.to_pylist() if outs is not None else ():
                        if int(o["mask"], 16) >> chain[o["epoch"]] & 1:
                            rows.update({(doc, *row): None for row in emit(o, where, tags)})
                if rows:
                    yield from _table(list(rows), names, kinds).to_batches()

        here = segments.where((F.size("outs") > 0) | (F.size("counts") > 0)).select("doc_id", "chunk_no", "seg", "outs", "counts")
        there = fold.select("doc_id", "chunk_no", "seg", "chain", "open_at", F.col("open_tags").alias("before"), "ok")
        if bad == "skip":
            here = here.join(fold.where("not ok").select("doc_id").distinct(), "doc_id", "left_anti")
        else:  # failed segments without outputs must be heard of too
            here = here.unionByName(fold.where("not ok").select("doc_id", "chunk_no", "seg", F.array().cast(OUTS).alias("outs"), F.array().cast(COUNTS).alias("counts")))
        both = here.join(there, ["doc_id", "chunk_no", "seg"])
        return both.select("doc_id", "outs", "counts", "chain", "open_at", "before", "ok").mapInArrow(work, FOUND)

    def _answers(self, found: DataFrame) -> DataFrame:
        """(query, doc_id, pos, value) from FOUND rows: conditions from the leaves up, then spines from the document down.

        Each round serves all queries of the set; its joins pair places with the places that they hang on.
        """
        spark = found.sparkSession
        nodes: list[tuple[int, int, Node]] = [(k, j, n) for k, (_, plan) in enumerate(self.plans) for j, n in enumerate(plan.nodes)]
        number = {(k, j): i for i, (k, j, _) in enumerate(nodes)}
        above = [number[k, n.anchor] if n.anchor >= 0 else -1 for k, _, n in nodes]
        held: dict[int, list] = {}

        def lift(k, c):
            return [number[k, x] if x >= 0 else -1 - number[k, -1 - x] for x in c]

        for i, (k, _, n) in enumerate(nodes):
            if n.tree:
                held[i] = [lift(k, c) for c in clauses(n.tree)]
        height = [0] * len(nodes)
        for i in range(len(nodes) - 1, -1, -1):  # anchors come before what hangs on them
            if i in held:
                height[i] = 1 + max(height[x if x >= 0 else -1 - x] for c in held[i] for x in c)
        if all(a < 0 for a in above):
            of = spark.createDataFrame([(self.rel_of[k, j], self.plans[k][0]) for k, j, _ in nodes], "rel int, query int")
            return found.join(F.broadcast(of), "rel").select("query", "doc_id", "pos", "value")  # a row a plan
        of = spark.createDataFrame([(self.rel_of[k, j], i, above[i]) for i, (k, j, _) in enumerate(nodes)], "rel int, node int, above int")
        rows = found.join(F.broadcast(of), "rel").drop("rel")  # a row a node
        only = lambda df, which: df.where(F.col("node").isin(list(which)))
        plain = [i for i in range(len(nodes)) if i not in held]
        alive = only(rows, plain)
        for level in range(1, max(height) + 1):
            now = [i for i in held if height[i] == level]
            needed = {x if x >= 0 else -1 - x for i in now for c in held[i] for x in c}
            seen = only(alive, needed).groupBy("doc_id", "above", "anchor").agg(F.collect_set("node").alias("seen"))
            seen = seen.select("doc_id", F.col("above").alias("node"), F.col("anchor").alias("pos"), "seen")
            terms = F.broadcast(spark.createDataFrame([(i, held[i]) for i in now], "node int, terms array<array<int>>"))  # a row a node
            missing = any(x < 0 for i in now for c in held[i] for x in c)
            tried = only(rows, now).join(seen, ["doc_id", "node", "pos"], "left" if missing else "inner").join(terms, "node")
            met = F.coalesce("seen", F.array().cast("array<int>"))
            good = F.exists("terms", lambda c: F.forall(c, lambda x: F.when(x >= 0, F.array_contains(met, x)).otherwise(~F.array_contains(met, -1 - x))))
            alive = alive.unionByName(materialize(tried.where(good).select(*alive.columns), "held"))
        depth = {number[k, j]: d for k, (_, plan) in enumerate(self.plans) for d, j in enumerate(plan.spine)}
        results = {number[k, plan.result]: q for k, (q, plan) in enumerate(self.plans)}
        out = reached = None
        for d in range(max(depth.values()) + 1):
            now = [i for i in depth if depth[i] == d]
            here = only(alive, now)
            if d:
                before = reached.select("doc_id", F.col("node").alias("above"), F.col("pos").alias("anchor"))
                here = here.join(before, ["doc_id", "above", "anchor"], "left_semi")
            done = spark.createDataFrame([(i, results[i]) for i in now if i in results], "node int, query int")
            part = here.join(F.broadcast(done), "node").select("query", "doc_id", "pos", "value")  # a row a query
            out, reached = part if out is None else out.unionAll(part), here
        # A place can hang on several places only behind a descendant step or a reverse axis.
        once = all(not n.up and not any(s.deep for s in n.segment) for _, plan in self.plans for n in (plan.nodes[j] for j in plan.spine[1:]))
        return out if once and not self.several else out.groupBy("query", "doc_id", "pos").agg(F.max("value").alias("value"))

    def answers_in(self, text: str | None) -> list[tuple[int, int, str | None]]:
        """(query, pos, value) of one whole document, without Spark: for column functions and small documents."""
        found = run(lex.markup(text or ""), 0, self.dfa, self.table, self.mode.policy, known=(START, []), wants=self.wants())[0]
        emit, rows, out = self._emitter(), defaultdict(set), {}
        for _, _, sub, pos, taken, anc, syms, value in found.outs:
            for rel, at, anchor, text in emit({"sub": sub, "pos": pos, "taken": taken, "anc": anc, "syms": syms, "value": value}, [], []):
                rows[rel].add((at, anchor, text))
        for k, (query, plan) in enumerate(self.plans):
            alive, seen = [rows[self.rel_of[k, j]] for j in range(len(plan.nodes))], [defaultdict(set) for _ in plan.nodes]
            for j in range(len(plan.nodes) - 1, -1, -1):
                node = plan.nodes[j]
                if node.tree:
                    alive[j] = {r for r in alive[j] if any(all((x in seen[j][r[0]]) if x >= 0 else (-1 - x not in seen[j][r[0]]) for x in c) for c in clauses(node.tree))}
                if node.anchor >= 0:
                    for r in alive[j]:
                        seen[node.anchor][r[1]].add(j)
            reached = {-1}
            for j in plan.spine:
                here = [r for r in alive[j] if r[1] in reached]
                reached = {r[0] for r in here}
            out.update({(query, r[0]): r[2] for r in here})
        return sorted((q, p, v) for (q, p), v in out.items())

    def matches(self, chunks: DataFrame) -> DataFrame:
        """(query, doc_id, pos, value): every node that a query selects, once."""
        return self._matches(chunks, self.wants())

    def _matches(self, chunks: DataFrame, wants: dict[int, Want]) -> DataFrame:
        segments, fold = self.settled(chunks, wants)
        found = self.places(segments, fold)
        if any(len(plan.nodes) > 1 for _, plan in self.plans):
            found = materialize(found, "places")
            release(segments, fold)
        out = self._answers(found)
        return out.dropDuplicates(["query", "doc_id", "pos"]) if self.several and all(len(plan.nodes) == 1 for _, plan in self.plans) else out

    def counts(self, chunks: DataFrame) -> DataFrame:
        """(query, matches). Queries of one predicate-free path are counted inside the kernels and keep no match."""
        spark = chunks.sparkSession
        wants = self.wants(count=True)
        segments, fold = self.settled(chunks, wants)
        found = materialize(self.places(segments, fold), "places")
        release(segments, fold)
        inside = {k: s for k, s in self.counted().items() if wants[s].count}
        of = spark.createDataFrame([(-1 - s, self.plans[k][0]) for k, s in inside.items()], "rel int, query int")
        sums = found.join(F.broadcast(of), "rel").groupBy("query").agg(F.sum("pos").alias("matches"))  # a row a query
        rest = {q for k, (q, _) in enumerate(self.plans) if k not in inside}
        if rest:
            listed = self._answers(found.where("rel >= 0")).where(F.col("query").isin(list(rest))).select("query", "doc_id", "pos").distinct()
            sums = sums.unionByName(listed.groupBy("query").agg(F.count("*").alias("matches")))
        every = spark.range(len(self.queries)).select(F.col("id").cast("int").alias("query"))
        return every.join(sums, "query", "left").select("query", F.coalesce("matches", F.lit(0)).cast("long").alias("matches"))
