"""One deterministic automaton for a set of paths, built state by state as the input asks for it."""

from __future__ import annotations

from .paths import Step

OTHER = "\0other"  # stands for every tag that no query names
DEAD, START = 0, 1


class Dfa:
    """States are sets of positions (path, steps matched); 0 is the empty set and 1 the start.

    Rows of the transition table are made when first asked for (``lazy``) or all at once. also: names that get a
    symbol of their own although no path has them.
    """

    def __init__(self, paths: list[tuple[Step, ...]], lazy: bool = False, also: frozenset[str] = frozenset()):
        self.paths = paths
        self.sigma = frozenset(s.name for p in paths for s in p) - {"*"} | also
        self.symbol = {t: i + 1 for i, t in enumerate(sorted(self.sigma))}  # 0: any other
        self.sets: list[frozenset] = [frozenset(), frozenset((i, 0) for i in range(len(paths)))]
        self.number = {s: i for i, s in enumerate(self.sets)}
        self.rows: list[dict[str, int]] = [{}, {}]
        self.accept: list[tuple[int, ...]] = [(), ()]
        if not lazy:
            done = 0
            while done < len(self.sets):
                for tag in (*sorted(self.sigma), OTHER):
                    self.move(done, tag)
                done += 1

    def __len__(self) -> int:
        return len(self.sets)

    def move(self, state: int, tag: str) -> int:
        row = self.rows[state]
        got = row.get(tag)
        if got is None:
            if tag not in self.sigma:
                got = row.get(OTHER)
                if got is None:
                    got = row[OTHER] = self._make(state, OTHER)
                row[tag] = got
            else:
                got = row[tag] = self._make(state, tag)
        return got

    def _make(self, state: int, tag: str) -> int:
        out = set()
        for i, k in self.sets[state]:
            path = self.paths[i]
            if k < len(path):
                if path[k].deep:
                    out.add((i, k))
                while k < len(path) and path[k].name in ("*", tag):
                    k += 1
                    out.add((i, k))
                    if k < len(path) and path[k].axis != "self":
                        break
        key = frozenset(out)
        if key not in self.number:
            self.number[key] = len(self.sets)
            self.sets.append(key)
            self.rows.append({})
            self.accept.append(tuple(sorted(i for i, k in key if k == len(self.paths[i]))))
        return self.number[key]

    def table(self) -> list[tuple[int, str, int]]:
        return [(s, t, n) for s, row in enumerate(self.rows) for t, n in sorted(row.items()) if t in self.sigma or t == OTHER]
