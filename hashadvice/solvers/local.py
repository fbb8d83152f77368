"""A join graph of a few thousand tables in one process: scores and the common steps."""

from __future__ import annotations

import hashlib
import heapq
from collections import defaultdict
from collections.abc import Iterable
from functools import cached_property

from ..schema import Edge


def draw(*parts) -> str:
    """The text whose order stands for chance: Spark and DuckDB compute the same."""
    return hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()


def canonical(edge) -> Edge:
    t1, a1, t2, a2, w, *rank = edge
    if (t2, a2) < (t1, a1):
        t1, a1, t2, a2 = t2, a2, t1, a1
    return t1, a1, t2, a2, int(w), int(rank[0]) if rank and rank[0] is not None else 0


class LocalGraph:
    """Edges of positive weight, heaviest first (ties by rank, then by the names of the ends)."""

    def __init__(self, edges: Iterable):
        self.all = [canonical(e) for e in edges]
        self.edges = sorted((e for e in self.all if e[4] > 0), key=lambda e: (-e[4], e[5], e[:4]))
        columns = defaultdict(set)
        for t1, a1, t2, a2, *_ in self.all:
            columns[t1].add(a1)
            columns[t2].add(a2)
        self.columns = {t: sorted(c) for t, c in sorted(columns.items())}
        self.tables = list(self.columns)

    @cached_property
    def incident(self) -> dict[str, list[tuple[int, str, str, str]]]:
        """table -> (edge number, own column, other table, other column), heaviest first; no self-loops."""
        out = defaultdict(list)
        for i, (t1, a1, t2, a2, *_) in enumerate(self.edges):
            if t1 != t2:
                out[t1].append((i, a1, t2, a2))
                out[t2].append((i, a2, t1, a1))
        return out

    @property
    def total(self) -> int:
        return sum(e[4] for e in self.edges)

    def captured(self, keys: dict[str, str]) -> int:
        return sum(e[4] for e in self.edges if keys.get(e[0]) == e[1] and keys.get(e[2]) == e[3])

    def captured_edges(self, keys: dict[str, str]) -> list[Edge]:
        return [e for e in self.edges if keys.get(e[0]) == e[1] and keys.get(e[2]) == e[3]]

    def live(self, edge: Edge, keys: dict[str, str]) -> bool:
        return keys.get(edge[0], edge[1]) == edge[1] and keys.get(edge[2], edge[3]) == edge[3] and (edge[0] != edge[2] or edge[1] == edge[3])

    def components(self) -> list[LocalGraph]:
        """One graph for each connected part, by its smallest table."""
        top = {t: t for t in self.tables}

        def find(t):
            while top[t] != t:
                top[t] = top[top[t]]
                t = top[t]
            return t

        for e in self.all:
            a, b = sorted((find(e[0]), find(e[2])))
            top[b] = a
        parts = defaultdict(list)
        for e in self.all:
            parts[find(e[0])].append(e)
        return [LocalGraph(p) for _, p in sorted(parts.items())]

    def only(self, fixed: dict[str, str]) -> LocalGraph:
        """Without the edges that the given keys rule out."""
        return LocalGraph(e for e in self.all if self.live(e, fixed))


def extend(g: LocalGraph, keys: dict[str, str], mode: str = "fixpoint") -> dict[str, str]:
    """Give tables without a key the column of their heaviest edge into what is keyed already.

    ``single`` decides every table on the given keys alone; ``fixpoint`` lets new keys count at
    once, heaviest edge first. Keys once given stay."""
    keys = dict(keys)
    if mode == "single":
        found = {}
        for t in g.tables:
            if t not in keys:
                for _, own, other, col in g.incident[t]:
                    if keys.get(other) == col:
                        found[t] = own
                        break
        return keys | found
    heap, done = [], set()

    def reach(t):
        for i, own, other, _ in g.incident[t]:
            if own == keys[t] and other not in keys:
                heapq.heappush(heap, (i, t))

    for t in keys:
        reach(t)
    while heap:
        i, t = heapq.heappop(heap)
        if i in done:
            continue
        done.add(i)
        t1, a1, t2, a2, *_ = g.edges[i]
        other, col = (t2, a2) if t1 == t else (t1, a1)
        if other not in keys:
            keys[other] = col
            reach(other)
    return keys


def trimmed(g: LocalGraph, keys: dict[str, str]) -> dict[str, str]:
    """Without the keys that take part in no captured edge."""
    used = {t for e in g.captured_edges(keys) for t in (e[0], e[2])}
    return {t: c for t, c in sorted(keys.items()) if t in used}
