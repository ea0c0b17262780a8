"""Pattern identity: one code for all isomorphic labelled subgraphs."""

from __future__ import annotations

import itertools
from functools import lru_cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Edge = tuple[int, int, int]


def parse(text: str) -> list[Edge]:
    """'0-1-3;1-2-0' -> [(0, 1, 3), (1, 2, 0)]."""
    return [tuple(int(x) for x in part.split("-")) for part in text.split(";")] if text else []


def to_text(edges: list[Edge]) -> str:
    return ";".join(f"{s}-{d}-{label}" for s, d, label in edges)


def adjacency_of(n: int, edges: list[Edge], directed: bool = True) -> list[list[tuple[int, int, int]]]:
    """For each vertex: (0 out, 1 in or 2 undirected, label, other end)."""
    near: list[list[tuple[int, int, int]]] = [[] for _ in range(n)]
    for s, d, label in edges:
        near[s].append((0 if directed else 2, label, d))
        near[d].append((1 if directed else 2, label, s))
    return near


def refined(colour: list[int], near: list[list[tuple[int, int, int]]]) -> list[int]:
    """Stable colours: two vertices differ if their colours or, round by round, their neighbourhoods do. Names follow from structure alone."""
    while True:
        view = [(c, tuple(sorted((way, label, colour[u]) for way, label, u in near[v]))) for v, c in enumerate(colour)]
        names = {x: i for i, x in enumerate(sorted(set(view)))}
        new = [names[x] for x in view]
        if len(names) == len(set(colour)):
            return new
        colour = new


class _Search:
    """Individualise a vertex of the first cell that has several, refine, and go on until all cells are single: each leaf is a numbering, and the
    least edge list of all leaves is the canonical form. Leaves of equal edge lists reveal automorphisms, and of the vertices that known
    automorphisms (which fix the path) exchange, one is tried. Twins, as the spokes of a hub, are known from the start."""

    def __init__(self, n: int, edges: list[Edge], labels: tuple, directed: bool) -> None:
        self.n, self.edges, self.directed = n, edges, directed
        self.near = adjacency_of(n, edges, directed)
        names = {x: i for i, x in enumerate(sorted(set(labels)))}
        self.moves: list[list[int]] = []  # automorphisms found: vertex -> vertex
        self.leaves: dict[tuple, list[int]] = {}
        self.best: tuple | None = None
        last: dict[tuple, int] = {}
        for v in range(n):
            kind = (names[labels[v]], tuple(sorted(self.near[v])))
            if kind in last:  # neighbours in a chain, so that what is left of it stays exchangeable while its first ones are fixed
                swap = list(range(n))
                swap[v], swap[last[kind]] = last[kind], v
                self.moves.append(swap)
            last[kind] = v
        self.go(refined([names[x] for x in labels], self.near), [])

    def orbits(self, fixed: list[int]) -> list[int]:
        up = list(range(self.n))

        def find(x: int) -> int:
            while up[x] != x:
                x = up[x]
            return x

        for move in self.moves:
            if all(move[v] == v for v in fixed):
                for v, w in enumerate(move):
                    a, b = find(v), find(w)
                    up[max(a, b)] = min(a, b)
        return [find(v) for v in range(self.n)]

    def go(self, colour: list[int], path: list[int]) -> None:
        cells: dict[int, list[int]] = {}
        for v, c in enumerate(colour):
            cells.setdefault(c, []).append(v)
        wide = min((c for c, vs in cells.items() if len(vs) > 1), default=None)
        if wide is None:
            order = sorted(range(self.n), key=colour.__getitem__)
            place = {v: i for i, v in enumerate(order)}
            form = tuple(sorted((place[s], place[d], x) if self.directed or place[s] < place[d] else (place[d], place[s], x) for s, d, x in self.edges))
            first = self.leaves.setdefault(form, order)
            if first is not order:
                move = [0] * self.n
                for v, w in zip(first, order, strict=True):
                    move[v] = w
                self.moves.append(move)
            if self.best is None or form < self.best:
                self.best = form
            return
        tried: list[int] = []
        for v in cells[wide]:
            same = self.orbits(path)
            if any(same[v] == same[w] for w in tried):
                continue
            tried.append(v)
            self.go(refined([2 * c + (c == wide and u != v) for u, c in enumerate(colour)], self.near), [*path, v])


@lru_cache(maxsize=200_000)
def canonical_form(shape: str, directed: bool = True, vlabels: tuple | None = None) -> tuple[str, tuple[int, ...]]:
    """The code, equal exactly for isomorphic shapes, and for each vertex of the shape the least canonical place of its orbit
    (the vertices that automorphisms exchange)."""
    edges = parse(shape)
    n = 1 + max((max(s, d) for s, d, _ in edges), default=-1)
    labels = vlabels or ("",) * n
    found = _Search(n, edges, labels, directed)
    order = found.leaves[found.best] if found.best is not None else list(range(n))
    place, same = {v: i for i, v in enumerate(order)}, found.orbits([])
    least: dict[int, int] = {}
    for v in range(n):
        least[same[v]] = min(least.get(same[v], n), place[v])
    code = to_text(list(found.best or ()))
    return code if not vlabels else code + "|" + ",".join(str(labels[v]) for v in order), tuple(least[same[v]] for v in range(n))


def canonical_code(shape: str, directed: bool = True, vlabels: tuple | None = None) -> str:
    return canonical_form(shape, directed, vlabels)[0]


def matches(small: list[Edge], big: list[Edge], directed: bool = True):
    """Injective maps (small vertex -> big vertex) that send every edge of ``small`` to an edge of ``big``, found by extending along edges."""
    have = set(big) | (set() if directed else {(d, s, x) for s, d, x in big})
    m = 1 + max(max(s, d) for s, d, _ in big)
    left, todo, seen = list(small), [], set()
    while left:  # connected edges first
        e = next((e for e in left if e[0] in seen or e[1] in seen), left[0])
        left.remove(e)
        todo.append(e)
        seen |= {e[0], e[1]}

    def go(k: int, at: dict[int, int]):
        if k == len(todo):
            yield dict(at)
            return
        s, d, x = todo[k]
        for a in [at[s]] if s in at else [v for v in range(m) if v not in at.values()]:
            for b in [at[d]] if d in at else [v for v in range(m) if v not in at.values() and v != a]:
                if (a, b, x) in have:
                    new = [v for v in (s, d) if v not in at]
                    at[s], at[d] = a, b
                    yield from go(k + 1, at)
                    for v in new:
                        del at[v]

    yield from go(0, {})


def is_isomorphic(p: str, q: str, directed: bool = True) -> bool:
    """By trying every bijection: the definition itself, for tests and small shapes."""
    a, b = parse(p), parse(q)
    n = 1 + max(max(s, d) for s, d, _ in a)
    if len(a) != len(b) or n != 1 + max(max(s, d) for s, d, _ in b):
        return False

    def form(edges):
        return sorted((s, d, x) if directed or s < d else (d, s, x) for s, d, x in edges)

    want = form(b)
    return any(form([(m[s], m[d], x) for s, d, x in a]) == want for m in itertools.permutations(range(n)))


def raw_code(shape: Column) -> Column:
    """Text of a shape (array of structs s, d, l in order of discovery): cheap, many for one pattern."""
    return F.array_join(F.transform(shape, lambda e: F.concat_ws("-", e.s, e.d, e.l)), ";")


def with_codes(emb: DataFrame, directed: bool = True, vertex_label: str = "uniform", orbits: bool = False) -> DataFrame:
    """+code (and orbit: for each vertex of vids the pattern node it stands for, alike for nodes that automorphisms exchange).

    Identified vertices need no isomorphism: the sorted lanes are the code. Else Python sees each distinct raw shape once."""
    if vertex_label == "location":
        lane = F.transform("shape", lambda e: F.concat_ws("-", F.element_at("vids", e.s + 1), F.element_at("vids", e.d + 1), e.l))
        return emb.withColumn("code", F.array_join(F.array_sort(lane), ";"))

    return name_shapes(emb.withColumn("raw", raw_code(F.col("shape"))), directed, orbits)


def name_shapes(coded: DataFrame, directed: bool = True, orbits: bool = False) -> DataFrame:
    """+code (and orbit) in place of the raw text of a shape."""

    def codes(batches):
        import pandas as pd

        for batch in batches:
            forms = [canonical_form(r, directed) for r in batch["raw"]]
            yield pd.DataFrame({"raw": batch["raw"], "code": [f[0] for f in forms], "orbit": [list(f[1]) for f in forms]})

    named = coded.select("raw").distinct().mapInPandas(codes, "raw string, code string, orbit array<int>")
    return coded.join(named if orbits else named.drop("orbit"), "raw").drop("raw")


def pattern_columns(patterns: DataFrame) -> DataFrame:
    """+nv, ne of coded patterns."""
    parts = F.split("code", ";")
    ends = F.array_distinct(F.flatten(F.transform(parts, lambda p: F.slice(F.split(p, "-"), 1, 2))))
    return patterns.withColumn("nv", F.size(ends)).withColumn("ne", F.size(parts))


def pattern_to_text(patterns: DataFrame) -> DataFrame:
    """+text: v0 -[3]-> v1, ..."""
    text = F.transform(F.split("code", ";"), lambda p: F.concat(F.lit("v"), F.split(p, "-")[0], F.lit(" -["), F.split(p, "-")[2], F.lit("]-> v"), F.split(p, "-")[1]))
    return patterns.withColumn("text", F.array_join(text, ", "))


def is_subgraph(sub: DataFrame, g: DataFrame) -> bool:
    """Every edge of ``sub`` is one of ``g``."""
    return sub.join(g, ["src", "dst", "elabel"], "left_anti").isEmpty()
