"""Exact orbits where they are feasible: stable colouring, then search inside components.

Only what the colouring does not settle is searched, in components of the graph without the edges that every automorphism keeps. No
search is cut, unless the caller says so: a component larger than max_component, or whose search takes more steps than most_steps, keeps
its colouring cells then, and the result says that it is not complete.
"""

from __future__ import annotations

import math
from collections import defaultdict
from collections.abc import Iterator
from functools import partial

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.operators.matching import represented
from orbitguard.operators.structure import contracted_components
from orbitguard.plans.iterate import checkpointed

Adjacency = dict[int, list[int]]
Colours = dict[int, int]


class TooHard(Exception):
    """The search took more steps (neighbours looked at, classes chosen from, edges verified) than it may."""


class Matcher:
    """Colour-preserving isomorphisms between two graphs (or one and itself).

    Both sides are refined together under common class names, from the classes that have changed only. What a branch
    changes is on a trail and taken back from there; the branches are a stack of their own, so depth is bounded by memory alone.
    """

    def __init__(self, a: Adjacency, b: Adjacency, ca: Colours, cb: Colours, most: int | None = None):
        self.adj, self.left, self.trail = (a, b), math.inf if most is None else most, []
        self.colour = (dict(ca), dict(cb))
        self.members: tuple[dict, dict] = ({}, {})
        for colours, members in zip(self.colour, self.members):
            for v, c in colours.items():
                members.setdefault(c, []).append(v)
        self.fresh = max((*ca.values(), 0)) + 1
        sizes = [{c: len(vs) for c, vs in m.items()} for m in self.members]
        self.possible = sizes[0] == sizes[1] and self._refine(list(self.members[0]))

    def _spend(self, n: int) -> None:
        self.left -= n
        if self.left < 0:
            raise TooHard

    def _split(self, side: int, old: int, parts: list[tuple[int, list[int]]], rest: list[int]) -> None:
        """Class old keeps rest; each part (name, vertices) becomes a class."""
        members, colour = self.members[side], self.colour[side]
        self.trail.append((side, old, members[old], [name for name, _ in parts]))
        members[old] = rest
        for name, vs in parts:
            members[name] = vs
            for v in vs:
                colour[v] = name

    def _undo(self, mark: int) -> None:
        while len(self.trail) > mark:
            side, old, vs, names = self.trail.pop()
            for name in names:
                for v in self.members[side].pop(name):
                    self.colour[side][v] = old
            self.members[side][old] = vs

    def _refine(self, queue: list[int]) -> bool:
        """Splits classes until all members of a class have equally many neighbours in every class; False if the sides differ."""
        waiting = set(queue)
        while queue:
            c = queue.pop()
            waiting.discard(c)
            seen: list[dict] = []
            for side in (0, 1):
                counts: dict[int, int] = {}
                adj = self.adj[side]
                for v in self.members[side][c]:
                    self._spend(1 + len(adj[v]))
                    for w in adj[v]:
                        counts[w] = counts.get(w, 0) + 1
                by: dict = {}
                colour = self.colour[side]
                for v, n in counts.items():
                    by.setdefault(colour[v], {}).setdefault(n, []).append(v)
                seen.append(by)
            if {d: {n: len(vs) for n, vs in x.items()} for d, x in seen[0].items()} != {d: {n: len(vs) for n, vs in x.items()} for d, x in seen[1].items()}:
                return False
            for d in sorted(seen[0]):
                kinds = sorted(seen[0][d])
                touched = sum(len(vs) for vs in seen[0][d].values())
                whole = touched == len(self.members[0][d])
                if whole and len(kinds) == 1:
                    continue
                moved = kinds[1:] if whole else kinds  # one part keeps the name
                names = [self.fresh + i for i in range(len(moved))]
                self.fresh += len(moved)
                for side in (0, 1):
                    parts = [(name, sorted(seen[side][d][n])) for name, n in zip(names, moved)]
                    gone = {v for _, vs in parts for v in vs}
                    self._split(side, d, parts, [v for v in self.members[side][d] if v not in gone])
                for name in names:
                    queue.append(name)
                    waiting.add(name)
        return True

    def _alone(self, v: int, w: int) -> bool:
        """v on the one side and w on the other get a class of their own; False if that cannot be."""
        c = self.colour[0][v]
        if self.colour[1].get(w) != c:
            return False
        if len(self.members[0][c]) > 1:
            name, self.fresh = self.fresh, self.fresh + 1
            for side, x in ((0, v), (1, w)):
                self._split(side, c, [(name, [x])], [y for y in self.members[side][c] if y != x])
            return self._refine([name])
        return True

    def _verified(self, f: dict[int, int]) -> dict[int, int] | None:
        a, b = self.adj
        self._spend(sum(map(len, a.values())))
        return f if all(sorted([f[w] for w in ws]) == sorted(b[f[v]]) for v, ws in a.items()) else None

    def _map(self) -> dict[int, int] | None:
        """The map that the classes fix; where they fix nothing, a vertex stays if it is in the same class on both sides."""
        f = {}
        for c, vs in self.members[0].items():
            ws = self.members[1][c]
            if len(vs) == 1:
                f[vs[0]] = ws[0]
            elif set(vs) != set(ws):
                return None
            else:
                f.update((v, v) for v in vs)
        return self._verified(f)

    def _choice(self, open_: list[int]) -> tuple[int, list[int]]:
        """The vertex to map next and where it may go: of one graph with itself one that cannot stay, to those that are left without a
        source, so that what is exchanged closes and all else stays."""
        if self.adj[0] is self.adj[1]:
            for c in open_:
                here, there = set(self.members[0][c]), set(self.members[1][c])
                self._spend(len(here))
                if here != there:
                    return min(here - there), sorted(there, key=lambda w: (w in here, w))
        return min(self.members[0][open_[0]]), sorted(self.members[1][open_[0]])

    def _found(self) -> dict[int, int] | None:
        """Depth first over the choices that are left, from the classes as they are."""
        stack: list[tuple] = []
        while True:
            self._spend(len(self.members[0]))
            open_ = [(len(vs), c) for c, vs in self.members[0].items() if len(vs) > 1]
            f = self._map() if not open_ or self.adj[0] is self.adj[1] else None
            if f is not None:
                return f
            if open_:
                v, choices = self._choice([c for _, c in sorted(open_)])
                stack.append((len(self.trail), v, iter(choices)))
            ok = False
            while stack and not ok:
                mark, v, choices = stack[-1]
                self._undo(mark)
                w = next(choices, None)
                if w is None:
                    stack.pop()
                else:
                    ok = self._alone(v, w)
            if not ok:
                return None

    def isomorphism(self, v: int | None = None, w: int | None = None) -> dict[int, int] | None:
        """A map that keeps colours, v going to w if they are given, or None. The matcher is as before afterwards."""
        if not self.possible:
            return None
        mark = len(self.trail)
        try:
            return self._found() if v is None or self._alone(v, w) else None
        finally:
            self._undo(mark)


def isomorphism(a: Adjacency, b: Adjacency, ca: Colours, cb: Colours, most: int | None = None) -> dict[int, int] | None:
    return Matcher(a, b, ca, cb, most).isomorphism() if len(a) == len(b) else None


class Union:
    def __init__(self, ids):
        self.up = {v: v for v in ids}

    def find(self, v):
        while self.up[v] != v:
            self.up[v] = self.up[self.up[v]]
            v = self.up[v]
        return v

    def join(self, v, w):
        v, w = self.find(v), self.find(w)
        self.up[max(v, w)] = min(v, w)


def local_orbits(adj: Adjacency, colour: Colours, most: int | None = None) -> dict[int, int]:
    """The least member of each vertex's orbit under the automorphisms that keep the colours.

    Twins (equal neighbours, themselves aside) are exchangeable: they are united first and stand for each other with
    their number as part of the colour. Each remaining pair in a cell is decided by a search; every automorphism found
    unites all vertices that it moves.
    """
    union = Union(adj)
    twins: dict = defaultdict(list)
    for v, ws in adj.items():
        own = tuple(sorted(ws))
        twins[colour[v], 0, own].append(v)
        twins[colour[v], 1, tuple(sorted((*own, v)))].append(v)
    gone: dict[int, int] = {}
    for group in sorted(twins.values()):
        group = [v for v in sorted(group) if v not in gone]
        for w in group[1:]:
            union.join(group[0], w)
            gone[w] = group[0]
    kinds: dict = defaultdict(list)
    for w, v in gone.items():
        kinds[v].append(w in adj[v])
    keep = {v: [w for w in ws if w not in gone] for v, ws in adj.items() if v not in gone}
    names = {k: i for i, k in enumerate(sorted({(colour[v], len(kinds[v]), any(kinds[v])) for v in keep}))}
    start = {v: names[colour[v], len(kinds[v]), any(kinds[v])] for v in keep}
    matcher = Matcher(keep, keep, start, start, most)
    for cell in sorted(sorted(vs) for vs in matcher.members[0].values()):
        heads: list[int] = []
        for w in cell:
            if any(union.find(w) == union.find(h) for h in heads):
                continue
            for h in heads:
                f = matcher.isomorphism(h, w)
                if f is not None:
                    for x, y in f.items():
                        if x != y:
                            union.join(x, y)
                    break
            else:
                heads.append(w)
    return {v: union.find(v) for v in adj}


def _graph(payload) -> tuple[Adjacency, Colours]:
    return {int(r["id"]): [int(w) for w in r["around"]] for r in payload}, {int(r["id"]): int(r["cell"]) for r in payload}


def _mapped(own, other, most: int | None = None) -> list[tuple] | None:
    """The map from the representative's vertices; an empty one if the search took more than most steps."""
    a, ca = _graph(own)
    b, cb = _graph(other)
    if a == b:
        return [(v, v) for v in a]
    try:
        f = isomorphism(a, b, ca, cb, most)
    except TooHard:
        return []
    return None if f is None else list(f.items())


def _own_orbits(frames: Iterator[pd.DataFrame], most: int | None = None) -> Iterator[pd.DataFrame]:
    for f in frames:
        for name, payload in zip(f["name"], f["payload"]):
            adj, colour = _graph(payload)
            try:
                rows = [(name, v, c, True) for v, c in local_orbits(adj, colour, most).items()]
            except TooHard:
                rows = [(name, v, c, False) for v, c in colour.items()]
            yield pd.DataFrame(rows, columns=["rep", "v", "orbit", "exact"])


def loose_edges(g, cells: DataFrame) -> DataFrame:
    """The edges without those between two cells of which all members are joined, and those inside cells that are cliques.

    Maps that keep the cells keep such edges whatever they do, so they can be left out, and the rest falls into smaller components.
    Cells are those of an equitable partition.
    """
    met = g.edges.join(cells.withColumnsRenamed({"id": "src", "cell": "a"}), "src").join(cells.withColumnsRenamed({"id": "dst", "cell": "b"}), "dst")
    met = checkpointed(met.select("src", "dst", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")))
    size = cells.groupBy("cell").agg(F.count("*").alias("n"))
    links = met.groupBy("a", "b").agg(F.count("*").alias("e")).join(size.withColumnsRenamed({"cell": "a", "n": "na"}), "a").join(size.withColumnsRenamed({"cell": "b", "n": "nb"}), "b")
    every = F.when(F.col("a") == F.col("b"), F.col("na") * (F.col("na") - 1) / 2).otherwise(F.col("na") * F.col("nb"))
    return checkpointed(met.join(links.filter(F.col("e") < every).select("a", "b"), ["a", "b"]).select("src", "dst"))


def exact_orbits(g, max_component: int | None = None, init: DataFrame | None = None, stable: DataFrame | None = None, most_steps: int | None = None) -> tuple[DataFrame, bool]:
    """id, cell (least id of the orbit), and whether all of it is proved: always, unless max_component or most_steps cuts the search.

    Settled without search: trees (the colouring is exact on forests, among trees), and components all of whose cells are
    single vertices or twins (equal neighbours), of any size. Components are those of loose_edges: a vertex that no map moves, and a hub
    of all of a cell, hold nothing together. The rest is grouped by size and multiset of colours; only within such a group can components be isomorphic. Each is
    compared with its group's representative in a row of its own, and orbits are searched in representatives only. stable is the
    stable colouring, if it is known already.
    """
    from orbitguard.operators.partition import named, refine

    g = g.stored()
    cells = refine(g, init) if stable is None else stable
    edges = loose_edges(g, cells)
    comp = contracted_components(edges)
    v = checkpointed(cells.join(comp, "id", "left").select("id", "cell", F.coalesce("comp", "id").alias("comp")))
    arcs = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    around = arcs.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list("dst")).alias("around"))
    # cells of twins are orbits, as cells of one vertex are: the least and the greatest list of neighbours are the same
    seen = v.join(around, "id", "left").withColumn("around", F.coalesce("around", F.array().cast("array<long>")))
    twins = F.min("around") == F.max("around")
    size = seen.groupBy("cell").agg(F.when(twins, 1).otherwise(F.count("*")).alias("cell_size"))
    count = edges.join(v.select(F.col("id").alias("src"), "comp"), "src").groupBy("comp").agg(F.count("*").alias("e"))
    tally = v.groupBy("comp", "cell").agg(F.count("*").alias("k"))
    kind = tally.join(size, "cell").groupBy("comp").agg(F.sum("k").alias("n"), F.max("cell_size").alias("most"), F.bit_xor(F.xxhash64("cell", "k")).alias("x"))
    kind = kind.join(count, "comp", "left").withColumn("e", F.coalesce("e", F.lit(0)))
    hard = checkpointed(kind.filter("e >= n and most > 1"))
    complete = max_component is None or hard.filter(F.col("n") > max_component).isEmpty()
    fits = F.lit(True) if max_component is None else F.col("n") <= max_component
    todo = v.join(hard.filter(fits).select("comp", "n", "x"), "comp")
    rows = todo.join(around, "id").groupBy(F.col("comp").alias("name"), "n", "x").agg(F.array_sort(F.collect_list(F.struct("id", "cell", "around"))).alias("payload"))
    rows = checkpointed(rows)
    if rows.isEmpty():
        return checkpointed(named(v.select("id", F.col("cell").alias("c")), "c")), complete
    met = checkpointed(represented(rows, ["n", "x"], F.size("payload"), partial(_mapped, most=most_steps), "array<struct<v: long, w: long>>"))
    heads = rows.join(met.select(F.col("rep").alias("name")).distinct(), "name", "left_semi")
    own = heads.repartition("name").select("name", "payload").mapInPandas(partial(_own_orbits, most=most_steps), "rep long, v long, orbit long, exact boolean")
    own = checkpointed(own)
    maps = met.select("rep", F.explode("result").alias("m")).select("rep", "m.v", "m.w")
    found = maps.join(own, ["rep", "v"]).select(F.col("w").alias("id"), "orbit")
    complete = complete and own.filter("not exact").isEmpty() and met.filter("size(result) = 0").isEmpty()
    both = v.join(found, "id", "left").select("id", F.coalesce("orbit", "cell").alias("c"))
    return checkpointed(named(both, "c")), complete
