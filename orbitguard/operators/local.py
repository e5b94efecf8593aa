"""Samples drawn and measured in one task each, on a graph that every task holds in arrays.

Published graphs consist of copies, and copies have the same neighbours. So vertices of one cell with equal neighbourhoods (twins) are
kept as one kind, and an edge stands for all edges between two kinds: the arrays are about as large as the graph before it was
published. Neither samples nor their edges are shuffled then; what leaves a task is the sample's vertices or its measures.
"""

from __future__ import annotations

from array import array
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.functions.digests import digests
from orbitguard.functions.hashing import multiset_hash
from orbitguard.operators.profile import FRACTIONS, LOCAL_ROWS, PROPERTIES, Compact, measured
from orbitguard.plans.iterate import checkpointed
from orbitguard.sources.graph import Graph

#: Neighbours that a walk looks ahead at least and at most, and neighbours and kinds that it looks through one by one.
AHEAD, MOST_AHEAD, FEW = 64, 1 << 16, 64


def _arrays(df: DataFrame) -> list[np.ndarray]:
    table = df.toArrow()
    return [table.column(c).to_numpy() for c in df.columns]


def _spread(first: np.ndarray, count: np.ndarray) -> np.ndarray:
    """first, first + 1 .. count of them, for each, one after the other."""
    end = np.cumsum(count)
    return np.arange(end[-1] if len(end) else 0) + np.repeat(first - end + count, count)


#: Slots whose arrivals a race holds at once, beside those that may still be taken.
TOGETHER = 2_000_000


def race(names: np.ndarray, unit: np.ndarray, cap: np.ndarray, p: np.ndarray, n: int, seed: str, s: int, together: int = TOGETHER) -> np.ndarray:
    """How many slots of each cell sample s takes: sample.allocate for one sample. names are in order.

    Some cells after the others: what is not among the first n of the slots so far is not among those of all.
    """
    cap = np.maximum(cap, 0).astype(np.int64)
    if n <= 0 or not cap.sum():
        return np.zeros(len(names), np.int64)
    upto = np.cumsum(cap)
    first, before, owner = 0, np.zeros(0), np.zeros(0, np.int64)
    while first < len(cap):
        last = max(first + 1, int(np.searchsorted(upto, (upto[first - 1] if first else 0) + together, "right")))
        own = cap[first:last]
        start = np.cumsum(own) - own
        h = digests(f"{seed}:{s}:", np.repeat(names[first:last], own), _spread(np.ones(len(own), np.int64), own))
        u = (h[:, 0] >> np.uint64(32)).astype(np.float64) / 4294967296.0
        arrival = -np.log(1.0 - u) / np.repeat(p[first:last], own)
        for c in np.unique(own[own > 1]).tolist():
            at = start[own == c][:, None] + np.arange(c)
            arrival[at] = np.cumsum(arrival[at], axis=1)
        arrival = np.concatenate((before, arrival))
        owner = np.concatenate((owner, np.repeat(np.arange(first, last), own)))
        by = np.argsort(arrival, kind="stable")  # ties: cell, slot
        size = unit[owner[by]].astype(np.int64)
        by = by[: int((np.cumsum(size) - size < n).sum())]
        before, owner, first = arrival[by], owner[by], last
    return np.bincount(owner, minlength=len(names))


@dataclass
class Packed:
    """A graph in arrays: ids in order, the cell and kind of each by place; kinds' members and neighbouring kinds by their starts."""

    ids: np.ndarray
    cell: np.ndarray
    kind: np.ndarray
    names: np.ndarray
    p: np.ndarray | None
    of: np.ndarray  # the cell of each kind
    start: np.ndarray
    near: np.ndarray
    first: np.ndarray
    member: np.ndarray
    _lists: list[array] | None = field(default=None, repr=False, compare=False)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_lists": None}

    def lists(self) -> list[array]:
        """cell, kind, of, start, near, first and member for access one by one; made once a process."""
        if self._lists is None:
            self._lists = [array("q", x.astype(np.int64).tobytes()) for x in (self.cell, self.kind, self.of, self.start, self.near, self.first, self.member)]
        return self._lists

    def quota(self, n: int, seed: str, s: int) -> np.ndarray:
        """One a cell, and the rest of n by weight, up to the cell's size."""
        size = np.bincount(self.cell, minlength=len(self.names))
        return 1 + race(self.names, np.ones(len(size), np.int64), size - 1, self.p, n - len(size), seed, s)

    def root(self, seed: str, s: int) -> int:
        """The place of the vertex of least keyed hash."""
        h = digests(f"{seed}:root:{s}:", self.ids)
        least = np.flatnonzero(h[:, 0] == h[:, 0].min())
        return int(least[h[least, 1].argmin()])

    def ranks(self, seed: str, s: int, order: str) -> np.ndarray:
        n = len(self.ids)
        if order != "hash":
            return np.arange(n)
        h = digests(f"{seed}:{s}:", self.ids)
        rank = np.empty(n, np.int64)
        rank[np.lexsort((h[:, 1], h[:, 0]))] = np.arange(n)
        return rank

    def walk(self, n: int, seed: str, s: int, order: str = "hash", restart: bool = False) -> np.ndarray:
        """Places chosen by a depth-first walk: each new vertex whose cell has quota left is taken and walked on from, the others are
        only passed. What is taken or out of quota stays so: neighbours are looked through once and left out early, a kind from which
        nothing can be taken any more is dead, and vertices of dead kinds are taken many at a time where they follow one another."""
        ranks, root = self.ranks(seed, s, order), self.root(seed, s)
        cell, kind, of, start, near, first, member = self.lists()
        left, rank = array("q", self.quota(n, seed, s).astype(np.int64).tobytes()), array("q", ranks.tobytes())
        taken, dead = bytearray(len(cell)), bytearray(len(of))
        # the same memory, for access by many
        lefts, takens, deads = np.frombuffer(left, np.int64), np.frombuffer(taken, bool), np.frombuffer(dead, bool)

        def around(v: int) -> Iterator[int] | list | None:
            """What may be taken next to v, in order: a few, or an array and the place in it; None if there is nothing."""
            k = kind[v]
            if dead[k]:
                return None
            at, end = start[k], start[k + 1]
            if end - at <= FEW:
                kinds = [x for x in near[at:end] if left[of[x]] > 0]
                if sum([first[x + 1] - first[x] for x in kinds]) <= FEW:
                    few = [u for x in kinds for u in member[first[x] : first[x + 1]] if not taken[u]]
                    if not few:
                        dead[k] = True
                        return None
                    few.sort(key=rank.__getitem__)
                    return iter(few)
                kinds = np.array(kinds, np.int64)
            else:
                kinds = self.near[at:end]
                kinds = kinds[lefts[self.of[kinds]] > 0]
            to = self.member[_spread(self.first[kinds], self.first[kinds + 1] - self.first[kinds])]
            to = to[~takens[to]]
            if not len(to):
                dead[k] = True
                return None
            return [to[np.argsort(ranks[to])], 0, AHEAD]

        left[cell[root]] -= 1
        taken[root] = True
        chosen, stack = [root], [x for x in [around(root)] if x is not None]
        while stack and len(chosen) < n:
            top = stack[-1]
            if type(top) is list:
                to, at, ahead = top
                some = to[at : at + ahead]
                if not len(some):
                    stack.pop()
                    continue
                may = np.flatnonzero(~takens[some] & (lefts[self.cell[some]] > 0))
                live = may[~deads[self.kind[some[may]]]]
                stop = int(live[0]) if len(live) else len(some)
                new = some[may[may < stop]]
                if len(new):  # the first of each cell, as many as its quota
                    own = self.cell[new]
                    by = np.argsort(own, kind="stable")
                    own = own[by]
                    new = new[np.sort(by[np.arange(len(own)) - np.searchsorted(own, own) < lefts[own]])][: n - len(chosen)]
                    takens[new] = True
                    np.subtract.at(lefts, self.cell[new], 1)
                    chosen += new.tolist()
                    if len(chosen) >= n:
                        break
                top[1], top[2] = at + min(stop + 1, len(some)), AHEAD if len(live) else min(2 * ahead, MOST_AHEAD)
                if not len(live):
                    continue
                u = int(some[stop])
            else:
                u = next(top, -1)
                if u < 0:
                    stack.pop()
                    continue
            if not taken[u] and left[cell[u]] > 0:
                taken[u] = True
                left[cell[u]] -= 1
                chosen.append(u)
                to = around(u)
                if to is not None:
                    stack.append(to)
        if restart and len(chosen) < n:
            for u in np.argsort(ranks).tolist():
                if len(chosen) >= n:
                    break
                if not taken[u] and left[cell[u]] > 0:
                    taken[u] = True
                    left[cell[u]] -= 1
                    chosen.append(u)
        return np.array(chosen, np.int64)

    def frontier(self, n: int, seed: str, s: int) -> np.ndarray:
        """Places that sample.sample_frontier chooses."""
        left, rank = self.quota(n, seed, s), self.ranks(seed, s, "hash")
        seen, met = np.zeros(len(self.ids), bool), np.zeros(len(self.of), bool)
        front = np.array([self.root(seed, s)])
        seen[front] = True
        chosen = [front]
        total = 1
        left[self.cell[front]] -= 1
        while len(front) and total < n:
            at = np.unique(self.kind[front])
            kinds = np.unique(self.near[_spread(self.start[at], self.start[at + 1] - self.start[at])])
            kinds = kinds[~met[kinds]]  # all members of a kind are reached at once
            met[kinds] = True
            new = self.member[_spread(self.first[kinds], self.first[kinds + 1] - self.first[kinds])]
            new = new[~seen[new]]
            seen[new] = True
            new = new[np.lexsort((rank[new], self.cell[new]))]
            own = self.cell[new]
            r = np.arange(len(new)) - np.searchsorted(own, own)
            new = new[r < left[own]]
            front = new[np.argsort(rank[new])][: n - total]
            np.subtract.at(left, self.cell[front], 1)
            total += len(front)
            chosen.append(front)
        return np.concatenate(chosen)

    def random(self, n: int, seed: str, s: int) -> np.ndarray:
        """Places that sample.sample_random_vertices chooses."""
        h = digests(f"{seed}:vertex:{s}:", self.ids)
        return np.lexsort((h[:, 1], h[:, 0]))[:n]

    def _by_kind(self, chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Chosen places in the order of kinds, how many of each kind, and the kinds at both ends of the edges that have some."""
        have = chosen[np.argsort(self.kind[chosen], kind="stable")]
        count = np.bincount(self.kind[chosen], minlength=len(self.of))
        a = np.repeat(np.arange(len(self.of)), np.diff(self.start))
        met = (a < self.near) & (count[a] > 0) & (count[self.near] > 0)
        return have, count, a[met], self.near[met]

    def rows(self, chosen: np.ndarray) -> int:
        """Chosen vertices and the edges between their kinds."""
        return len(chosen) + len(self._by_kind(chosen)[2])

    def compact(self, chosen: np.ndarray) -> Compact:
        """The subgraph that they induce; what was chosen of a kind is a kind of it."""
        _, count, a, b = self._by_kind(chosen)
        some, chosen = np.cumsum(count > 0) - 1, np.sort(chosen)
        return Compact.of_kinds(self.ids[chosen], some[self.kind[chosen]], some[a], some[b])

    def in_one_piece(self, chosen: np.ndarray) -> bool:
        """Whether they induce a connected subgraph. Members of a kind are joined by any chosen neighbour, so kinds decide."""
        count = np.bincount(self.kind[chosen], minlength=len(self.of))
        have = np.flatnonzero(count)
        if len(have) <= 1:
            return bool(count.sum() <= 1)
        met = count == 0
        front = have[:1]
        met[front] = True
        while len(front):
            new = np.unique(self.near[_spread(self.start[front], self.start[front + 1] - self.start[front])])
            front = new[~met[new]]
            met[front] = True
        return bool(met.all())

    def induced(self, chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ends of the edges between chosen places, as ids."""
        have, count, a, b = self._by_kind(chosen)
        at = np.cumsum(count) - count
        left = _spread(at[a], count[a])  # each chosen vertex of kind a meets all chosen of kind b
        many = np.repeat(count[b], count[a])
        right = _spread(np.repeat(at[b], count[a]), many)
        return self.ids[have[np.repeat(left, many)]], self.ids[have[right]]


def pack(g: Graph, cells: DataFrame, p: DataFrame | None = None) -> Packed:
    """The arrays of a graph and its cells, with the cells' weights p(cell, p) where draws need them."""
    around = g.arcs.groupBy("src").agg(multiset_hash("dst", salt=1).alias("h1"), multiset_hash("dst", salt=2).alias("h2"), F.count("*").alias("f"))
    own = cells.join(around, cells["id"] == around["src"], "left").select("id", "cell", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("h1", "h2", "f")])
    own = checkpointed(own)
    kinds = own.groupBy("cell", "h1", "h2", "f").agg(F.min("id").alias("kind"))
    v = checkpointed(own.join(kinds, ["cell", "h1", "h2", "f"]).select("id", "cell", "kind"))
    heads = v.filter("id = kind").select("id")
    e = g.edges.join(heads.withColumnRenamed("id", "src"), "src", "left_semi").join(heads.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")
    ids, cell, kind = _arrays(v)
    by = np.argsort(ids)
    ids, cell, kind = ids[by], cell[by], kind[by]
    names, cell = np.unique(cell, return_inverse=True)
    heads, kind = np.unique(kind, return_inverse=True)
    a, b = (np.searchsorted(heads, x).astype(np.int32) for x in _arrays(e))
    ends, others = np.concatenate((a, b)), np.concatenate((b, a))
    start = np.concatenate(([0], np.cumsum(np.bincount(ends, minlength=len(heads)))))
    first = np.concatenate(([0], np.cumsum(np.bincount(kind, minlength=len(heads)))))
    near, member = others[np.argsort(ends, kind="stable")], np.argsort(kind, kind="stable").astype(np.int32)
    weight = None
    if p is not None:
        named, share = _arrays(p.select("cell", "p"))
        weight = share[np.argsort(named)]
        if not np.array_equal(np.sort(named), names):
            raise ValueError("weights are needed for every cell and for no other")
    return Packed(ids, cell.astype(np.int32), kind.astype(np.int32), names, weight, cell[np.searchsorted(ids, heads)].astype(np.int32), start, near, first, member)


@dataclass
class Releases:
    """Graphs published from one graph, in the arrays of that graph: each is told by the instances of every cell, and made where it is
    needed. Its ids are those of AnonGraph.flat, its weights fall with the degree (sample.weights). The backbone is as good for all of
    them: copies of components are copies of each other, and the least stays."""

    base: Packed
    plans: list[np.ndarray]
    #: The backbone's ids, the places of its cells, the ends of its edges, and the size of each of its cells.
    bone: tuple[np.ndarray, ...] | None = None
    _last: tuple | None = field(default=None, repr=False, compare=False)

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_last": None}

    def _flat(self, m: np.ndarray) -> np.ndarray:
        """The id of each vertex's first instance."""
        own = m[self.base.cell]
        return np.cumsum(own) - own

    def _names(self, m: np.ndarray) -> np.ndarray:
        return self._flat(m)[np.searchsorted(self.base.ids, self.base.names)]

    def _made(self, what: str, i: int, make):
        """The last one is kept: the samples of a release come one after the other."""
        if self._last is None or self._last[:2] != (what, i):
            self._last = (what, i, make())
        return self._last[2]

    def graph(self, i: int) -> Packed:
        return self._made("graph", i, lambda: self._copied(self.plans[i]))

    def weights(self, m: np.ndarray) -> np.ndarray:
        """Of each cell, by the degree of its members once all are copied."""
        g = self.base
        size = np.diff(g.first)
        end = np.repeat(np.arange(len(g.of)), np.diff(g.start))
        times = np.where(g.of[end] == g.of[g.near], 1, m[g.of[g.near]])
        degree = np.bincount(end, size[g.near] * times, len(g.of)).astype(np.int64)
        of_cell = np.zeros(len(g.names), np.int64)
        of_cell[g.of] = degree  # equal for all kinds of a cell
        w = 1.0 / np.maximum(of_cell, 1)
        return w / w.sum()

    def _copied(self, m: np.ndarray) -> Packed:
        g = self.base
        own = m[g.cell]
        at = np.repeat(np.arange(len(g.ids)), own)
        copy = _spread(np.zeros(len(own), np.int64), own)
        # copies of a vertex are twins unless it has neighbours in its cell: those are copied along with it
        a, b = np.repeat(np.arange(len(g.of)), np.diff(g.start)), g.near.astype(np.int64)
        same = g.of[a] == g.of[b]
        apart = np.zeros(len(g.of), bool)
        apart[a[same]] = True
        each = np.where(apart, m[g.of], 1)
        begin = np.cumsum(each) - each
        kind = begin[g.kind[at]] + np.where(apart[g.kind[at]], copy, 0)
        pairs = np.where(same, each[a], each[a] * each[b])
        k, width = _spread(np.zeros(len(pairs), np.int64), pairs), np.repeat(each[b], pairs)
        inside = np.repeat(same, pairs)
        ends = np.repeat(begin[a], pairs) + np.where(inside, k, k // width)
        others = (np.repeat(begin[b], pairs) + np.where(inside, k, k % width)).astype(np.int32)
        kinds = int(each.sum())
        start = np.concatenate(([0], np.cumsum(np.bincount(ends, minlength=kinds))))
        first = np.concatenate(([0], np.cumsum(np.bincount(kind, minlength=kinds))))
        near, member = others[np.argsort(ends, kind="stable")], np.argsort(kind, kind="stable").astype(np.int32)
        return Packed(np.arange(len(at)), g.cell[at], kind.astype(np.int32), self._names(m), self.weights(m), np.repeat(g.of, each), start, near, first, member)

    def backbone(self, i: int) -> Backboned:
        return self._made("backbone", i, lambda: self._boned(self.plans[i]))

    def _boned(self, m: np.ndarray) -> Backboned:
        ids, cell, a, b, unit = self.bone
        size = np.bincount(self.base.cell, minlength=len(self.base.names)) * m
        return Backboned(self._flat(m)[np.searchsorted(self.base.ids, ids)], cell, a, b, self._names(m), unit, size // unit - 1, self.weights(m))


def pack_bone(b, base: Packed) -> tuple[np.ndarray, ...]:
    """The backbone of the graph that base holds, for Releases."""
    ids, cell = _arrays(b.cells.select("id", "cell"))
    by = np.argsort(ids)
    ids, cell = ids[by], np.searchsorted(base.names, cell[by])
    src, dst = _arrays(b.graph.edges.select("src", "dst"))
    return ids, cell, np.searchsorted(ids, src), np.searchsorted(ids, dst), np.bincount(cell, minlength=len(base.names))


def each_sample(spark, samples: int, shared, one: Callable[[object, int], pd.DataFrame], schema: str) -> DataFrame:
    """The rows that one(shared, sample_id) gives, one task a sample."""
    held = spark.sparkContext.broadcast(shared)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for s in frame["id"].tolist():
                yield one(held.value, s)

    return spark.range(0, samples, 1, samples).mapInPandas(run, schema)


_PLANNED = "plan int, sample_id int, property string, value double, n double"
#: Of a sample beyond the bound there is one row of this property instead.
BEYOND = "beyond"


def _measured(make, rows: int, s: int, pairs: int, fractions, want, local_rows: int) -> pd.DataFrame:
    if rows > local_rows:
        out = pd.DataFrame({"property": [BEYOND], "value": [float(rows)], "n": [1.0]})
    else:
        out = measured(make(), pairs, "pairs", [float(f) for f in fractions], want)
    out.insert(0, "sample_id", s)
    return out


def _planned(found: pd.DataFrame, plan: int) -> pd.DataFrame:
    found.insert(0, "plan", plan)
    return found


def _profile(g: Packed, chosen: np.ndarray, s: int, pairs: int, fractions, want, local_rows: int) -> pd.DataFrame:
    return _measured(lambda: g.compact(chosen), g.rows(chosen), s, pairs, fractions, want, local_rows)


def _whole(g: Packed | Releases) -> Packed:
    """The graph, or the first release, which is made where it is needed."""
    return g.graph(0) if isinstance(g, Releases) else g


def walks(spark, g: Packed | Releases, n: int, seed: str, samples: int, order: str = "hash", restart: bool = False) -> DataFrame:
    """sample_id, id of depth-first walks."""

    def one(g: Packed | Releases, s: int) -> pd.DataFrame:
        g = _whole(g)
        return pd.DataFrame({"sample_id": s, "id": g.ids[g.walk(n, seed, s, order, restart)]})

    return each_sample(spark, samples, g, one, "sample_id int, id long")


_PICKS = {"dfs": Packed.walk, "frontier": Packed.frontier, "random": Packed.random}


def drawn_profiles(spark, of: Releases, how: str, n: int, seed: str, samples: int, pairs: int = 500, fractions=FRACTIONS, want=PROPERTIES, local_rows: int = LOCAL_ROWS) -> DataFrame:
    """plan and profile.profiles of the subgraphs that walks (dfs), frontier walks or random vertices of each release induce; a sample
    of more than local_rows vertices and edges between kinds has the row BEYOND."""

    def one(of: Releases, i: int) -> pd.DataFrame:
        g, s = of.graph(i // samples), i % samples
        return _planned(_profile(g, _PICKS[how](g, n, seed, s), s, pairs, fractions, want, local_rows), i // samples)

    return each_sample(spark, samples * len(of.plans), of, one, _PLANNED)


def pieces(spark, g: Packed | Releases, chosen: DataFrame) -> DataFrame:
    """sample_id, one_piece: whether what chosen vertices (sample_id, id) induce is connected."""
    held = spark.sparkContext.broadcast(g)

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        g = _whole(held.value)
        return pd.DataFrame({"sample_id": frame["sample_id"].iloc[:1], "one_piece": [g.in_one_piece(np.searchsorted(g.ids, frame["id"].to_numpy()))]})

    return chosen.groupBy("sample_id").applyInPandas(one, "sample_id int, one_piece boolean")


# ---------------------------------------------------------------- exact samples

@dataclass
class Backboned:
    """A backbone in arrays: ids in order and the cell of each by place, edges by the places of their ends, and the cells' slots."""

    ids: np.ndarray
    cell: np.ndarray
    a: np.ndarray
    b: np.ndarray
    names: np.ndarray
    unit: np.ndarray
    cap: np.ndarray
    p: np.ndarray

    def instances(self, n: int, seed: str, s: int) -> np.ndarray:
        return 1 + race(self.names, self.unit, self.cap, self.p, n - len(self.ids), seed, s)

    def _kinds(self, m: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """How many kinds the copies of each vertex are: one, or one each where a neighbour is copied along with it. How many edges of kinds
        each edge becomes, and which edges are inside cells."""
        inside = self.cell[self.a] == self.cell[self.b]
        apart = np.zeros(len(self.ids), bool)
        apart[self.a[inside]] = apart[self.b[inside]] = True
        each = np.where(apart, m[self.cell], 1)
        return each, np.where(inside, each[self.a], each[self.a] * each[self.b]), inside

    def rows(self, m: np.ndarray) -> int:
        """Vertices of a sample and edges between its kinds."""
        return int(m[self.cell].sum() + self._kinds(m)[1].sum())

    def degrees(self, m: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The degrees in a sample, and how many vertices have each: a neighbour outside the own cell is met in all its instances."""
        own, a, b = m[self.cell].astype(np.int64), self.a, self.b
        inside = self.cell[a] == self.cell[b]
        degree = np.zeros(len(self.ids), np.int64)
        np.add.at(degree, a, np.where(inside, 1, own[b]))
        np.add.at(degree, b, np.where(inside, 1, own[a]))
        value, at = np.unique(degree, return_inverse=True)
        times = np.zeros(len(value), np.int64)
        np.add.at(times, at, own)
        return value, times

    def made(self, m: np.ndarray, stride: int) -> Compact:
        """The sample, under id * stride + copy."""
        each, pairs, inside = self._kinds(m)
        own, begin = m[self.cell], np.cumsum(each) - each
        copy = _spread(np.zeros(len(own), np.int64), own)
        kind = np.repeat(begin, own) + np.where(np.repeat(each > 1, own), copy, 0)
        k = _spread(np.zeros(len(pairs), np.int64), pairs)
        inside, width = np.repeat(inside, pairs), np.repeat(each[self.b], pairs)
        a = np.repeat(begin[self.a], pairs) + np.where(inside, k, k // width)
        b = np.repeat(begin[self.b], pairs) + np.where(inside, k, k % width)
        return Compact.of_kinds(np.repeat(self.ids * stride, own) + copy, kind, a, b)


def exact_degrees(spark, of: Releases, n: int, seed: str, samples: int) -> DataFrame:
    """plan, sample_id, value, n: sample.exact_degrees of each release, one task a sample."""

    def one(of: Releases, i: int) -> pd.DataFrame:
        b = of.backbone(i // samples)
        value, times = b.degrees(b.instances(n, seed, i % samples))
        return pd.DataFrame({"plan": i // samples, "sample_id": i % samples, "value": value, "n": times})

    return each_sample(spark, samples * len(of.plans), of, one, "plan int, sample_id int, value long, n long")


def exact_profiles(spark, of: Releases, n: int, seed: str, samples: int, pairs: int = 500, fractions=FRACTIONS, want=PROPERTIES, local_rows: int = LOCAL_ROWS) -> DataFrame:
    """plan and profile.profiles of exact samples of each release; one of more than local_rows vertices and edges of kinds has the row BEYOND."""
    every = samples * len(of.plans)
    top = lambda of, i: pd.DataFrame({"plan": [i // samples], "m": [int(of.backbone(i // samples).instances(n, seed, i % samples).max(initial=1))]})
    most = dict(each_sample(spark, every, of, top, "plan int, m long").groupBy("plan").agg(F.max("m")).collect())
    for i in most:
        b = of.backbone(i)
        if (int(np.abs(b.ids).max(initial=0)) + 1) * most[i] >= 1 << 63:
            raise OverflowError(f"ids up to {np.abs(b.ids).max()} with {most[i]} copies do not fit 64 bits: sample from a graph with dense ids")

    def one(of: Releases, i: int) -> pd.DataFrame:
        b = of.backbone(i // samples)
        m = b.instances(n, seed, i % samples)
        return _planned(_measured(lambda: b.made(m, most[i // samples]), b.rows(m), i % samples, pairs, fractions, want, local_rows), i // samples)

    return each_sample(spark, every, of, one, _PLANNED)
