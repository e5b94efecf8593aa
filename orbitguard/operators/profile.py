"""The four properties of many graphs of bounded size, one task a graph.

Samples are as large as the original, and there are hundreds of them. Where each fits a task, its rows are met once and
all that analysts measure is computed there; a graph beyond the bound takes the set-at-a-time measures of utility.py instead.
Both give the same rows.
"""

from __future__ import annotations

from array import array
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.functions.digests import digests
from orbitguard.operators import utility

PROPERTIES = ("degree", "path", "clustering", "resilience")
#: Shares of the vertices that are removed.
FRACTIONS = (0.0, 0.05, 0.1, 0.2, 0.4)
#: Vertices and edges up to which a graph is measured in one task.
LOCAL_ROWS = 4_000_000
#: Wedges that are closed at once.
WEDGES = 4_000_000
#: Edges that the forest of resilience takes at once.
FOREST = 1 << 16


class Compact:
    """A graph in arrays: sorted ids, the kind of each by place, and for each kind its members' number and its neighbouring kinds.

    Vertices of a kind have the same neighbours and are not joined, so an edge of kinds stands for all edges between their members.
    Without kinds every vertex is one of its own.
    """

    def __init__(self, ids: np.ndarray, src: np.ndarray, dst: np.ndarray):
        ids = np.unique(ids)
        self._keep(ids, np.arange(len(ids)), np.searchsorted(ids, src), np.searchsorted(ids, dst))

    @classmethod
    def of_kinds(cls, ids: np.ndarray, kind: np.ndarray, a: np.ndarray, b: np.ndarray) -> Compact:
        """From ids in order, the kind of each (0, 1 .. without a gap) and the kinds at both ends of each edge of kinds."""
        g = cls.__new__(cls)
        g._keep(ids, kind, a, b)
        return g

    def _keep(self, ids: np.ndarray, kind: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
        self.ids, self.kind = ids, kind
        self.times = np.bincount(kind)
        # places of kinds, of which a task holds fewer than 2^31
        self.a, self.b = a.astype(np.int32), b.astype(np.int32)
        n = len(self.times)
        ends, others = np.concatenate((self.a, self.b)), np.concatenate((self.b, self.a))
        by = np.argsort(ends, kind="stable")
        self.near, self.kinds_near = others[by], np.bincount(ends, minlength=n)
        self.degree = np.bincount(ends, self.times[others], n).astype(np.int64)
        self.start = np.concatenate(([0], np.cumsum(self.kinds_near)))

    def pairs(self, most: int, seed: str) -> list[tuple[int, int]]:
        """Places of the pairs that utility.sampled_pairs names."""
        h, many = digests(f"{seed}:", self.ids), 2 * most
        first = h[:, 0]
        may = np.flatnonzero(first <= np.partition(first, many - 1)[many - 1]) if 0 < many < len(first) else np.arange(len(first))
        top = may[np.lexsort((h[may, 1], first[may]))][:many].tolist()  # ties by id, since ids are in order
        m = len(top)
        half, out = m // 2, []
        for s in range(max(0, min(m - 2, most // max(1, half))) + 1 if m >= 2 else 0):
            for r in range(half):
                to = (r + half + s) % m
                if to != r:
                    out.append((top[r], top[to]))
        return out[:most]

    def hops(self, pairs: list[tuple[int, int]]) -> np.ndarray:
        """Hops between the pairs, -1 without a path. 64 sources advance together, one bit each."""
        out = np.full(len(pairs), -1, np.int64)
        if not pairs:
            return out
        places = np.array(pairs, np.int64)
        first, second = self.kind[places].T
        sources, which = np.unique(first, return_inverse=True)
        has = np.flatnonzero(self.kinds_near)
        for at in range(0, len(sources), 64):
            own = np.flatnonzero((which >= at) & (which < at + 64))
            bit = np.uint64(1) << (which[own] - at).astype(np.uint64)
            seen = np.zeros(len(self.times), np.uint64)
            some = sources[at : at + 64]
            np.bitwise_or.at(seen, some, np.uint64(1) << np.arange(len(some), dtype=np.uint64))
            front, depth = seen.copy(), 0
            while front.any() and len(has):
                depth += 1
                got = np.zeros_like(seen)
                got[has] = np.bitwise_or.reduceat(front[self.near], self.start[has])
                front = got & ~seen
                seen |= front
                met = (front[second[own]] & bit) != 0
                out[own[met]] = depth
        twins = np.flatnonzero(first == second)  # by way of any neighbour
        out[twins] = np.where(places[twins, 0] == places[twins, 1], 0, np.where(self.kinds_near[first[twins]] > 0, 2, -1))
        return out

    def clustering(self) -> np.ndarray:
        """Of each kind: connected neighbour pairs over all pairs; 0 for fewer than two neighbours."""
        n, d = len(self.times), self.degree
        rank = np.empty(n, np.int64)
        rank[np.lexsort((np.arange(n), self.kinds_near))] = np.arange(n)
        up = rank[self.a] < rank[self.b]
        lo, hi = np.where(up, self.a, self.b), np.where(up, self.b, self.a)
        by = np.lexsort((rank[hi], lo))
        lo, hi = lo[by], hi[by]
        edges = np.sort(rank[lo] * n + rank[hi])
        out_degree = np.bincount(lo, minlength=n)
        stop = np.cumsum(out_degree)[lo]  # where the later neighbours of the same kind end
        later = stop - np.arange(len(lo)) - 1
        t = np.zeros(n, np.int64)
        load, first = np.cumsum(later), 0
        while first < len(lo):
            last = max(first + 1, int(np.searchsorted(load, (load[first - 1] if first else 0) + WEDGES, side="right")))
            k = later[first:last]
            e = np.repeat(np.arange(first, last), k)
            f = e + 1 + np.arange(len(e)) - np.repeat(np.cumsum(k) - k, k)
            key = rank[hi[e]] * n + rank[hi[f]]
            closed = np.flatnonzero(edges[np.minimum(np.searchsorted(edges, key), len(edges) - 1)] == key)
            ends = lo[e[closed]], hi[e[closed]], hi[f[closed]]
            for i, end in enumerate(ends):  # a member meets as many edges as the others have pairs
                t += np.bincount(end, self.times[ends[i - 1]] * self.times[ends[i - 2]], n).astype(np.int64)
            first = last
        return np.where(d < 2, 0.0, 2.0 * t / np.maximum(d * (d - 1), 1))

    def resilience(self, fractions: list[float]) -> list[float]:
        """Share of the vertices in the largest component once that fraction has gone by falling degree, ties by id.

        Vertices come back in reverse order, so one forest of kinds serves all fractions. Members of a kind hang together if a
        neighbour is left.
        """
        n = len(self.ids)
        rank = np.empty(n, np.int64)  # 0 goes first
        rank[np.lexsort((np.arange(n), -self.degree[self.kind]))] = np.arange(n)
        last = np.zeros(len(self.times), np.int64)
        np.maximum.at(last, self.kind, rank)
        alive = np.minimum(last[self.a], last[self.b])  # an edge lives while fewer than this + 1 are gone
        by = np.argsort(-alive, kind="stable").astype(np.int32)
        a, b, alive = self.a[by], self.b[by], -alive[by]
        up, size = array("q", range(len(last))), array("q", bytes(8 * len(last)))
        ups = np.frombuffer(up, np.int64)

        def find(v: int) -> int:
            while up[v] != v:
                up[v] = up[up[v]]
                v = up[v]
            return v

        out, at = {}, 0
        for f in sorted(set(fractions), reverse=True):
            gone = int(np.floor(round(f * n, 9)))
            stop = int(np.searchsorted(alive, -gone, side="right"))
            for begin in range(at, stop, FOREST):
                end = min(begin + FOREST, stop)
                for v, w in zip(a[begin:end].tolist(), b[begin:end].tolist()):
                    v, w = find(v), find(w)
                    if v != w:
                        v, w = (v, w) if size[v] >= size[w] else (w, v)
                        up[w] = v
                        size[v] += size[w] + 1
            at = max(at, stop)
            root = ups
            while not np.array_equal(further := root[root], root):
                root = further
            left = np.bincount(self.kind[rank >= gone], minlength=len(last))
            joined = np.bincount(root, left)[np.bincount(root) > 1]
            out[f] = max(1, int(joined.max(initial=0))) / n if gone < n else 0.0
        return [out[f] for f in fractions]


def _counted(name: str, values: np.ndarray, times: np.ndarray) -> pd.DataFrame:
    v, at = np.unique(values, return_inverse=True)
    return pd.DataFrame({"property": name, "value": v.astype(float), "n": np.bincount(at, times, len(v))})


def measured(g: Compact, pairs: int, seed: str, fractions: list[float], want: tuple[str, ...]) -> pd.DataFrame:
    out = []
    if "degree" in want:
        out.append(_counted("degree", g.degree, g.times))
    if "path" in want:
        hops = g.hops(g.pairs(pairs, seed))
        out.append(_counted("path", hops, np.ones(len(hops))))
    if "clustering" in want:
        out.append(_counted("clustering", np.round(g.clustering(), 6), g.times))
    if "resilience" in want:
        out.append(pd.DataFrame({"property": "resilience", "value": list(fractions), "n": g.resilience(list(fractions))}))
    return pd.concat(out) if len(g.ids) else out[0][:0]


def profiles(vertices: DataFrame, edges: DataFrame, pairs: int = 500, seed: str = "pairs", fractions=FRACTIONS, want: tuple[str, ...] = PROPERTIES, local_rows: int = LOCAL_ROWS) -> DataFrame:
    """keys, property, value, n for each graph of a keyed frame.

    Of degree, path (-1: no path) and clustering (to six places) n counts; of resilience value is the fraction that has gone and n the
    share that is left in one piece. An empty graph has no rows.
    """
    keys = [c for c in vertices.columns if c != "id"]
    one = [F.lit(0).alias("_g")] if not keys else []
    by = keys or ["_g"]
    rows = vertices.select(*keys, *one, F.col("id").alias("src"), F.col("id").alias("dst")).unionByName(edges.select(*keys, *one, "src", "dst"))
    largest = rows.groupBy(*by).agg(F.count("*").alias("rows")).agg(F.max("rows")).first()[0] or 0
    if largest > local_rows:
        return _distributed(vertices, edges, keys, pairs, seed, fractions, want)
    fractions = [float(f) for f in fractions]

    def local(frame: pd.DataFrame) -> pd.DataFrame:
        src, dst = frame["src"].to_numpy(), frame["dst"].to_numpy()
        e = src != dst  # a vertex is a row of equal ends
        out = measured(Compact(src[~e], src[e], dst[e]), pairs, seed, fractions, want)
        for c in reversed(by):
            out.insert(0, c, frame[c].iloc[0])
        return out

    types = dict(rows.dtypes)
    found = rows.groupBy(*by).applyInPandas(local, ", ".join(f"`{c}` {types[c]}" for c in by) + ", property string, value double, n double")
    return found.select(*keys, "property", "value", "n")


def _distributed(vertices, edges, keys, pairs, seed, fractions, want) -> DataFrame:
    out = []
    as_double = lambda df, name: df.select(*keys, F.lit(name).alias("property"), F.col("value").cast("double").alias("value"), F.col("n").cast("double").alias("n"))
    if "degree" in want:
        out.append(as_double(utility.degrees(vertices, edges).groupBy(*keys, F.col("f").alias("value")).agg(F.count("*").alias("n")), "degree"))
    if "path" in want:
        out.append(as_double(utility.path_lengths(vertices, edges, pairs, seed).groupBy(*keys, "value").agg(F.count("*").alias("n")), "path"))
    if "clustering" in want:
        c = utility.clustering(vertices, edges).withColumn("value", F.round("value", 6))
        out.append(as_double(c.groupBy(*keys, "value").agg(F.count("*").alias("n")), "clustering"))
    if "resilience" in want:
        r = utility.resilience(vertices, edges, list(fractions))
        out.append(as_double(r.withColumnsRenamed({"fraction": "value", "share": "n"}), "resilience"))
    return reduce(DataFrame.unionByName, out)
