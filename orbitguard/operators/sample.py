"""Sample graphs from a published graph, its partition and the original's number of vertices.

Drawing cells one after the other by weight, each up to a cap, is a race: slot j of a cell arrives after j exponential
gaps of its rate, and the first arrivals of all cells are taken. So a draw is an explode, a running sum and an ordered
prefix, for all samples at once, and reproducible since the gaps come from md5.
"""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass
from random import Random

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.functions.hashing import keyed, uniform01
from orbitguard.operators import local
from orbitguard.operators.anonymize import copy_cells
from orbitguard.operators.backbone import backbone
from orbitguard.operators.partition import cell_stats
from orbitguard.plans.iterate import broadcast_if_small, checkpointed, running_sum_by
from orbitguard.sources.graph import Graph


def weights(stats: DataFrame, kind: str = "inverse_degree") -> DataFrame:
    """cell, p: inverse_degree, uniform, or size_over_degree; p sums to 1."""
    raw = {"inverse_degree": 1.0 / F.greatest(F.col("degree"), F.lit(1)), "uniform": F.lit(1.0), "size_over_degree": F.col("size") / F.greatest(F.col("degree"), F.lit(1))}[kind]
    total = stats.agg(F.sum(raw).alias("total"))
    return stats.select("cell", raw.alias("w")).crossJoin(F.broadcast(total)).select("cell", (F.col("w") / F.col("total")).alias("p"))


#: Slots made from one row at once.
BLOCK = 4096


def arrivals(slots: DataFrame, seed: str, samples: int) -> DataFrame:
    """slots(cell, unit, cap, p) to sample_id, cell, slot, unit and the arrival of each slot. A cell of many slots is made in blocks."""
    s = slots.filter("cap > 0").withColumn("sample_id", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    s = s.withColumn("first", F.explode(F.expr(f"sequence(1L, cast(cap as long), {BLOCK}L)")))
    s = s.withColumn("slot", F.explode(F.expr(f"sequence(first, least(first + {BLOCK - 1}L, cast(cap as long)))")))
    s = s.withColumn("gap", -F.log(1.0 - uniform01(seed, "sample_id", "cell", "slot")) / F.col("p"))
    s = running_sum_by(s, ["sample_id", "cell"], ["slot"], F.col("gap"), "earlier")
    return s.select("sample_id", "cell", "slot", "unit", (F.col("earlier") + F.col("gap")).alias("arrival"))


def allocate(slots: DataFrame, n: int, seed: str, samples: int) -> DataFrame:
    """sample_id, cell, taken: slots taken in order of arrival while less than n units are."""
    run = running_sum_by(arrivals(slots, seed, samples), ["sample_id"], ["arrival", "cell", "slot"], F.col("unit"), "before")
    return run.filter(F.col("before") < n).groupBy("sample_id", "cell").agg(F.count("*").alias("taken"))


def allocate_sequential(slots: list[tuple[int, int, int, float]], n: int, seed: int) -> dict[int, int]:
    """The same draw one pick after the other, for tests: slots are (cell, unit, cap, p)."""
    rng, taken = Random(seed), {c: 0 for c, *_ in slots}
    while n > 0 and (open_ := [s for s in slots if taken[s[0]] < s[2]]):
        c, unit, *_ = rng.choices(open_, [s[3] for s in open_])[0]
        taken[c] += 1
        n -= unit
    return taken


@dataclass
class Samples:
    """vertices(sample_id, id, copy, cell) and edges(sample_id, src, src_copy, dst, dst_copy) of many samples."""

    vertices: DataFrame
    edges: DataFrame

    def flat(self) -> tuple[DataFrame, DataFrame]:
        """vertices(sample_id, id) and edges(sample_id, src, dst) with one id a vertex: id * stride + copy, where no copy reaches stride."""
        top = self.vertices.agg((F.max("copy") + 1).alias("stride"), F.max(F.abs("id")).alias("id")).first()
        stride = int(top.stride or 1)
        if (int(top.id or 0) + 1) * stride >= 1 << 63:
            raise OverflowError(f"ids up to {top.id} with {stride} copies do not fit 64 bits: sample from a graph with dense ids")
        one = lambda i, c: (F.col(i) * stride + F.col(c)).cast("long")
        e = self.edges.select("sample_id", one("src", "src_copy").alias("a"), one("dst", "dst_copy").alias("b"))
        return self.vertices.select("sample_id", one("id", "copy").alias("id")), e.select("sample_id", F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst"))


def exact_slots(b, p: DataFrame, cap: str = "subgraph") -> DataFrame:
    """Slots of the backbone's cells. cap: subgraph keeps a sample inside the published graph, printed allows one copy more."""
    return b.stats.join(p, "cell").select("cell", F.col("b_size").alias("unit"), (F.col("mu") - (1 if cap == "subgraph" else 0)).alias("cap"), "p")


def exact_instances(b, n: int, p: DataFrame, seed: str = "sample", samples: int = 1, cap: str = "subgraph") -> DataFrame:
    """sample_id, cell, m: how often each exact sample has each backbone cell."""
    size = b.cells.count()
    taken = checkpointed(allocate(exact_slots(b, p, cap), n - size, seed, samples)) if n > size else None
    every = b.stats.select("cell").withColumn("sample_id", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    return every.withColumn("m", F.lit(1)) if taken is None else every.join(taken, ["sample_id", "cell"], "left").select("sample_id", "cell", (1 + F.coalesce("taken", F.lit(0))).alias("m"))


def sample_exact(g: Graph, cells: DataFrame, n: int, p: DataFrame, seed: str = "sample", samples: int = 1, cap: str = "subgraph") -> Samples:
    """Backbone cells, copied as often as the draw says until n vertices are reached. At most the last cell too many."""
    b = backbone(g, cells)
    out = copy_cells(b.graph, b.cells, exact_instances(b, n, p, seed, samples, cap), ("sample_id",))
    return Samples(out.vertices, out.edges)


def exact_degrees(g: Graph, cells: DataFrame, n: int, p: DataFrame, seed: str = "sample", samples: int = 1, cap: str = "subgraph") -> DataFrame:
    """sample_id, value, n: the degrees in the samples of sample_exact, without making them.

    All instances of a backbone vertex have the same degree: one for each neighbour inside its cell, and as many as the neighbour's
    cell has instances for each outside. Vertices that see equally many of each cell from the same cell are counted first, so what is
    spread over the samples are kinds of vertices.
    """
    b = backbone(g, cells)
    m = checkpointed(exact_instances(b, n, p, seed, samples, cap).withColumn("m", F.col("m").cast("long")))
    arcs = b.graph.arcs.join(b.cells.withColumnsRenamed({"id": "src", "cell": "own"}), "src").join(b.cells.withColumnsRenamed({"id": "dst", "cell": "to"}), "dst")
    seen = arcs.groupBy("src", "to").agg(F.count("*").alias("k")).groupBy("src").agg(F.array_sort(F.collect_list(F.struct("to", "k"))).alias("around"))
    kinds = b.cells.join(seen, b.cells["id"] == seen["src"], "left").groupBy("cell", "around").agg(F.count("*").alias("times"))
    kinds = checkpointed(kinds.withColumn("kind", F.monotonically_increasing_id()))
    met = kinds.select("kind", "cell", F.explode("around").alias("a")).select("kind", "cell", "a.to", "a.k").join(m.withColumnsRenamed({"cell": "to", "m": "theirs"}), "to")
    near = F.sum(F.when(F.col("to") == F.col("cell"), F.col("k")).otherwise(F.col("k") * F.col("theirs"))).alias("value")
    degree = met.groupBy("kind", "sample_id").agg(near)
    own = kinds.select("kind", "cell", "times").join(m, "cell").join(degree, ["kind", "sample_id"], "left")
    return own.groupBy("sample_id", F.coalesce("value", F.lit(0).cast("long")).alias("value")).agg(F.sum(F.col("times") * F.col("m")).alias("n"))


# ---------------------------------------------------------------- walks

#: Slots up to which one task draws all of a sample.
RACE_SLOTS = 20_000_000


def quotas(cells: DataFrame, p: DataFrame, n: int, seed: str, samples: int, race_slots: int = RACE_SLOTS) -> DataFrame:
    """sample_id, cell, quota: one a cell, and the rest of n by weight, up to the cell's size. One task a sample, up to race_slots."""
    size = checkpointed(cells.groupBy("cell").agg(F.count("*").alias("size")))
    count, total = size.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
    every = size.select("cell").withColumn("sample_id", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    if n <= count:
        return every.select("sample_id", "cell", F.lit(1).alias("quota"))
    slots = size.join(p, "cell").select("cell", F.lit(1).alias("unit"), (F.col("size") - 1).alias("cap"), "p")
    if total <= race_slots:
        table = slots.orderBy("cell").toArrow()
        shared = [table.column(c).to_numpy() for c in ("cell", "unit", "cap", "p")]
        one = lambda t, s: pd.DataFrame({"sample_id": s, "cell": t[0], "quota": 1 + local.race(*t, n - count, seed, s)})
        return local.each_sample(cells.sparkSession, samples, shared, one, "sample_id int, cell long, quota int")
    more = allocate(slots, n - count, seed, samples)
    return every.join(more, ["sample_id", "cell"], "left").select("sample_id", "cell", (1 + F.coalesce("taken", F.lit(0))).cast("int").alias("quota"))


def pick_root(g: Graph, seed: str, samples: int) -> DataFrame:
    """sample_id, root: the vertex of least keyed hash, so each is equally likely."""
    every = g.vertices.withColumn("sample_id", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    return every.groupBy("sample_id").agg(F.min(F.struct(keyed(seed, F.lit("root"), "sample_id", "id").alias("h"), "id")).alias("m")).select("sample_id", F.col("m.id").alias("root"))


def sample_dfs(g: Graph, cells: DataFrame, n: int, p: DataFrame, seed: str = "sample", samples: int = 1, order: str = "hash", restart: bool = False) -> DataFrame:
    """sample_id, id of the chosen vertices; a sample is the subgraph that they induce (sample_edges). One task a sample.

    Neighbours come in the order of a keyed hash, or of ids. A walk may end before n (all that it reaches is out of quota);
    restart goes on from unseen vertices then, at the price of connectedness.
    """
    return local.walks(g.edges.sparkSession, local.pack(g.stored(), cells, p), n, seed, samples, order, restart)


def sample_frontier(g: Graph, cells: DataFrame, n: int, p: DataFrame, seed: str = "sample", samples: int = 1) -> DataFrame:
    """As sample_dfs for graphs beyond one task, but breadth first and set at a time, so not the same draw: each round admits of the newly
    reached vertices as many a cell as its quota allows, in hash order, and as many in all as the budget allows."""
    g = g.stored()
    quota = checkpointed(quotas(cells, p, n, seed, samples))
    at = cells.select("id", "cell")
    chosen = front = checkpointed(pick_root(g, seed, samples).select("sample_id", F.col("root").alias("id")).join(at, "id").select("sample_id", "id", "cell"))
    seen = front.select("sample_id", "id")
    while True:
        new = front.select("sample_id", F.col("id").alias("src")).join(g.arcs, "src").select("sample_id", F.col("dst").alias("id")).distinct()
        new = checkpointed(new.join(seen, ["sample_id", "id"], "left_anti").join(at, "id").withColumn("h", keyed(seed, "sample_id", "id")))
        if new.isEmpty():
            return chosen.select("sample_id", "id")
        used = chosen.groupBy("sample_id", "cell").agg(F.count("*").alias("used"))
        total = chosen.groupBy("sample_id").agg(F.count("*").alias("total"))
        one = F.lit(1)
        ranked = running_sum_by(new, ["sample_id", "cell"], ["h", "id"], one, "r")
        fit = ranked.join(quota, ["sample_id", "cell"]).join(used, ["sample_id", "cell"], "left").filter(F.col("r") < F.col("quota") - F.coalesce("used", F.lit(0)))
        placed = running_sum_by(fit, ["sample_id"], ["h", "id"], one, "k")
        front = checkpointed(placed.join(broadcast_if_small(checkpointed(total), 1_000_000), "sample_id").filter(F.col("k") < n - F.col("total")).select("sample_id", "id", "cell"))
        if front.isEmpty():
            return chosen.select("sample_id", "id")
        seen = checkpointed(seen.unionByName(new.select("sample_id", "id")))
        chosen = checkpointed(chosen.unionByName(front))


def sample_edges(g: Graph, chosen: DataFrame) -> DataFrame:
    """sample_id, src, dst: the subgraph that each sample's vertices induce."""
    e = g.edges.join(chosen.withColumnRenamed("id", "src"), "src")
    return e.join(chosen.withColumnRenamed("id", "dst"), ["sample_id", "dst"], "left_semi").select("sample_id", "src", "dst")


def sample_random_vertices(g: Graph, n: int, seed: str = "sample", samples: int = 1) -> DataFrame:
    """A floor for comparison: n vertices of least keyed hash."""
    every = g.vertices.withColumn("sample_id", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    every = every.withColumn("h", keyed(seed, F.lit("vertex"), "sample_id", "id"))
    return running_sum_by(every, ["sample_id"], ["h", "id"], F.lit(1), "r").filter(F.col("r") < n).select("sample_id", "id")


# ---------------------------------------------------------------- the space of samples

#: Sizes and caps times vertices up to which the driver counts samples, cells that it may hold, and vertices up to which it draws.
SPACE_STEPS, SPACE_CELLS, SPACE_VERTICES = 200_000_000, 1_000_000, 8_000_000


def sample_space_size(stats: DataFrame, n: int, capped: bool = False) -> int:
    """How many positive instance vectors give n vertices; capped: no cell above what the published graph has.

    The vectors are the coefficient of x^n in a product of a factor (1 - x^a)^-w for each size and each cap a. So its logarithmic
    derivative gives every coefficient from those before it, a step a factor, whatever the number of cells.
    """
    most = F.col("mu") if capped else F.lit(None).cast("long")
    kinds = stats.groupBy("b_size", most.alias("most")).agg(F.count("*").alias("cells")).limit(SPACE_CELLS + 1).collect()
    top, power = n - sum(r.b_size * r.cells for r in kinds), Counter()
    for r in kinds:
        power[r.b_size] += r.cells
        if r.most is not None:
            power[r.b_size * r.most] -= r.cells
    factors = [(a, a * w, [0] * a) for a, w in power.items() if w and a <= top]
    steps = len(factors) * (top + 1)
    if len(kinds) > SPACE_CELLS or steps > SPACE_STEPS:
        raise ValueError(f"{steps} steps are too many for the driver's table (at most {SPACE_STEPS})")
    if top < 0:
        return 0
    ways = [1]
    for t in range(1, top + 1):
        total = 0
        for a, weight, ring in factors:
            if t >= a:
                ring[t % a] += ways[t - a]  # of x^a + x^2a + ..
                total += weight * ring[t % a]
        ways.append(total // t)
    return ways[top]


def digits(x: int) -> int:
    """Decimal digits of a whole number, which Python writes out up to 4300 only."""
    d = max(1, int(x.bit_length() * 0.30102999566398114))
    return d + (x >= 10**d)


#: Steps of the exact table up to which digits are told from it, terms of the sum that tells them else, and what the logarithm may be off by.
EXACT_STEPS, TERMS, SLACK = 2_000_000, 1 << 16, 1e-6


def _log_ways(kinds: list[tuple[int, int | None, int]], top: int) -> float | None:
    """The natural logarithm of the coefficient of x^top in the product of (1 + x^a + .. x^((c - 1) a))^w over kinds (a, c, w), c None: without
    end. None if that cannot be told to SLACK.

    With a factor r^a a step the sum of independent draws has that coefficient as a chance: F(r) / r^top * P(S = top). r is such that top is
    to be expected, so P is far from 0, and it is a sum over the N-th roots of unity, but for the chance of top + N and more, which is bounded.
    """

    def part(x: float, c: int | None) -> float:  # log of 1 + e^x + .. e^((c - 1) x)
        if c is None:
            return -math.log(-math.expm1(x))
        if abs(x) * c < 1e-9:
            return math.log(c) + x * (c - 1) / 2
        return math.log(math.expm1(c * x) / math.expm1(x)) if x < 0 else (c - 1) * x + math.log(math.expm1(-c * x) / math.expm1(-x))

    def mean(x: float, c: int | None) -> float:
        if c is None:
            return 1 / math.expm1(-x) if -x < 700 else 0.0
        if abs(x) * c < 1e-4:
            return (c - 1) / 2 + x * (c * c - 1) / 12
        return c - 1 - mean(-x, c) if x > 0 else mean(x, None) - (c / math.expm1(-c * x) if -c * x < 700 else 0.0)

    endless = any(c is None for _, c, _ in kinds)
    whole = lambda x: math.fsum(w * part(a * x, c) for a, c, w in kinds)
    low, high = -40.0, -1e-15 if endless else 40.0
    for _ in range(200):
        at = (low + high) / 2
        low, high = (at, high) if math.fsum(w * a * mean(a * at, c) for a, c, w in kinds) < top else (low, at)
    x, n = at, 1 << (2 * top + 2).bit_length()
    ends = [x * (1 - 2.0**-i) if endless else x + 2.0**-i for i in range(1, 40)]
    beyond = lambda: min(whole(y) - whole(x) - (y - x) * (top + n) for y in ends)
    while beyond() > -60 and n < 1 << 30:
        n *= 2
    away = beyond()

    def gap(log_q: float, turn: np.ndarray) -> np.ndarray:  # log of 1 - q e^(2 pi i turn / n)
        half = np.sin(np.pi * turn / n)
        return np.log((-math.expm1(log_q) + 2 * math.exp(log_q) * half * half) - 1j * math.exp(log_q) * np.sin(2 * np.pi * turn / n))

    total = 0.5  # of the root 1, and twice the real parts of the others up to -1
    spread = sorted(kinds, key=lambda k: -k[0] * k[0] * k[2])
    for first in range(1, n // 2 + 1, TERMS):
        j = np.arange(first, min(first + TERMS, n // 2 + 1), dtype=np.int64)
        log = np.zeros(len(j), complex)
        turns = -(j * (top % n) % n)
        for a, c, w in spread:
            if not len(j):
                break
            y, t = a * x, j * a % n
            if c is not None and y > 0:  # from the other end
                turns = turns + t * ((w * (c - 1)) % n) % n
                y, t = -y, (n - t) % n
            some = t > 0  # the others are sums of nothing but ones times powers: 1
            if c is None:
                log[some] += w * (math.log(-math.expm1(y)) - gap(y, t[some]))
            elif abs(y) * c < 1e-9 or c == 1:
                return None if c > 1 else 0.0
            else:
                over = t * (c % n) % n
                log[some] += w * (gap(c * y, over[some]) - gap(y, t[some]) - part(y, c))
            near = log.real > -60
            j, log, turns = j[near], log[near], turns[near]
        value = np.exp(log + 2j * np.pi * (turns % n) / n).real
        total += float(np.where(j == n // 2, value / 2, value).sum())
    chance = 2 * total / n
    if chance < 1e-9 or away > math.log(chance) - 30:
        return None
    return whole(x) - x * top + math.log(chance)


def space_digits(stats: DataFrame, n: int, capped: bool = False, exact_steps: int = EXACT_STEPS) -> int:
    """Decimal digits of sample_space_size, from its logarithm where the numbers themselves do not fit the driver."""
    most = F.col("mu") if capped else F.lit(None).cast("long")
    rows = stats.groupBy("b_size", most.alias("most")).agg(F.count("*").alias("cells")).limit(SPACE_CELLS + 1).collect()
    top = n - sum(r.b_size * r.cells for r in rows)
    if 2 * len(rows) * (top + 1) <= exact_steps or len(rows) > SPACE_CELLS:
        return digits(sample_space_size(stats, n, capped))
    # beyond top no vector goes
    kinds = [(a, c, w) for a, c, w in ((r.b_size, None if r.most is None or (r.most - 1) * r.b_size >= top else r.most, r.cells) for r in rows) if a <= top and c != 1]
    bound = [0 if c is None else w * (c - 1) for _, c, w in kinds]
    more = np.array([top // a if c is None else b for (a, c, _), b in zip(kinds, bound)], np.int64)
    if not _reachable(np.array([a for a, _, _ in kinds], np.int64), more, top):
        return digits(0)
    log = _log_ways(kinds, top)
    if log is not None:
        ten = log / math.log(10)
        if abs(ten - round(ten)) > SLACK:
            return int(ten) + 1
    return digits(sample_space_size(stats, n, capped))


def _reachable(b: np.ndarray, more: np.ndarray, top: int) -> bool:
    """Whether multiples of the sizes, up to so many each, add up to top."""
    sums, mask = 1, (1 << (top + 1)) - 1
    for size in np.unique(b).tolist():
        left, step = min(int(more[b == size].sum()), top // size), 1
        while left > 0:
            step = min(step, left)
            sums |= sums << (size * step) & mask
            left, step = left - step, step * 2
    return bool(sums >> top & 1)


def uniform_instances(stats: DataFrame, n: int, seed: int = 0, capped: bool = True) -> dict[int, int] | None:
    """One of those vectors, each equally likely; None if there is none.

    All cells but one are drawn apart, an instance more being so much likelier that n is to be expected; the last cell takes what
    is missing, and the draw is kept as often as that cell would have been drawn so. A vector's chance then depends on its sum
    alone, which is n.
    """
    rows = stats.select("cell", "b_size", "mu").orderBy("cell").limit(SPACE_CELLS + 1).collect()
    if n > SPACE_VERTICES or len(rows) > SPACE_CELLS:
        raise ValueError(f"{n} vertices or {len(rows)} cells are too many for the driver (at most {SPACE_VERTICES} and {SPACE_CELLS})")
    b = np.array([r.b_size for r in rows], np.int64)
    top = n - int(b.sum())
    if top < 0 or not rows:
        return {} if top == 0 else None
    more = np.minimum([r.mu - 1 if capped else top for r in rows], top // b)  # beyond the one that each has
    if not _reachable(b, more, top):
        return None
    m = more + 1.0

    def mean(z: np.ndarray) -> np.ndarray:
        with np.errstate(all="ignore"):
            far = m / -np.expm1(-z * m) - 1 / -np.expm1(-z)
        return np.where(np.abs(z * m) < 1e-4, (m - 1) / 2 + z * (m * m - 1) / 12, far)

    low, high = -40.0, 40.0
    for _ in range(200):
        tilt = (low + high) / 2
        low, high = (tilt, high) if (b * mean(tilt * b)).sum() < top else (low, tilt)
    z, last = tilt * b, int(np.lexsort((-more, b))[0])
    down, up = -np.abs(z), z > 0
    rng, others = np.random.default_rng(seed), np.arange(len(b)) != last
    batch = max(1, (1 << 20) // len(b))
    while True:
        u = rng.random((batch, len(b)))
        with np.errstate(all="ignore"):
            k = np.where(down > -1e-12, u * m, np.log1p(u * np.expm1(down * m)) / down)
        k = np.minimum(np.floor(k).astype(np.int64), more)
        k = np.where(up, more - k, k)
        missing = top - (k * b)[:, others].sum(axis=1)
        own = missing // b[last]
        fits = (missing % b[last] == 0) & (own >= 0) & (own <= more[last])
        away = np.where(up[last], more[last] - own, own)
        hit = np.flatnonzero(fits & (rng.random(batch) < np.exp(np.where(fits, down[last] * away, -np.inf))))
        if len(hit):
            k[hit[0], last] = own[hit[0]]
            return {r.cell: int(x) + 1 for r, x in zip(rows, k[hit[0]])}


def sample_uniform(g: Graph, cells: DataFrame, n: int, seed: int = 0) -> Samples | None:
    """A uniform draw from the samples of exactly n vertices inside the published graph."""
    b = backbone(g, cells)
    drawn = uniform_instances(b.stats, n, seed)
    if drawn is None:
        return None
    m = g.edges.sparkSession.createDataFrame([(0, c, k) for c, k in drawn.items()], "sample_id int, cell long, m int")
    out = copy_cells(b.graph, b.cells, m, ("sample_id",))
    return Samples(out.vertices, out.edges)


def sample_with_knowledge(g: Graph, cells: DataFrame, n: int, p: DataFrame, accept, seed: str = "sample", tries: int = 20) -> Samples | None:
    """The first of some exact samples that accept(vertices, edges) takes. Both are counted in closed form, before a sample is made."""
    from orbitguard.operators.anonymize import predict_cost

    b = backbone(g, cells)
    v0, e0 = b.cells.count(), b.graph.edges.count()
    taken = checkpointed(allocate(exact_slots(b, p), n - v0, seed, tries)) if n > v0 else None
    for s in range(tries):
        m = b.stats.select("cell", F.lit(1).alias("m"))
        if taken is not None:
            m = b.stats.join(taken.filter(F.col("sample_id") == s), "cell", "left").select("cell", (1 + F.coalesce("taken", F.lit(0))).alias("m"))
        cost = predict_cost(b.graph, b.cells, m).first()
        if accept(v0 + int(cost.new_vertices), e0 + int(cost.new_edges)):
            out = copy_cells(b.graph, b.cells, m.withColumn("sample_id", F.lit(s)), ("sample_id",))
            return Samples(out.vertices, out.edges)
    return None


def published_weights(g: Graph, cells: DataFrame, kind: str = "inverse_degree") -> DataFrame:
    return checkpointed(weights(cell_stats(g, cells), kind))
