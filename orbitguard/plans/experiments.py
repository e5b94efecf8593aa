"""The experiments: power of knowledge, cost, hub exemption, utility of samples and its convergence."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from orbitguard.operators import anonymize, local, reident, sample, utility
from orbitguard.operators.backbone import backbone
from orbitguard.operators.partition import cell_stats, finer_violations
from orbitguard.operators.profile import PROPERTIES, profiles
from orbitguard.plans.iterate import checkpointed, tabled
from orbitguard.plans.workload import STAND_INS, Workload
from orbitguard.sources.graph import Graph

#: Shares of the hubs that are exempt.
SHARES = (0.0, 0.01, 0.02, 0.05, 0.1)


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def network_statistics(w: Workload, names=STAND_INS) -> DataFrame:
    return union([utility.graph_stats(w.graph(n)).withColumn("graph", F.lit(n)) for n in names])


def measures(g: Graph) -> dict[str, DataFrame]:
    seq, tri = reident.degree_sequence(g), reident.triangles(g)
    return {"degree": reident.degree(g), "triangles": tri, "sequence": seq, "combined": reident.combine(seq, tri)}


def power_of_knowledge(w: Workload, names=STAND_INS) -> DataFrame:
    """For every graph and measure what it singles out; the measures of a graph share one table of features."""
    return union([reident.reid_powers(reident.feature_table(w.graph(n)), w.cells(n)).withColumn("graph", F.lit(n)) for n in names])


def cost_sweep(w: Workload, name: str, ks=(1, 2, 3, 5, 10)) -> DataFrame:
    """All requirements are priced in one pass over the edges."""
    stats = w.cells(name).groupBy("cell").agg(F.count("*").alias("size"))
    plans = union([anonymize.ksym_instances_of_sizes(stats, k).withColumn("k", F.lit(k)) for k in ks])
    return anonymize.predict_costs(w.graph(name), w.cells(name), plans, ["k"])


def hub_cost_curve(w: Workload, name: str = "trade_network", ks=(5, 10), shares=SHARES) -> DataFrame:
    """New vertices and edges as more of the hubs are exempt, and the saving against full protection."""
    g, cells = w.graph(name), w.cells(name)
    stats = w.once(("stats", name), lambda: checkpointed(cell_stats(g, cells)))
    deltas = anonymize.hub_thresholds(stats, [s for s in shares if s])
    plans = []
    for k in ks:
        for s in shares:
            need = anonymize.exclude_hubs(stats, k, deltas[s]) if s else anonymize.need_k(stats, k)
            plans.append(anonymize.instances_of(stats, need).withColumns({"k": F.lit(k), "share": F.lit(float(s))}))
    costs = checkpointed(anonymize.predict_costs(g, cells, union(plans), ["k", "share"]))
    full = costs.filter("share = 0").select("k", F.col("new_edges").alias("full_edges"))
    return costs.join(full, "k").withColumn("saving", F.round(1 - F.try_divide(F.col("new_edges").cast("double"), F.col("full_edges").cast("double")), 6)).drop("full_edges")


def released(w: Workload, name: str, k: int, share: float = 0.0) -> tuple[Graph, DataFrame]:
    """The published graph and its partition; share: of the hubs exempt."""
    if not share:
        return w.published(name, k)

    def make():
        g, cells = w.graph(name), w.cells(name)
        stats = w.once(("stats", name), lambda: checkpointed(cell_stats(g, cells)))
        pub, own = anonymize.f_symmetrize(g, cells, anonymize.exclude_top_fraction(stats, k, share)).flat()
        return pub.stored(), checkpointed(own)

    return w.once(("released", name, k, share), make)


def drawn(w: Workload, name: str, k: int, samples: int, how: str = "dfs", kind: str = "inverse_degree", seed: str = "sample", share: float = 0.0) -> tuple[DataFrame, DataFrame]:
    """vertices(sample_id, id) and edges(sample_id, src, dst) of samples from the k-symmetric graph (share: of hubs exempt)."""

    def make():
        n = w.size(name)
        pub, cells = released(w, name, k, share)
        p = published_weights(w, name, k, share, kind)
        if how == "exact":
            v, e = sample.sample_exact(pub, cells, n, p, seed, samples).flat()
            return checkpointed(v), checkpointed(e)
        if how == "random":
            chosen = checkpointed(sample.sample_random_vertices(pub, n, seed, samples))
        else:
            pick = {"dfs": sample.sample_dfs, "frontier": sample.sample_frontier}[how]
            chosen = checkpointed(pick(pub, cells, n, p, seed, samples))
        return chosen, checkpointed(sample.sample_edges(pub, chosen))

    return w.once(("drawn", name, k, samples, how, kind, seed, share), make)


def base(w: Workload, name: str) -> local.Packed:
    """The graph itself in arrays."""
    return w.once(("base", name), lambda: local.pack(w.graph(name), w.cells(name)))


def instances(g: local.Packed, k: int, share: float = 0.0) -> np.ndarray:
    """Of each cell of a packed graph: k-symmetry, but for cells above the degree that this share of the vertices reaches."""
    size = np.bincount(g.cell, minlength=len(g.names))
    m = np.maximum(1, -(-k // size))
    if share:
        around = np.bincount(np.repeat(np.arange(len(g.of)), np.diff(g.start)), np.diff(g.first)[g.near], len(g.of)).astype(np.int64)
        degree = around[g.kind]
        falling = np.sort(degree)[::-1]
        at = int(np.floor(share * len(falling)))
        m[g.cell[degree > (falling[at] if at < len(falling) else 0)]] = 1
    return m


def releases(w: Workload, name: str, plans: list[tuple[int, float]], bone: bool = False) -> local.Releases:
    """The graphs that released() gives for each k and share of hubs exempt, in arrays and not made before they are needed."""
    g = base(w, name)
    own = w.once(("bone", name), lambda: local.pack_bone(backbone(w.graph(name), w.cells(name)), g)) if bone else None
    return local.Releases(g, [instances(g, k, share) for k, share in plans], own)


def packed(w: Workload, name: str, k: int, share: float = 0.0) -> local.Packed:
    """The published graph in arrays."""
    return w.once(("packed", name, k, share), lambda: releases(w, name, [(k, share)]).graph(0))


def published_weights(w: Workload, name: str, k: int, share: float = 0.0, kind: str = "inverse_degree") -> DataFrame:
    return w.once(("weights", name, k, share, kind), lambda: sample.published_weights(*released(w, name, k, share), kind))


def walked(w: Workload, name: str, k: int, samples: int, seed: str = "sample") -> DataFrame:
    """sample_id, id of walks. Tasks make the published graph: neither the driver nor the shared folder holds it."""
    return tabled(local.walks(w.spark, releases(w, name, [(k, 0.0)]), w.size(name), seed, samples), "walks")


def published_cells(w: Workload, name: str, k: int) -> tuple[DataFrame, DataFrame]:
    """The partition of the published graph and the weights of its cells, without the edges of that graph."""

    def make():
        g, own = w.graph(name), w.cells(name)
        anon = w.anonymised(name, k)
        cells = checkpointed(anon.flat()[1])
        stats = anonymize.copied_degrees(g, own, anonymize.ksym_instances(own, k)).join(anon.bases().withColumnRenamed("id", "cell"), "cell")
        return cells, checkpointed(sample.weights(stats.select(F.col("base").alias("cell"), "size", "degree")))

    return w.once(("published cells", name, k), make)


def sampled_profiles(w: Workload, name: str, k: int, samples: int, how: str, pairs: int, want=PROPERTIES, share: float = 0.0, seed: str = "sample", local_rows: int = local.LOCAL_ROWS) -> DataFrame:
    """The profiles of the samples that drawn() gives."""
    return planned_profiles(w, name, [(k, share)], samples, how, pairs, want, seed, local_rows).drop("plan")


def planned_profiles(w: Workload, name: str, plans: list[tuple[int, float]], samples: int, how: str, pairs: int, want=PROPERTIES, seed: str = "sample", local_rows: int = local.LOCAL_ROWS) -> DataFrame:
    """plan (its place) and the profiles of the samples that drawn() gives for each. All are drawn and measured in one job, each in one
    task where it fits; only those beyond are made."""
    n, of = w.size(name), releases(w, name, plans, how == "exact")
    if how == "exact":
        found = local.exact_profiles(w.spark, of, n, seed, samples, pairs, want=want, local_rows=local_rows)
    else:
        found = local.drawn_profiles(w.spark, of, how, n, seed, samples, pairs, want=want, local_rows=local_rows)
    found = checkpointed(found)
    beyond: dict[int, list[int]] = {}
    for r in found.filter(F.col("property") == local.BEYOND).select("plan", "sample_id").collect():
        beyond.setdefault(r.plan, []).append(r.sample_id)
    out = [found.filter(F.col("property") != local.BEYOND)]
    for plan, those in sorted(beyond.items()):
        k, share = plans[plan]
        v, e = (x.filter(F.col("sample_id").isin(those)) for x in drawn(w, name, k, samples, how, seed=seed, share=share))
        out.append(profiles(v, e, pairs, want=want).withColumn("plan", F.lit(plan)))
    return union(out)


def distances(theirs: DataFrame, own: DataFrame, keys: list[str]) -> DataFrame:
    """keys, property, d between the profiles of samples and of the original: KS for distributions (paths: of connected pairs), for
    resilience the largest gap."""
    dist = lambda p: p.filter("property <> 'resilience' and not (property = 'path' and value < 0)")
    d = utility.ks(dist(theirs), dist(own), [*keys, "property"]).withColumnRenamed("ks", "d")
    on = [c for c in keys if c in own.columns]
    gone = theirs.filter("property = 'resilience'").join(own.filter("property = 'resilience'").withColumnRenamed("n", "own").drop("property"), [*on, "value"])
    gap = gone.groupBy(*keys, "property").agg(F.round(F.max(F.abs(F.col("n") - F.col("own"))), 9).alias("d"))
    return d.unionByName(gap.select(d.columns))


def own_profile(w: Workload, name: str, pairs: int = 500) -> DataFrame:
    g = w.graph(name)
    return w.once(("profile", name, pairs), lambda: checkpointed(profiles(g.vertices, g.edges, pairs)))


def utility_of_samples(w: Workload, names: tuple[str, ...], k: int = 5, samples: int = 20, hows: tuple[str, ...] = ("dfs",), pairs: int = 500) -> DataFrame:
    """graph, sampler, property and the mean, least and most distance of its samples from the original, with their mean size."""
    theirs, own = [], []
    for name in names:
        own.append(own_profile(w, name, pairs).withColumn("graph", F.lit(name)))
        for how in hows:
            theirs.append(sampled_profiles(w, name, k, samples, how, pairs).withColumns({"graph": F.lit(name), "sampler": F.lit(how)}))
    found = checkpointed(union(theirs))
    keys = ["graph", "sampler"]
    d = distances(found, union(own), [*keys, "sample_id"])
    size = found.filter("property = 'degree'").groupBy(*keys).agg((F.sum("n") / samples).alias("vertices"), (F.sum(F.col("n") * F.col("value")) / (2 * samples)).alias("edges"))
    mean = d.groupBy(*keys, "property").agg(F.round(F.avg("d"), 6).alias("mean"), F.round(F.min("d"), 6).alias("least"), F.round(F.max("d"), 6).alias("most"), F.count("*").alias("samples"))
    return mean.join(size, keys)


def ks_of_samples(w: Workload, names: tuple[str, ...], k: int, samples: int, how: str = "dfs", pairs: int = 500, share: float = 0.0) -> DataFrame:
    """graph, property (degree and path), sample_id, ks."""
    theirs, own = [], []
    for name in names:
        theirs.append(sampled_profiles(w, name, k, samples, how, pairs, ("degree", "path"), share).withColumn("graph", F.lit(name)))
        own.append(own_profile(w, name, pairs).withColumn("graph", F.lit(name)))
    some = lambda p: p.filter("property = 'degree' or (property = 'path' and value >= 0)")
    return utility.ks(some(checkpointed(union(theirs))), some(union(own)), ["graph", "property", "sample_id"])


def degree_ks_of_exact(w: Workload, name: str, k: int, samples: int) -> DataFrame:
    """sample_id, ks of the degrees of exact samples, which need not be made for that, nor the graph that is published."""
    theirs = checkpointed(local.exact_degrees(w.spark, releases(w, name, [(k, 0.0)], bone=True), w.size(name), "sample", samples).drop("plan"))
    g = w.graph(name)
    own = utility.degrees(g.vertices, g.edges).groupBy(F.col("f").alias("value")).agg(F.count("*").alias("n"))
    return utility.ks(theirs, own, ["sample_id"])


def hub_utility_curve(w: Workload, name: str = "trade_network", ks=(5, 10), shares=SHARES, samples: int = 100, how: str = "dfs", pairs: int = 500) -> DataFrame:
    """Mean KS on degree and path length over samples, as more of the hubs are exempt."""
    plans = [(k, float(s)) for k in ks for s in shares]
    which = F.element_at(F.array(*[F.struct(F.lit(k).alias("k"), F.lit(s).alias("share")) for k, s in plans]), F.col("plan") + 1)
    theirs = planned_profiles(w, name, plans, samples, how, pairs, ("degree", "path")).withColumn("_of", which)
    theirs = theirs.select("_of.k", "_of.share", "sample_id", "property", "value", "n")
    some = lambda p: p.filter("property = 'degree' or (property = 'path' and value >= 0)")
    d = utility.ks(some(checkpointed(theirs)), some(own_profile(w, name, pairs)), ["k", "share", "property", "sample_id"])
    mean = lambda p: F.round(F.avg(F.when(F.col("property") == p, F.col("ks"))), 6).alias(f"{p}_ks")
    return d.groupBy("k", "share").agg(mean("degree"), mean("path"), F.count_distinct("sample_id").alias("samples"))


def compare_samplers(w: Workload, names: tuple[str, ...], k: int = 5, samples: int = 20) -> DataFrame:
    """Every way to sample, the random floor included, on all four properties."""
    return utility_of_samples(w, names, k, samples, ("exact", "dfs", "frontier", "random"))


def cells_against_orbits(w: Workload, names) -> DataFrame:
    """graph, cells of the stable colouring, orbits, and cells that are more than one orbit; complete: all of it is proved."""
    from orbitguard.operators.exact import exact_orbits

    out = []
    for n in names:
        cells = w.cells(n)
        found, complete = w.once(("orbits", n), lambda n=n: exact_orbits(w.graph(n), stable=w.cells(n)))
        a = cells.agg(F.count_distinct("cell").alias("cells")).crossJoin(found.agg(F.count_distinct("cell").alias("orbits")))
        out.append(a.crossJoin(finer_violations(cells, found).agg(F.count("*").alias("coarser"))).withColumns({"graph": F.lit(n), "complete": F.lit(complete)}))
    return union(out)
