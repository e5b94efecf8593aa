"""Graphs of one data set and what is derived from them, computed once a query and kept in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from orbitguard.operators.anonymize import AnonGraph, k_symmetrize
from orbitguard.operators.partition import refine
from orbitguard.operators.structure import largest_component
from orbitguard.plans.iterate import checkpointed
from orbitguard.sources.graph import BUILDERS, Graph

#: The stand-ins for the hub-heavy, the collaboration and the small dense network.
STAND_INS = ("trade_network", "co_ordered_parts", "co_shipping_suppliers")


class Workload:
    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir, self._kept = spark, sf_dir, {}

    def _once(self, key: tuple, make):
        if key not in self._kept:
            self._kept[key] = make()
        return self._kept[key]

    def graph(self, name: str) -> Graph:
        """A built graph; with /core behind its name only its largest component."""
        if name.endswith("/core"):
            return self._once(("graph", name), lambda: largest_component(self.graph(name[:-5])).stored())
        return self._once(("graph", name), lambda: BUILDERS[name](self.spark, self.sf_dir).stored())

    def size(self, name: str) -> int:
        """Vertices of a graph."""
        return self._once(("size", name), lambda: self.graph(name).vertices.count())

    def cells(self, name: str) -> DataFrame:
        return self._once(("cells", name), lambda: refine(self.graph(name)))

    def published(self, name: str, k: int) -> tuple[Graph, DataFrame]:
        """The k-symmetric graph under ids that still show the copy, and its partition."""

        def make():
            g, cells = k_symmetrize(self.graph(name), self.cells(name), k).flat()
            return g.stored(), checkpointed(cells)

        return self._once(("published", name, k), make)

    def anonymised(self, name: str, k: int) -> AnonGraph:
        return k_symmetrize(self.graph(name), self.cells(name), k)

    def forget(self, name: str) -> None:
        """What was kept for a graph is no longer held."""
        for key in [key for key in self._kept if name in key]:
            del self._kept[key]

    def once(self, key: tuple, make):
        """Anything else that several queries share."""
        return self._once(key, make)


def workload(spark: SparkSession, sf_dir: str) -> Workload:
    """A new one each time: a query reads its tables itself, and what it has kept goes with it."""
    return Workload(spark, sf_dir)
