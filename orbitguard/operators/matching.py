"""Classes of alike objects, each compared with a representative of its group instead of all in one task."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbitguard.plans.iterate import checkpointed

#: Elements of all representatives' payloads up to which they are broadcast.
BROADCAST_ELEMENTS = 2_000_000


def represented(rows: DataFrame, group: list[str], size: Column, test: Callable, result: str) -> DataFrame:
    """name, rep and what test gives, for rows(name, *group, payload): rep is the least name of the group that is alike.

    test(own, other) gives None for payloads that are not alike. Every round compares all rows of a group with its least one, row by
    row and wherever they are; those unlike it go on. So a group may be of any size, and there are as many rounds as a group has kinds.
    """
    left, out = checkpointed(rows.select("name", *group, "payload")), None
    while not left.isEmpty():
        least = left.groupBy(*group).agg(F.min(F.struct("name", "payload")).alias("m"))
        least = checkpointed(least.select(*group, F.col("m.name").alias("rep"), F.col("m.payload").alias("payload")))
        few = (least.agg(F.sum(size)).first()[0] or 0) <= BROADCAST_ELEMENTS
        heads = least.withColumnRenamed("payload", "head")
        met = left.join(F.broadcast(heads) if few else heads, group).select("name", "rep", "head", "payload")

        def judged(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            for f in frames:
                found = [test(h, p) for h, p in zip(f["head"], f["payload"])]
                yield pd.DataFrame({"name": f["name"], "rep": f["rep"], "alike": [x is not None for x in found], "result": pd.Series(found, dtype=object)})

        found = checkpointed(met.mapInPandas(judged, f"name long, rep long, alike boolean, result {result}"))
        some = found.filter("alike").select("name", "rep", "result")
        out = some if out is None else out.unionByName(some)
        left = checkpointed(left.join(found.filter("not alike").select("name"), "name", "left_semi"))
    return rows.sparkSession.createDataFrame([], f"name long, rep long, result {result}") if out is None else out
