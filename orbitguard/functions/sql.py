"""What users of SQL get: scalar functions and a table function that expands copies."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="id: bigint, copy: int")
class ExpandCopies:
    """expand_copies(id, copies): a row for each copy, from 0."""

    def eval(self, id: int, copies: int):
        for a in range(copies or 0):
            yield id, a


def register_functions(spark: SparkSession) -> None:
    """copies_needed(size, k), uniform01(seed, key) and expand_copies(id, copies) as temporary functions of the session."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION copies_needed(size BIGINT, k BIGINT) RETURNS BIGINT RETURN greatest(1, CAST(ceil(k / size) AS BIGINT))")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION uniform01(seed STRING, key STRING) RETURNS DOUBLE RETURN CAST(conv(substr(md5(seed || ':' || key), 1, 8), 16, 10) AS DOUBLE) / 4294967296.0D")
    spark.udtf.register("expand_copies", ExpandCopies)
