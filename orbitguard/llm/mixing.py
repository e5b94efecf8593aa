"""Mixing sources to target weights: weighted sampling without replacement up to word budgets.

Every document draws an exponential key, a function of its id and the seed (so reruns agree), divided by its quality
weight: 2 for documents labelled good, 1 for those labelled poor, between them without a label. A source's target is met by whole epochs over it and then by its
documents in key order, up to the rest of the budget. All of it is DataFrame operations:
the prefix sums run in two levels, over slices of the key range and inside each slice, so
that a source with a third of all rows is spread over many tasks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbitguard.llm.common import checkpointed
from orbitguard.plans.iterate import running_sum_by

#: Rows of one slice of a source, on average.
SLICE = 1024
#: Sources up to which their table is broadcast; beyond it the join shuffles.
BROADCAST_SOURCES = 100_000


def words(text: Column) -> Column:
    """Number of runs of anything but ASCII white space; null counts 0."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def uniform(seed: str, *parts: Column) -> Column:
    """A uniform in (0, 1) from md5, which every SQL engine has."""
    digest = F.md5(F.concat_ws(":", F.lit(seed), *parts))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + 0.5) / float(2**52)


#: Weight of a document whose quality is not known.
UNKNOWN = 1.5


def quality_weights(labels: DataFrame, id_col: str = "doc_id", quality: str = "quality") -> DataFrame:
    """id, weight: 1 + the label (0 or 1, the greatest of several); ids without a label of 0 or 1 are left out."""
    known = labels.filter(F.col(quality).isin(0, 1) & F.col(id_col).isNotNull())
    return known.groupBy(F.col(id_col).alias("id")).agg((1.0 + F.max(quality)).alias("weight"))


def source_targets(sizes: DataFrame, cycle: tuple[int, ...] = (1, 2, 3), share: float = 1.0, most: int = 3) -> DataFrame:
    """sizes(source, source_size, n_rows) with target, in words.

    Sources in code point order, null last, weigh as cycle says, repeating, and share that part of all words. A target
    stops at most times its source; what is above goes to the others by weight. With sources in order of cap / weight
    the level at which the rest is shared is found by one pass: the first at which no further source is above its cap.
    """
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    by_cap = Window.orderBy("at_cap", "rank")
    before = by_cap.rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy()
    weight = F.element_at(F.array(*map(F.lit, cycle)), (F.pmod(F.col("rank") - 1, F.lit(len(cycle))) + 1).cast("int")).cast("double")
    t = sizes.withColumn("rank", rank).withColumn("weight", weight).withColumn("cap", F.col("source_size") * float(most))
    t = t.withColumn("at_cap", F.col("cap") / F.col("weight")).withColumn("place", F.row_number().over(by_cap))
    used = lambda c: F.coalesce(F.sum(c).over(before), F.lit(0.0))
    t = t.withColumn("level", (F.sum("source_size").over(everything) * share - used("cap")) / (F.sum("weight").over(everything) - used("weight")))
    level = F.min(F.when(F.col("level") <= F.col("at_cap"), F.struct("place", "level"))).over(everything)["level"]
    return t.withColumn("target", F.least("cap", F.coalesce(level, F.col("at_cap")) * F.col("weight"))).select("source", F.col("rank").alias("source_no"), "source_size", "n_rows", "target")


def mix_sources(docs: DataFrame, id_col: str = "doc_id", source: str = "source", text: str = "text", weights: DataFrame | None = None, seed: str = "mix", keep: tuple[str, ...] = (), **targets) -> DataFrame:
    """For each row its size, its source's size and target, how many copies the mix takes and their words (taken).

    weights(id, weight) favours documents: of two the one of twice the weight comes first twice as often; ids that it does not name
    weigh UNKNOWN. The document that crosses the budget is taken if the sum then comes nearer to it. Null texts have size 0 and take
    nothing; null is a source of its own, the last; rows that repeat an id draw the same key and are ordered by size;
    an empty table gives no rows. Other columns of docs that keep names stay.
    """
    sized = docs.select(F.col(id_col).alias("doc_id"), F.col(source).alias("source"), words(F.col(text)).alias("size"), *keep)
    if weights is None:
        sized = sized.withColumn("quality", F.lit(UNKNOWN))
    else:
        own = weights.select(F.col("id").alias("doc_id"), F.col("weight").alias("quality"))
        sized = sized.join(own, "doc_id", "left").withColumn("quality", F.coalesce("quality", F.lit(UNKNOWN)))
    key = -F.log(uniform(seed, F.coalesce(F.col("doc_id").cast("string"), F.lit("")))) / F.col("quality")
    sized = checkpointed(sized.select("doc_id", "source", "size", *keep, key.alias("key")))
    found = checkpointed(source_targets(sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_rows")), **targets))
    found = found.withColumnRenamed("source", "its_source")
    few = found if found.count() > BROADCAST_SOURCES else F.broadcast(found)
    d = sized.join(few, F.col("source").eqNullSafe(F.col("its_source"))).drop("its_source")
    # keys lie between those of weights 1 and 2; this power spreads them over the slices about evenly
    slices = 1 + F.col("n_rows") / SLICE
    d = d.withColumn("slice", F.floor((1 - F.exp(-1.5 * F.col("key"))) * slices))
    by_slice = d.groupBy("source_no", "slice").agg(F.sum("size").alias("slice_size"))
    by_slice = running_sum_by(by_slice, ["source_no"], ["slice"], F.col("slice_size"), "slices_before").drop("slice_size")
    inside = Window.partitionBy("source_no", "slice").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    d = d.withColumn("upto", F.sum("size").over(inside)).join(by_slice, ["source_no", "slice"])
    upto = F.col("slices_before") + F.col("upto")
    epochs = F.coalesce(F.floor(F.try_divide("target", "source_size")), F.lit(0))
    rest = F.col("target") - epochs * F.col("source_size")
    more = F.when(2 * rest >= 2 * upto - F.col("size"), 1).otherwise(0)
    d = d.withColumn("copies", F.least(epochs + more, F.lit(3)).cast("int"))
    return d.select(F.col("doc_id").alias(id_col), "source", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies", *keep)


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", source: str = "source", text: str = "text", **mix) -> DataFrame:
    """The rows of docs as often as the mix takes them, with the columns of docs. Equal rows are told apart by nothing:
    together they occur as often as the mix takes all of them."""
    v = F.xxhash64(F.coalesce(F.col(text), F.lit("")), F.coalesce(F.col(source), F.lit("\0")))
    rows = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("id"), v.alias("v"))
    plain = docs.select(F.col(id_col).alias("doc_id"), F.col(source).alias("source"), F.col(text).alias("text"), v.alias("v"))
    taken = mix_sources(plain, keep=("v",), **mix).filter("copies > 0").groupBy(F.col("doc_id").alias("its_id"), F.col("v").alias("its_v")).agg(F.sum("copies").alias("copies"))
    met = rows.join(taken, F.col("id").eqNullSafe(F.col("its_id")) & (F.col("v") == F.col("its_v")))
    one = met.withColumn("n", F.row_number().over(Window.partitionBy("its_id", "its_v").orderBy(F.lit(1)))).filter("n = 1")
    return one.select("row", F.explode(F.sequence(F.lit(1), F.col("copies")))).select("row.*")
