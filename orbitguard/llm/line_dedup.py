"""Line dedup across documents, in DataFrame operations alone.

Lines become 128-bit hashes of their keys, are dealt by range of the hash and sorted by hash, document and
position. One pass over that order (a window, which the range partitioning serves without a further exchange) sees each
line beside the one before: a line of another document than the last is a first occurrence. At the end of a hash the
pass knows how many documents hold it and which is the last, and that settles its lines where they are. A hash that a sample
shows to be heavy is dealt by document as well; what its parts have seen meets in one row a part and goes back by
broadcast. What comes back to a document is a compressed keep bitmap (64-line words, those that lose nothing left out), never text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from orbitguard.llm.common import ASCII_SPACE, LOWER, UPPER, checkpointed, shuffle_partitions, tabled, whole

#: Of so many lines one is counted to find heavy hashes; the count decides where lines go, never what becomes of them.
SAMPLED = 32
#: Lines that a hash may have before it is dealt by document, if a quarter of an average partition is less.
HEAVY = 2000
WHOLE = -1


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(ASCII_SPACE)), UPPER, LOWER)


def hashed_lines(docs: DataFrame, least_chars: int) -> DataFrame:
    """id, v (hash of the text, tells rows of one id apart), pos and the hash h1, h2 of each line with a long enough key."""
    # hashed below the explode: once a text, not once a line
    lines = docs.select("id", F.xxhash64("text").alias("v"), F.split("text", "\n").alias("lines")).select("id", "v", F.posexplode("lines").alias("pos", "line"))
    lines = lines.select("id", "v", "pos", line_key(F.col("line")).alias("key")).filter(F.char_length("key") >= least_chars)
    return lines.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit(7), F.col("key")).alias("h2"), "id", "v", "pos")


def dealt_lines(lines: DataFrame, heavy: int = HEAVY, sampled: int = SAMPLED) -> DataFrame:
    """lines by range of the hash, with part: WHOLE, or for heavy hashes a number that the document gives."""
    n = shuffle_partitions(lines.sparkSession)
    least = max(heavy, lines.count() // (4 * n))
    some = lines.filter(F.pmod(F.xxhash64("id", "v", "pos"), F.lit(sampled)) == 0).groupBy("h1", "h2").agg(F.count("*").alias("times"))
    # each has its share of the sample, so there are at most 4 n (or lines / heavy) of them
    hot = checkpointed(some.filter(F.col("times") * sampled > least).select("h1", "h2", F.lit(True).alias("hot")))
    part = F.when(F.col("hot"), F.pmod(F.xxhash64("id"), F.lit(n))).otherwise(WHOLE).cast("int")
    dealt = lines.join(F.broadcast(hot), ["h1", "h2"], "left").select("h1", "h2", part.alias("part"), "id", "v", "pos")
    return dealt.repartitionByRange(n, "h1", "h2", "part")


def streamed(dealt: DataFrame) -> DataFrame:
    """Lines with first (the first of its hash in its document), docs (documents that hold the hash, in this part) and last_id."""
    in_order = Window.partitionBy("h1", "h2", "part").orderBy("id", "v", "pos")
    group = in_order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = F.lag("id").over(in_order)
    seen = dealt.withColumn("first", before.isNull() | (before != F.col("id")))
    return seen.withColumns({"docs": F.sum(F.col("first").cast("long")).over(group), "last_id": F.last("id").over(group)})


def gone_lines(lines: DataFrame, least_docs: int, heavy: int = HEAVY, sampled: int = SAMPLED) -> DataFrame:
    """id, v, pos of the lines that go: of hashes that enough documents hold, all but those of the last document."""
    seen = streamed(dealt_lines(lines, heavy, sampled))
    settled = (F.col("docs") >= least_docs) & (F.col("id") < F.col("last_id"))
    # of the hashes in one piece only what goes is written, of the heavy ones all
    open_ = tabled(seen.filter((F.col("part") != WHOLE) | settled).select("h1", "h2", "part", "id", "v", "pos", "first", "last_id"), "seen")
    hot = open_.filter(F.col("part") != WHOLE)
    whole_hash = hot.groupBy("h1", "h2").agg(F.sum(F.col("first").cast("long")).alias("all_docs"), F.max("last_id").alias("all_last"))
    whole_hash = checkpointed(whole_hash.filter(F.col("all_docs") >= least_docs))  # as few as there are heavy hashes
    more = hot.join(F.broadcast(whole_hash), ["h1", "h2"]).filter(F.col("id") < F.col("all_last"))
    return open_.filter(F.col("part") == WHOLE).select("id", "v", "pos").unionByName(more.select("id", "v", "pos"))


def keep_bitmaps(gone: DataFrame) -> DataFrame:
    """id, v, n_dropped and keep: a map from the number of a 64-line word to the bits of its kept lines; a word that is left out keeps all."""
    words = gone.select("id", "v", F.expr("pos div 64").alias("word"), F.expr("shiftleft(1L, pos % 64)").alias("bit")).repartition("id", "v")
    words = words.groupBy("id", "v", "word").agg(F.bitwise_not(F.bit_or("bit")).alias("bits"))
    n = F.sum(F.expr("64L - bit_count(bits)")).alias("n_dropped")
    return words.groupBy("id", "v").agg(n, F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("keep"))


def dropped_places(keep: Column) -> Column:
    """The places, from 0, that a keep bitmap drops."""
    word = lambda e: F.filter(F.sequence(F.lit(0), F.lit(63)), lambda i: F.getbit(e["value"], i) == 0)
    return F.flatten(F.transform(F.map_entries(keep), lambda e: F.transform(word(e), lambda i: (e["key"] * 64 + i).cast("int"))))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text: str = "text", least_chars: int = 20, least_docs: int = 3, heavy: int = HEAVY, sampled: int = SAMPLED) -> DataFrame:
    """docs with n_lines (before), n_dropped, keep (bitmap; null: all stay) and kept_text; columns of these names are replaced.

    A line's key is the line without ASCII white space at its ends and with A-Z in lower case. Keys of at least least_chars code
    points that at least least_docs ids hold lose their lines except in the largest id. A null or empty text is one empty line and never
    loses it. Rows that repeat an id count as one document, each losing its own lines; a null id loses none and counts for
    none; an empty table stays empty; other columns stay as they are, whatever their names. Texts of many lines take time in proportion.
    """
    plain = docs.select(F.col(id_col).alias("id"), whole(text).alias("text")).filter(F.col("id").isNotNull())
    lines = tabled(hashed_lines(plain, least_chars), "lines")  # read three times: for the sample, the ranges and the pass
    marks = keep_bitmaps(gone_lines(lines, least_docs, heavy, sampled))
    own = [c for c in docs.columns if c not in ("n_lines", "n_dropped", "keep", "kept_text")]
    d = docs.select(F.struct("*").alias("row"), F.col(id_col).alias("id"), F.xxhash64(whole(text)).alias("v"))
    d = d.join(marks, ["id", "v"], "left").withColumn("lines", F.split(whole(F.col("row")[text]), "\n"))
    stay = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), dropped_places(F.col("keep")))
    kept = F.array_join(F.transform(stay, lambda i: F.get("lines", i)), "\n")
    found = F.struct(
        F.size("lines").cast("long").alias("n_lines"),
        F.coalesce("n_dropped", F.lit(0)).cast("long").alias("n_dropped"),
        F.col("keep"),
        F.when(F.col("keep").isNull(), whole(F.col("row")[text])).otherwise(kept).alias("kept_text"),
    )
    return d.select("row", found.alias("found")).select(*[F.col("row")[c].alias(c) for c in own], "found.*")
