"""Small tables with every odd case: nulls, empty and very long texts, ties, repeated rows, clashing columns."""

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
EXTRA = SCHEMA + ", n_lines int, taken string, score string, n_tokens string, media string, kept string, id string, sequence_id string"


def words(rng, n, pool=400):
    return " ".join(f"w{rng.randrange(pool)}" + rng.choice(["", "", ",", "."]) for _ in range(n))


def rows(seed=5):
    rng = random.Random(seed)
    base = words(rng, 120)
    out = [(0, None, None, None, None), (1, "", "en", "a", 0), (2, "   \n\t", "en", "a", 5), (3, "one", "de", "b", 3), (4, "one", "de", "b", 3)]
    for i in range(5, 40):
        t = words(rng, rng.randrange(1, 200))
        if i % 3 == 0:
            t += "\nA line that many documents share, here.\n  a LINE that many documents share, here. \t\nlast"
        if i % 5 == 0:
            parts = base.split(" ")
            for _ in range(i % 4):
                parts[rng.randrange(len(parts))] = f"edit{rng.randrange(50)}"
            t = " ".join(parts)
        out.append((i, t, rng.choice(["en", "fr", None]), rng.choice(["a", "b", "c", None]), len(t)))
    out.append((40, words(rng, 9000, 5000) + " Ünïcode ﬁ 漢字 ▁ double  space", "en", "c", 1))
    out.append((41, out[10][1], "en", "a", 1))
    out.append((41, out[10][1], "en", "a", 1))  # a repeated row
    out.append((42, "x" * 500 + " don't <s> </s> <|endoftext|> 3.14 \x1c   a'ſt", "en", "a", 1))
    return out


def frame(spark, data=None):
    return spark.createDataFrame(rows() if data is None else data, SCHEMA).repartition(3)


def with_extra(df):
    from pyspark.sql import functions as F

    names = [x.split()[0] for x in EXTRA.split(", ")][5:]
    return df.withColumns({n: F.lit("clash") for n in names})
