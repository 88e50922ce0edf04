import pytest
from pyspark.sql import functions as F

WORDS = "the of and to in is that for it as was with be by on not he his but at are this have from or had an they which one".split()


def prose(seed: int, n: int) -> str:
    """Invented text: n words, a line break now and then."""
    import random

    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + r.choice(["", "ly", "er", "ing", "ed"]) + (".\n" if r.random() < 0.08 else "") for _ in range(n))


@pytest.fixture(scope="session")
def awkward(spark):
    """Documents with nulls, empty and blank texts, copies, ties, repeated rows, odd letters, a very long text and clashing columns."""
    long = prose(1, 30_000)
    base = prose(2, 400)
    near = base.split(" ")
    near[200] = "changed"
    rows = [
        (1, base), (2, base), (3, " ".join(near)), (4, None), (5, ""), (6, " \n\t "), (7, "one two three"), (8, "one two three"), (9, "ONE two  three"),
        (10, "a" * 500), (11, "x y " * 300), (12, long), (13, long[1000:9000]), (14, prose(3, 120) + base[:700]), (15, "é ü ß 中文 😀 " * 40), (16, "\x00\x1c\x85 odd\u2028breaks"),
        (17, prose(4, 200)), (17, prose(5, 200)), (None, prose(6, 100)), (None, prose(6, 100)), (18, base), (18, base),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.select("doc_id", "text", F.lit("en").alias("lang"), F.when(F.col("doc_id") % 3 == 0, F.lit(None)).otherwise(F.lit("s")).alias("source"), F.length("text").cast("long").alias("n_chars"),
                     F.lit("mine").alias("doc"), F.lit(7).alias("n"), F.lit(8).alias("score"), F.lit(9).alias("tokens"), F.lit("w").alias("packed"), F.lit(1).alias("_text"), F.lit(2).alias("host"))


@pytest.fixture(scope="session")
def empty(awkward):
    return awkward.limit(0)


@pytest.fixture(scope="session")
def distinct_ids(awkward):
    """The same without repeated or null ids, as brute force needs them."""
    return awkward.where("doc_id IS NOT NULL AND doc_id < 17")
