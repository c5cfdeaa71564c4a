"""Documents with every awkward shape that operators must take."""

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"word{i % 97} wörd{i % 89}" for i in range(6000))


def awkward(spark, extra: bool = False):
    base = "The quick brown fox jumps over the lazy dog near the quiet river bank while seven tired sailors sing"
    rows = [
        (1, base, "en", "a", 1), (2, base, "en", "a", 1), (2, base, "en", "a", 1), (3, base + " again and again until morning comes", None, "a", 1),
        (4, None, "en", None, None), (5, "", "en", "a", 0), (6, "   \n\t ", "en", "a", 5), (7, LONG, "en", "a", 1), (8, LONG + " tail", "en", "a", 1),
        (None, base, "en", "a", 1), (9, "é", "fr", "a", 1), (10, "one two three", "en", "a", 1), (11, "a  b   c \n \n d", "en", "a", 1),
    ]
    df = spark.createDataFrame(rows, DOCS)
    if extra:
        from pyspark.sql import functions as F

        for name in ("fp", "block", "key", "bucket", "shard", "score", "sequence_id", "uid", "_bin"):
            df = df.withColumn(name, F.lit(name))
    return df


def empty(spark):
    return spark.createDataFrame([], DOCS)
