"""Rows that every operator has to take."""

from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])
WORDS = "the quick brown fox jumps over the lazy dog near a quiet river bank while seven birds watch from tall green trees".split()

ODD = [
    (1, " ".join(WORDS), "en", "a", 1),
    (2, None, None, None, None),
    (3, "", "en", "a", 0),
    (None, "no id here, mail a@b.co", "en", "a", 1),
    (4, " ".join(WORDS), "en", "a", 1),
    (4, " ".join(WORDS), "en", "a", 1),
    (5, "x" * 70_000, "en", "a", 1),
    (6, " ".join(WORDS * 4000), "de", "b", 1),
    (7, "ÄÖÜ ñ 日本語 𝒳   é", "de", "b", 1),
    (8, "   \n\t ", "fr", "b", 1),
    (9, "one", None, "b", 1),
]


def odd(spark, extra=False):
    df = spark.createDataFrame(ODD, DOCS)
    if extra:  # columns with the names that operators use for their own
        for c in ("n_words", "items", "fp", "component_id", "score", "id", "t", "i", "keys", "block", "__id", "__n", "bin_id", "keep", "spans", "key", "root"):
            df = df.withColumn(c, df.source)
    return df


def empty(spark):
    return spark.createDataFrame([], DOCS)


def rows(df, *columns):
    return sorted((tuple(r[c] for c in columns) if columns else tuple(r) for r in df.collect()), key=str)
