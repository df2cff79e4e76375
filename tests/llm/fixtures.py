"""Small document tables with the odd cases, and helpers."""

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def words(rng, n, vocabulary=40):
    return [f"w{rng.randint(0, vocabulary)}" for _ in range(n)]


def documents(spark, rows, extra=False):
    """rows: (doc_id, text); with ``extra`` columns whose names clash with the operators' own."""
    full = [(i, t, "en", "s", len(t) if t is not None else None) for i, t in rows]
    df = spark.createDataFrame(full, SCHEMA)
    if extra:
        for name in ("n_words", "id", "host", "path", "key", "text_key", "piece", "label", "score", "n", "size"):
            from pyspark.sql import functions as F

            df = df.withColumn(name, F.lit("clash"))
    return df


def odd_rows(seed=0):
    """Nulls, empty and blank texts, repeated rows, one long text, copies and letters of many kinds."""
    rng = random.Random(seed)
    body = " ".join(words(rng, 120))
    return [
        (0, body), (1, body), (2, None), (3, ""), (4, " \n\t "), (5, "one"), (5, "one"), (6, "É ça été. ΣΑΣ 日本語 a b c"), (7, " ".join(words(rng, 30_000))),
        (None, "no id here"), (8, body + " tail words"), (9, "UPPER lower\x00nul"), (10, "one two"), (11, "<|endoftext|> it's 0 zero"),
    ]


def table(root, **frames):
    """Write frames as the tables of a data folder."""
    for name, df in frames.items():
        df.write.parquet(f"{root}/{name}.parquet")
    return str(root)
