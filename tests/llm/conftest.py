import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make_docs(spark):
    """Documents of (doc_id, text[, lang[, source]]); columns with clashing names may be added."""

    def made(rows, clash=False):
        full = [(r[0], r[1], r[2] if len(r) > 2 else "en", r[3] if len(r) > 3 else "s", len(r[1] or "")) for r in rows]
        df = spark.createDataFrame(full, SCHEMA)
        if clash:
            from pyspark.sql import functions as F

            for name in ("shard", "slot", "n", "line", "words", "key", "tokens", "times", "v", "b", "f1", "cid", "component", "media", "piece", "u", "__n", "label", "tree", "copies"):
                df = df.withColumn(name, F.lit("clash"))
        return df

    return made


@pytest.fixture(scope="session")
def odd_rows():
    """Nulls, empty, very long, equal and repeated texts."""
    long = "lorem ipsum dolor " * 30_000
    return [
        (1, None),
        (2, ""),
        (3, "word"),
        (4, "a b c d e f g h"),
        (5, "a b c d e f g h"),
        (6, long),
        (6, long),
        (7, "   \n\t "),
        (8, "ünïcödé 文字 слово 🙂"),
        (None, "no id at all here now"),
        (9, "<|endoftext|> \\ <|im_end|>"),
    ]
