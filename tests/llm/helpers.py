"""Rows that every operator has to take: nulls in any column, empty and long texts, ties and repeats."""

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"

WORDS = "the quick brown fox jumps over a lazy dog while seven wizards quietly mix potent brews under pale moonlight near old stone bridges".split()


def prose(seed: int, n: int) -> str:
    x, out = seed * 7919 + 17, []
    for _ in range(n):
        x = (x * 1103515245 + 12345) % (1 << 31)
        out.append(WORDS[(x >> 8) % len(WORDS)] + ("." if x % 11 == 0 else ""))
    return " ".join(out)


def hard_rows():
    long = prose(5, 30_000)
    return [
        (1, prose(1, 120), "en", "a", 1),
        (2, prose(1, 120), "en", "a", 1),
        (3, None, "en", "b", None),
        (4, "", None, "b", 0),
        (5, long, "en", None, 5),
        (6, "   \n\n\t ", "fr", "c", 3),
        (7, "12345 ### $$$", "en", "c", 3),
        (None, prose(9, 60), "en", "a", 4),
        (8, prose(8, 40), "de", "a", 4),
        (8, prose(8, 40), "de", "a", 4),
        (9, "one two", "fr", "a", 2),
        (10, "¿Qué? naïve café ñandú 日本語 text", "fr", "a", 2),
    ]


def hard(spark):
    return spark.createDataFrame(hard_rows(), SCHEMA)


def clashing(spark):
    """The same with extra columns of names that operators use themselves, their outputs' among them."""
    from pyspark.sql import functions as F

    extra = ["h", "g", "d", "t", "k", "n", "ids", "row", "node", "bucket", "label", "start", "tokens", "score", "removed", "key", "shard", "length"]
    extra += ["n_units", "n_removed", "clean_text", "n_words_removed", "mix_tokens", "mix_pass", "lang_pred", "__text", "__windows", "n_words", "kept", "band", "component_id", "text_hash", "frame", "sequence_id", "0", "i", "x", "column_0"]
    return hard(spark).select("*", *(F.lit(7).alias(c) for c in extra))


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
