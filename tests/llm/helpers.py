import random

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def words(rng: random.Random, n: int) -> list[str]:
    return ["".join(rng.choice("bcdfglmnprst") + rng.choice("aeiou") for _ in range(rng.randint(2, 4))) for _ in range(n)]


def docs_of(spark, texts):
    """Documents from (id, text) pairs."""
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in texts], SCHEMA)


def odd(spark, extra="hub string, band string, part string, gone string, run_doc string, size string, fp string"):
    """Nulls, empty and blank texts, repeated rows, a very long text, and columns with the names that operators use within."""
    rng = random.Random(5)
    long = " ".join(words(rng, 30_000))
    rows = [(None, "a text without number"), (1, None), (2, ""), (3, "  \n \t"), (4, "x"), (5, "one two"), (6, long), (7, "same words in here"), (7, "same words in here"), (None, None), (8, "\n\n"), (9, "ÀÉ ñ “quoted” 中文 текст")]
    n = len(extra.split(","))
    return spark.createDataFrame([(i, t, None, None, None, *["z"] * n) for i, t in rows], f"{SCHEMA}, {extra}")


def empty(spark):
    return spark.createDataFrame([], SCHEMA)
