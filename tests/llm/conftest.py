import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, kept boolean, size bigint, block string, name int, level int, score double, times int, w double, _row int, _hot boolean, mix_shard int"
PROSE = "the quick brown fox jumps over the lazy dog and then it runs far away from the old farm where " * 3


def row(i, text, lang="en", source="a"):
    return (i, text, lang, source, len(text or ""), True, 1, "b", 2, 3, 0.5, 4, 1.0, 5, True, 6)


@pytest.fixture(scope="session")
def odd_rows():
    long = " ".join(f"word{i % 977} thing{i % 131}" for i in range(30_000))
    return [
        row(1, PROSE + "one"), row(2, PROSE.upper() + "ONE"), row(3, None), row(4, ""), row(5, "", None, None), row(None, "a text of no id at all, with words", None, "b"), row(6, long, "en", "b"), row(6, long, "en", "b"),
        row(7, "héllo wörld " * 20 + "🎉 日本語", "fr", None), row(8, "x"), row(9, "   \n\t "), row(10, PROSE + "two"), row(10, PROSE + "two"), row(11, "token = abcdef1234567890abcdef", "en", "c"), row(12, "<|endoftext|> and more <|endoftext|>", "en", "c"),
        row(13, long + " end", "en", "c"), row(14, "!!! ??? ...", None, "c"),
    ]


@pytest.fixture(scope="session")
def odd(spark, odd_rows):
    return spark.createDataFrame(odd_rows, SCHEMA)


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)
