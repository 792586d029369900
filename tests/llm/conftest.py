import random

import pytest


def odd_texts() -> list[tuple[int | None, str | None]]:
    """Ids and texts with nulls, empties, ties, repeated rows, odd characters, long words and long texts."""
    rng = random.Random(5)
    words = ["alpha", "beta", "Gamma", "it's", "we'll", "2024", "¿qué?", "straße", "…", "日本語", "x" * 40]
    long = " ".join(rng.choice(words) + rng.choice(["", "", "\n", "  ", " \t", "'"]) for _ in range(9000))
    passage = " ".join(rng.choice(words) for _ in range(60))
    lines = "\n".join(f"line {i} of a shared passage" for i in range(12))
    return [
        (1, "a first text\nwith two lines"), (2, None), (3, ""), (3, ""), (4, " \t\n"), (5, "tie"), (5, "tie too"), (5, "tie"), (None, "no id"), (None, None),
        (6, long), (7, long), (7, long), (8, "q" * 70_000), (9, " " * 40_000), (10, f"{passage} and then {passage}"), (11, f"once {passage} twice"),
        (12, lines), (13, "own\n" + lines + "\nend"), (14, lines + "\n" + lines), (15, "<|endoftext|> inside <|endoftext|>text"), (16, "՘֋ \U0003d000 odd planes \U0001f600‍"),
        (17, "ha " * 200), (18, "it'll" * 9000), (19, "a\x1cb\x85c\xa0d e　f"), (20, "ABC abc Äb"), (21, "abc ABC Äb"), (22, "\r\n\r\n x\v\fy"),
    ]


@pytest.fixture(scope="session")
def odd(spark):
    """The rows above, with other columns whose names clash with internal ones."""
    rows = [(i, t, "en", "src", None, 1, "k", 2) for i, t in odd_texts()]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, id int, key_id string, fp int").repartition(3)


@pytest.fixture(scope="session")
def documents(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")
