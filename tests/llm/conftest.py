import random

import pytest

WORDS = "the of and to in that it is was for on are as with his they at be this from have or by one had not but what all were".split()


def prose(seed: int, n: int) -> str:
    r = random.Random(seed)
    return " ".join(r.choice(WORDS) + r.choice(["", "er", "ing", "ly", "ed"]) for _ in range(n))


DDL = "doc_id long, text string, lang string, source string, n_chars long, key long, row string, component string, score string, lang_pred string, shard int, n string, kind string, bands int"


@pytest.fixture(scope="session")
def odd(spark):
    """Documents with nulls, empty and long texts, repeated rows, near copies, and further columns whose names operators use inside."""
    base = prose(1, 200)
    words = base.split()
    near = " ".join([*words[:100], "changed", *words[101:]])
    texts = [
        (1, base), (2, None), (3, ""), (4, " \t\n "), (5, base), (6, near), (7, prose(2, 30000)), (8, "short one"), (8, "short one"), (9, "SHORT  One"), (None, base), (10, "12345 !!!"), (11, prose(3, 60)),
        (12, "Grüße aus Köln, ÄÖÜ und čeština – 日本語 😀 <|endoftext|> it's"), (13, prose(4, 19)), (14, prose(4, 20) + " tail"), (15, prose(5, 5) + " " + prose(4, 20)),
    ]
    rows = [(i, t, None if i in (3, 4) else "en" if i is None or i % 2 else "xx", f"s{k % 3}", None if t is None else len(t), k, "r", "c", "s", "p", 1, "n", "k", 0) for k, (i, t) in enumerate(texts)]
    return spark.createDataFrame(rows, DDL)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], DDL)
