import random

import pytest

CLASHES = ["shard", "slot", "cell", "n_words", "kept", "digest", "label", "score", "ids", "start", "word", "ordinal", "candidate"]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} string" for c in CLASHES)


def prose(draw, n, words="the of and to in that it was for on are with as his they be at one have this from".split()):
    return " ".join(draw.choice(words) + draw.choice(["", "", "ing", "er"]) for _ in range(n))


@pytest.fixture(scope="session")
def odd_rows():
    """Nulls in any column, empty and very long texts, ties, repeated rows, marks and scripts of all kinds."""
    draw = random.Random(3)
    base = prose(draw, 120)
    near = base.split()
    near[60] = "changed"
    rows = [
        (1, base, "en", "a"),
        (2, base, "en", "a"),
        (2, base, "en", "a"),
        (3, " ".join(near), "en", None),
        (4, None, None, "b"),
        (5, "", "en", "b"),
        (None, prose(draw, 70), "fr", "b"),
        (7, " \n\t ", "en", "b"),
        (8, prose(draw, 30_000), "en", "c"),
        (9, "one two three\none two three\n\n" * 40, "en", "c"),
        (10, "é日本語 ﬁ ½ 😀  double  spaces　wide x", None, "c"),
        (11, "12345 !!! ???", "en", "c"),
        (12, 'token = "9233a8ecf7c5b09fe5949719b6b82bc439e9329b" and ' + prose(draw, 60), "en", "c"),
        (13, "Released under the MIT License. SPDX-License-Identifier: (MIT OR Apache-2.0) AND GPL-2.0-only WITH Classpath-exception-2.0\n" + prose(draw, 55), "en", "c"),
        (14, prose(draw, 200), "en", "c"),
    ]
    return [(i, t, g, s, len(t) if t is not None else None, *["x"] * len(CLASHES)) for i, t, g, s in rows]


@pytest.fixture(scope="session")
def odd(spark, odd_rows):
    return spark.createDataFrame(odd_rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def vocabularies():
    from dqengine import _tokenizer_assets as P

    return {n: str(P.path(n)) for n in ("byte_bpe_50k.json", "byte_bpe_50k.tiktoken")} | {"pattern": P.PATTERN}
