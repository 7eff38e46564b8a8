"""A small table of awkward documents."""

import pytest

CLASHING = ("shard", "slot", "bucket", "digest", "key", "node", "band", "h1", "site", "n", "row", "media", "c0", "_gone", "tokens", "topic_", "grade", "_id", "fitted")


@pytest.fixture(scope="session")
def awkward(spark):
    """Nulls in every column, empty, blank and very long texts, copies, repeated rows, clashing names."""
    long = " ".join(f"w{k % 977}" for k in range(60_000)) + " " + "x" * 50_000
    prose = "The quick brown fox jumps over the lazy dog while seven wizards watch from a tall hill.\nSee also the licence.\n"
    rows = [
        (1, prose, "en", "src1"),
        (2, prose.replace(" ", "\t"), "en", "src2"),
        (3, prose + "Tail.", None, "src3"),
        (4, None, "en", None),
        (5, "", "de", "src1"),
        (6, " \n\t\x0b\x0c\r ", "de", "src2"),
        (7, long, "fr", "src4"),
        (7, long, "fr", "src4"),
        (None, "An id is missing here, and ▁ stands for itself.", "en", "src5"),
        (None, None, None, None),
        (8, "é\u00a0ü 日本語 \U0001f600 <0x0A> <s> ▁▁ a  b", "es", "src1"),
        (9, "one two", "es", "src6"),
        (10, "one  two\n", "es", "src7"),
    ]
    extra = ", ".join(f"`{c}` string" for c in CLASHING)
    schema = f"doc_id long, text string, lang string, source string, n_chars long, {extra}"
    return spark.createDataFrame([(i, t, g, s, None if t is None else len(t), *["x"] * len(CLASHING)) for i, t, g, s in rows], schema)


@pytest.fixture(scope="session")
def nothing(awkward):
    return awkward.limit(0)
