import pytest

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega".split()


def prose(n, seed=0):
    out, x = [], seed * 7919 + 13
    for _ in range(n):
        x = (x * 1103515245 + 12345) % 2**31
        out.append(WORDS[x // 65536 % len(WORDS)] + str(x // 7 % 17))
    return " ".join(out)


@pytest.fixture(scope="session")
def edge(spark):
    """Nulls in every column, empty and blank texts, copies that differ in case, repeated rows, a long text, clashing names."""
    base = prose(120, 1)
    rows = [
        (1, base, "en", "a"), (2, base.upper(), "en", "a"), (3, base, None, None), (3, base, None, None), (4, None, "en", "a"), (5, "", "de", "b"), (6, " \n\t ", "de", "b"),
        (7, "one", "en", None), (8, "two words", None, "b"), (9, prose(6000, 3), "en", "a"), (None, prose(80, 4), "en", "c"), (None, None, None, None), (10, "12345 !!! 678", "fr", "c"),
        (11, base.replace("alpha", "alpine", 1), "en", "a"), (12, prose(150, 5) + " " + prose(60, 6), "de", "b"), (13, prose(60, 6) + " " + prose(150, 7), "de", "b"),
    ]
    schema = "doc_id bigint, text string, lang string, source string"
    df = spark.createDataFrame(rows, schema)
    for name in ("size", "shard", "slot", "row", "mark", "digest", "bucket", "kept", "doc", "key"):
        df = df.selectExpr("*", f"'x' AS `{name}`")
    return df


@pytest.fixture(scope="session")
def empty(edge):
    return edge.limit(0)
