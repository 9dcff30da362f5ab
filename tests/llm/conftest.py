import duckdb
import pytest

SHAPE = "doc_id long, text string, lang string, source string, n_chars long, fp long, words string, score string, held_out int, key string, hit_id string, window string, component_id int"
EXTRA = (1, "w", "s", 2, "k", "h", "win", 3)


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and columns with clashing names."""
    long_text = " ".join(f"word{i % 977} and the of" for i in range(60_000))
    rows = [
        (1, None, "en", "a", 0), (2, "", "en", None, 0), (None, "no id at all", None, None, None), (3, " \t\n ", None, "a", 3), (4, "12 !?", "de", "a", 5), (5, long_text, "en", "a", len(long_text)),
        (6, "x" * 300_000, None, None, None), (7, "the same text of two rows", "en", "b", 24), (7, "the same text of two rows", "en", "b", 24), (8, "the same text of two rows", "fr", "b", 24), (9, "日本語 éa <s> ▁ \x00 mail a.b@c.de", None, None, 9),
    ]
    return spark.createDataFrame([r + EXTRA for r in rows], SHAPE)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], SHAPE)


@pytest.fixture(scope="session")
def oracle():
    def run(folder, sql):
        con = duckdb.connect()
        for t in ("documents", "benchmark", "embeddings", "conversations"):
            con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
        found = con.sql(sql)
        return found.columns, found.fetchall()

    return run


@pytest.fixture(scope="session")
def same(oracle):
    """Whether a DataFrame has the rows of the SQL."""

    def check(df, folder, sql):
        columns, rows = oracle(folder, sql)
        assert sorted(columns) == sorted(df.columns)
        at = [columns.index(c) for c in df.columns]
        assert sorted(repr(tuple(r)) for r in df.collect()) == sorted(repr(tuple(r[i] for i in at)) for r in rows)

    return check
