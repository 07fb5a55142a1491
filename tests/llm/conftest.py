import os

import duckdb
import pytest

LONG = " ".join(f"word{k % 977}x{k % 13}" for k in range(30_000))


@pytest.fixture(scope="session")
def awkward(spark):
    """Nulls, empty, white and long texts, repeated rows, ties, and extra columns with clashing names."""
    texts = [
        None, "", " \t\n ", "a", "one two three four", LONG, LONG, "Same line here today\nsame LINE here today  \nother words on this line", "same line here today\nfresh words in another document\n\n",
        "x" * 900, "x" * 900, "é" * 500, "1234567890 mail me@x.org now", "<|endoftext|> is text",
    ]
    rows = [(k, t, None if k % 3 == 0 else "en", None, None if t is None else len(t), 1, "row", [1], "k", 0) for k, t in enumerate(texts)]
    rows += [rows[4], rows[7], rows[0]]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_shingles int, row string, hits array<int>, sketch string, bucket int")


@pytest.fixture(scope="session")
def nothing(awkward):
    return awkward.where("doc_id < 0")


@pytest.fixture(scope="session")
def sql():
    """A function: the rows of a query over documents and other tables given as lists of dicts or a folder of Parquet files."""

    def run(text, **tables):
        con = duckdb.connect()
        for name, given in tables.items():
            if isinstance(given, str):
                con.sql(f"create view {name} as select * from read_parquet('{given}/{name}.parquet{'/*.parquet' if os.path.isdir(f'{given}/{name}.parquet') else ''}')")
            else:
                con.register(name, given)
        out = con.sql(text)
        return out.columns, out.fetchall()

    return run


def rows_of(df, columns):
    return sorted((tuple(r[c] for c in columns) for r in df.collect()), key=str)
