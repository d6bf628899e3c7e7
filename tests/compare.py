"""Order-free comparison of a Spark result with DuckDB's."""

import duckdb
import pandas as pd

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def connection(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


def canonical(df: pd.DataFrame, floats: list[str]) -> list[tuple]:
    """Rows as (texts, numbers), sorted by the exact columns first."""
    exact = [c for c in sorted(df.columns) if c not in floats]

    def text(v):
        return "" if pd.isna(v) else str(v.as_unit("us") if isinstance(v, pd.Timestamp) else v)

    rows = [(tuple(text(v) for v in a), tuple(float("nan") if pd.isna(v) else float(v) for v in b)) for a, b in zip(df[exact].astype(object).itertuples(index=False), df[floats].astype(object).itertuples(index=False))]
    return sorted(rows, key=lambda r: (r[0], [0.0 if v != v else round(v, 1) for v in r[1]], r[1]))


def same(got: pd.DataFrame, want: pd.DataFrame) -> None:
    assert sorted(got.columns) == sorted(want.columns)
    floats = [c for c in sorted(got.columns) if got[c].dtype.kind == "f" or want[c].dtype.kind == "f"]  # integers that hold nulls arrive as floats
    a, b = canonical(got, floats), canonical(want, floats)
    assert len(a) == len(b)
    close = lambda x, y: (x != x and y != y) or abs(x - y) <= 0.011 + 1e-9 * abs(y)  # noqa: E731  the last rounded digit may differ
    bad = [(x, y) for x, y in zip(a, b) if x[0] != y[0] or not all(close(u, v) for u, v in zip(x[1], y[1]))]
    assert bad[:3] == []
