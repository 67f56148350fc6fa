"""Order-free comparison of a Spark result with a DuckDB result."""

import numpy as np
import pandas as pd


def plain(df: pd.DataFrame) -> pd.DataFrame:
    df = df[sorted(df.columns)].copy()
    for c in df:
        if df[c].dtype == object:
            df[c] = df[c].map(lambda v: str(list(v)) if isinstance(v, (list, np.ndarray)) else str(v))
        else:
            df[c] = df[c].astype(float)
    return df.sort_values(list(df.columns)).reset_index(drop=True)


def same(a: pd.DataFrame, b: pd.DataFrame) -> None:
    assert sorted(a.columns) == sorted(b.columns)
    assert len(a) == len(b)
    x, y = plain(a), plain(b)
    for c in x:
        assert ((x[c] == y[c]) | (x[c].isna() & y[c].isna())).all(), c
