"""Rows in a form that does not depend on the engine."""

import pandas as pd


def normal(df):
    def cell(x):
        if hasattr(x, "__len__") and not isinstance(x, str):
            return repr([cell(y) for y in x])
        if pd.isna(x):
            return "null"
        if isinstance(x, float) or type(x).__name__.startswith("float"):
            x = round(float(x), 6) + 0.0
            return str(int(x)) if x.is_integer() else repr(x)
        return str(x)

    return sorted(tuple(cell(x) for x in row) for row in df[sorted(df.columns)].astype(object).values.tolist())
