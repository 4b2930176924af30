"""Comparison of results between engines."""


def rows_of(df):
    """Sorted rows with columns by name, numbers rounded: what two engines have to agree on."""
    df = df.reindex(sorted(df.columns), axis=1)

    def plain(v):
        if v is None or v != v if not isinstance(v, (list, tuple)) and not hasattr(v, "__len__") else False:
            return None
        if hasattr(v, "tolist"):
            v = v.tolist()
        if isinstance(v, list):
            return str([plain(x) for x in v])
        return v if isinstance(v, (bool, str)) else round(float(v), 5) + 0.0

    return sorted(str(tuple(plain(v) for v in r)) for r in df.astype(object).where(df.notna(), None).itertuples(index=False))
