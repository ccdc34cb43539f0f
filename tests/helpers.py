"""What several test modules use."""

SF = "/root/testdata/sf0.001"


def rows(frame):
    """Rows of a pandas frame as sorted tuples of comparable texts, columns by name."""
    import pandas as pd

    def plain(v):
        if v is None or (not isinstance(v, (list, tuple)) and pd.isna(v)):
            return ""
        if isinstance(v, bool) or type(v).__name__ == "bool":
            return str(bool(v))
        return f"{float(v):.6f}" if isinstance(v, (int, float)) or hasattr(v, "dtype") else str(v)

    return sorted(tuple(plain(v) for v in r) for r in frame[sorted(frame.columns)].astype(object).itertuples(index=False))
