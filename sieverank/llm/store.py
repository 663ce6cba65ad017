"""Shared storage for intermediate tables and files, as the whole package uses it."""

from pyspark.sql import DataFrame

from ..storage import drop_path, fresh_path, materialise, shared_root

__all__ = ["drop_path", "fresh_path", "materialise", "shared_root", "unused_names"]


def unused_names(df: DataFrame, *wanted: str) -> list[str]:
    """Names like those wanted that no column of ``df`` has, in any case of letters."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out
