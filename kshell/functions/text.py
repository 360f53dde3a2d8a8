"""Word functions that Spark and DuckDB evaluate alike."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def words(text: Column) -> Column:
    """Runs of ASCII letters, lower-cased."""
    return F.transform(F.regexp_extract_all(text, F.lit("[A-Za-z]+"), F.lit(0)), F.lower)


def md5_order(seed: str, *keys: Column) -> Column:
    """A deterministic order that any engine can repeat."""
    return F.md5(F.concat(F.lit(f"{seed}:"), F.concat_ws(":", *[k.cast("string") for k in keys])))
