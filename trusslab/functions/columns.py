"""Column functions of the sources of graphs."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def host(url: Column) -> Column:
    """Lower-case host of a URL; null where there is none."""
    return F.lower(F.nullif(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/:?#]+)", 1), F.lit("")))


def json_number(props: Column, key: str) -> Column:
    return F.get_json_object(props, f"$.{key}").cast("long")


def bucket(ts: Column, width: str) -> Column:
    """Start of the time bucket."""
    return F.window(ts, width)["start"]
