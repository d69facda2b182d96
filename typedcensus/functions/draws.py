"""Random choices keyed by md5: the same in every engine and under every partitioning."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Draws are below this.
RANGE = 1 << 32


def draw(*parts: Column | str | int) -> Column:
    """A BIGINT in [0, 2**32): the first eight hex digits of the md5 of the parts joined by '#'."""
    columns = [p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    return F.conv(F.substring(F.md5(F.concat_ws("#", *columns)), 1, 8), 16, 10).cast("bigint")


def draw_sql(*parts: str) -> str:
    """The same draw in DuckDB; parts are SQL expressions."""
    joined = "concat_ws('#', " + ", ".join(f"CAST({p} AS VARCHAR)" for p in parts) + ")"
    return f"CAST('0x' || substr(md5({joined}), 1, 8) AS BIGINT)"
