"""What the physical plan of a DataFrame says."""

from __future__ import annotations

import contextlib
import io
import re

from pyspark.sql import DataFrame


def plan_text(df: DataFrame) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def pushed_filters(df: DataFrame) -> list[str]:
    """Filters that reached the scans."""
    return re.findall(r"PushedFilters: \[(.*?)\]", plan_text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<(.*?)>", plan_text(df))
