"""Plan inspection."""

from __future__ import annotations

import contextlib
import io
import re

from pyspark.sql import DataFrame


def text(df: DataFrame, mode: str = "formatted") -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain(mode)
    return out.getvalue()


def assert_no(df: DataFrame, pattern: str) -> None:
    """Raise if the physical plan matches the pattern."""
    if found := re.search(pattern, text(df)):
        raise AssertionError(f"the plan has {found[0]!r}")


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[([^\]]+)\]", text(df))


def read_schema(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", text(df))


def count(df: DataFrame, operator: str) -> int:
    return len(re.findall(rf"^\(\d+\) {operator}\b", text(df), re.M))
