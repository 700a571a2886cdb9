"""Columns that pass through Python unchanged."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import types as T


def travelling(df: DataFrame, name: str) -> tuple[Column, str, str]:
    """A column as it travels, its type on the way, and the type to cast it back to.

    Whole numbers go as text: pandas makes floats of them where nulls are among them, which loses digits.
    """
    kind = df.schema[name].dataType
    way = "string" if isinstance(kind, T.IntegralType) else kind.simpleString()
    return df[name].cast(way), way, kind.simpleString()
