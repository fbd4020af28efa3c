"""Hash-based numbers that any engine repeats, and row probabilities made of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def hash52(text: Column) -> Column:
    """The first 13 hexadecimal digits of md5 as a number below 2^52."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 13), 16, 10).cast("bigint")


def key_text(df: DataFrame, columns: list[str]) -> Column:
    """The key's columns as text, joined by a bar, so that different keys have different texts: bars and backslashes inside a
    text are escaped, a null is a backslash and N, and times are written as dates where they are midnight, else in full."""
    kinds = dict(df.dtypes)

    def one(c: str) -> Column:
        col = F.col(c)
        if kinds[c].startswith("timestamp"):
            text = F.when(F.date_trunc("day", col) == col, F.date_format(col, "yyyy-MM-dd")).otherwise(F.date_format(col, "yyyy-MM-dd HH:mm:ss.SSSSSS"))
        elif kinds[c] == "string":
            text = F.regexp_replace(col, r"([\\\\|])", r"\\\\$1")
        else:
            text = col.cast("string")
        return F.coalesce(text, F.lit("\\N"))

    return F.concat_ws("|", *map(one, columns))


def grid(seed: int, relation: str, key: Column) -> Column:
    """A probability n/64 with n from 1 to 64: sums and short products of these are exact in a double."""
    return (F.lit(1) + F.pmod(hash52(F.concat(F.lit(f"{seed}:{relation}:"), key)), F.lit(64))) / F.lit(64.0)


def uniform(seed: int, relation: str, key: Column) -> Column:
    return (hash52(F.concat(F.lit(f"{seed}:{relation}:"), key)) + 1) / F.lit(float(1 << 52))


def draw(seed: int, step: int, walk: Column, d: Column) -> Column:
    """A uniform number from 1 to d for a step of a walk; the same at every repeat of the task."""
    return F.lit(1) + F.pmod(hash52(F.concat_ws(":", F.lit(str(seed)), walk.cast("string"), F.lit(str(step)))), d)
