"""Draw keys: a uniform number in [0, 1) for each row, the same in every run and retry.

A key is a hash of the seed and the row's identity, never of its place in a partition, so a
task that runs again decides as before. `u` is the number, `tie` orders equal numbers.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SEED = 42
_52 = float(1 << 52)


def _text(c: Column | str) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("string")


def digest(seed: int, ids: list[Column | str]) -> Column:
    """md5 of seed and identity joined by a bar; nulls are skipped, as in SQL's concat_ws."""
    return F.md5(F.concat_ws("|", F.lit(str(seed)), *map(_text, ids)).cast("binary"))


def portable(df: DataFrame, ids: list[Column | str], seed: int = SEED) -> DataFrame:
    """Keys of 13 hexadecimal digits of md5, which any SQL engine can compute too."""
    hexed = digest(seed, ids)
    whole = lambda at: F.conv(F.substring(hexed, at, 13), 16, 10).cast("long")
    return df.withColumns({"u": whole(1) / F.lit(_52), "tie": whole(14)})


def fast(df: DataFrame, ids: list[Column | str], seed: int = SEED) -> DataFrame:
    """Keys of 53 bits of a 64-bit hash: cheapest, stays in generated code."""
    cols = [F.col(c) if isinstance(c, str) else c for c in ids]
    u = F.shiftrightunsigned(F.xxhash64(F.lit(seed), *cols), 11) * F.lit(2.0**-53)
    return df.withColumns({"u": u, "tie": F.xxhash64(F.lit(seed + 1), *cols)})


def file_position(df: DataFrame, ids: list[Column | str] | None = None, seed: int = SEED) -> DataFrame:
    """Keys from the file and the row's number in it: for file tables without an identity."""
    place = [F.col("_metadata.file_path"), F.col("_metadata.row_index")]
    return fast(df, place, seed)


def random(df: DataFrame, ids: list[Column | str] | None = None, seed: int = SEED) -> DataFrame:
    """Spark's own generator. Depends on the layout of partitions: write before using it twice."""
    return df.withColumns({"u": F.rand(seed), "tie": F.monotonically_increasing_id()})


def drawn(df: DataFrame, ids: list[Column | str] | None = None, seed: int = SEED) -> DataFrame:
    """Keys that an earlier step drew into the columns `u` and `tie`."""
    return df


KEYERS = {"portable": portable, "fast": fast, "file": file_position, "random": random, "drawn": drawn}


def draw(df: DataFrame, ids: list[Column | str] | None, seed: int = SEED, keyer: str = "portable") -> DataFrame:
    taken = {"u", "tie"} & set(df.columns)
    if taken and keyer != "drawn":
        raise ValueError(f"columns {sorted(taken)} would hide the draw key; rename them")
    if keyer in ("portable", "fast") and not ids:
        raise ValueError("this keyer needs identity columns")
    return KEYERS[keyer](df, ids, seed)


class Sealed(NamedTuple):
    """A table whose columns are called `_0`, `_1`, ... beside `u` and `tie`, so that none can clash."""

    df: DataFrame
    names: list[str]

    def inner(self, by: list[str]) -> list[str]:
        return [f"_{self.names.index(b)}" for b in by]

    def back(self) -> list[Column]:
        """The columns under their own names."""
        return [F.col(f"_{i}").alias(name) for i, name in enumerate(self.names)]


def seal(df: DataFrame, ids: list[Column | str] | None, seed: int = SEED, keyer: str = "portable") -> Sealed:
    """Draw keys beside columns that are renamed: whatever they are called, no step's own columns hide them."""
    if keyer in ("portable", "fast") and not ids:
        raise ValueError("this keyer needs identity columns")
    copies = df.select("*", *[F.col(f"`{c}`").alias(f"__sealed_{i}") for i, c in enumerate(df.columns)])
    keyed = KEYERS[keyer](copies, ids, seed)
    return Sealed(keyed.select(*[F.col(f"__sealed_{i}").alias(f"_{i}") for i in range(len(df.columns))], "u", "tie"), df.columns)


def assert_unique_id(df: DataFrame, ids: list[str]) -> None:
    """Raise if rows share an identity: they would share a key and enter samples together."""
    twice = df.groupBy(*ids).agg(F.count("*").alias("rows")).filter("rows > 1").limit(1).collect()
    if twice:
        raise ValueError(f"identity {ids} is not unique, for example {twice[0].asDict()}")


def sql_key(ids: list[str], seed: int = SEED, at: int = 1) -> str:
    """DuckDB SQL of the integer key (at=1) or the tie-break (at=14) of `portable`."""
    return f"('0x' || substr(md5(concat_ws('|', '{seed}', {', '.join(ids)})), {at}, 13))::BIGINT"
