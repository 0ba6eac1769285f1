"""What several operators of this subpackage share: text hashes and skew-proof lookups."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.runtime import checkpoint, ensure_checkpoint_dir, ship

__all__ = ["aside", "checkpoint", "ensure_checkpoint_dir", "hash128", "load", "lookup", "parts", "ship", "unit"]

#: A key is heavy if it holds more than this share of the looked-up rows, so at most HEAVY keys can be.
HEAVY = 2000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def aside(df: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """`df` under neutral column names, and the new name of each old one: an operator's own columns then clash with none.

    `toDF(*df.columns)` on what is left of these columns gives the old names back.
    """
    names = {c: f"col_{i}" for i, c in enumerate(df.columns)}
    return df.toDF(*names.values()), names


def hash128(*cols: Column | str) -> list[Column]:
    """Two independent 64-bit hashes of the columns; together they make collisions negligible at 10^13 keys."""
    return [F.xxhash64(F.lit(seed), *cols) for seed in (101, 7919)]


def parts(sizes: np.ndarray, rows: int, total: int) -> Iterator[tuple[int, int]]:
    """(start, length) of consecutive stretches of at most `rows` rows, and of at most `total` in size unless a single row is larger."""
    ends = np.cumsum(sizes, dtype=np.int64)
    at = 0
    while at < len(ends):
        before = ends[at - 1] if at else 0
        to = max(at + 1, min(at + rows, int(np.searchsorted(ends, before + total, side="right"))))
        yield at, to - at
        at = to


def unit(h: Column) -> Column:
    """A 64-bit hash as a double in [0, 1)."""
    return F.shiftrightunsigned(h, 11) / F.lit(float(1 << 53))


def lookup(left: DataFrame, table: DataFrame, keys: list[str], weight: str, spread: Column, value: str) -> DataFrame:
    """Left join on `keys`, none of them null on a row that should match; `table` has one row a key and must be cheap to reread.

    `weight` counts the left rows of each key. Keys above 1/HEAVY of the total are broadcast: there can't be more than
    HEAVY of them. Their left rows then go to the shuffle under `spread` and a null key, so no partition gets a hot key.
    """
    total = table.agg(F.sum(weight)).first()[0] or 0
    heavy = table.filter(F.col(weight) * HEAVY > total).select(*keys, F.col(value).alias("__hv"), F.lit(True).alias("__hot"))
    light = table.filter(F.col(weight) * HEAVY <= total).select(*[F.col(k).alias(f"__r_{k}") for k in keys], F.col(value).alias("__lv"))
    hot = F.col("__hot").isNotNull()
    out = left.join(F.broadcast(heavy), keys, "left").withColumns(
        {f"__l_{k}": F.when(~hot, F.col(k)) if i == 0 else F.when(hot, spread.try_cast(table.schema[k].dataType.simpleString())).otherwise(F.col(k)) for i, k in enumerate(keys)}
    )
    on = [F.col(f"__l_{k}") == F.col(f"__r_{k}") for k in keys]
    out = out.join(light, on, "left").withColumn(value, F.coalesce("__hv", "__lv"))
    return out.drop("__hv", "__lv", "__hot", *[f"__{s}_{k}" for s in "lr" for k in keys])
