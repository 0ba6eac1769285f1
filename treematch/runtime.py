"""Session helpers: shipping this package to Python workers, shared-folder checkpoints, and runs of equal keys in Arrow batches."""

from __future__ import annotations

import tempfile
import zipfile
from collections.abc import Iterator
from pathlib import Path

import numpy as np
from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the workers by Spark's file server, once for each application, wherever the driver found it."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    root = Path(__file__).parent
    target = Path(tempfile.mkdtemp(prefix="treematch-")) / "treematch_package.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    sc.addPyFile(str(target))
    _SHIPPED.add(sc.applicationId)


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """The cluster names its shared folder in spark.checkpoint.dir; only a local session without one gets a folder of its own."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        shared = sc.getConf().get("spark.checkpoint.dir")
        if not shared and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="treematch-"))


def checkpoint(df: DataFrame) -> DataFrame:
    """Cut the lineage with files in the shared folder: they outlive any executor."""
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint()


def runs(batches: Iterator, keys: int) -> Iterator[tuple]:
    """Consecutive rows with equal first `keys` columns, each as a one-table tuple; a run may span batches."""
    import pyarrow as pa

    held = None
    for batch in batches:
        table = pa.Table.from_batches([batch])
        held = table if held is None else pa.concat_tables([held, table])
        if held.num_rows == 0:
            continue
        cols = [held.column(i).to_numpy() for i in range(keys)]
        change = [0, *(np.flatnonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0)) + 1).tolist()]
        for a, b in zip(change, change[1:], strict=False):
            yield (held.slice(a, b - a),)
        held = held.slice(change[-1])
    if held is not None and held.num_rows:
        yield (held,)
