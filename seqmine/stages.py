"""Intermediate frames: small ones become local relations, larger ones stage files in the shared folder."""

from __future__ import annotations

import tempfile
import uuid
import weakref
from collections.abc import Callable
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

#: Rows up to which a frame of candidates or patterns is held as a local relation (and may be broadcast).
LOCAL_ROWS = 20_000

_local_root: str | None = None


def stage_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a folder of our own only in local mode without one."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if spark.sparkContext.master.split("[")[0] == "local":
        global _local_root
        if _local_root is None:
            _local_root = "file://" + tempfile.mkdtemp(prefix="seqmine-stages-")
        return _local_root
    raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")


_written: list[str] = []
_kept: weakref.WeakKeyDictionary[DataFrame, dict[str, DataFrame]] = weakref.WeakKeyDictionary()


def write_stage(df: DataFrame, name: str) -> DataFrame:
    """Write and re-read ``df``: lineage ends at files that every executor can read."""
    path = f"{stage_root(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    _written.append(path)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def kept_stage(df: DataFrame, name: str, make: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """The stage of ``make(df)``, written when first asked for and kept as long as ``df`` and the stage files are."""
    found = _kept.setdefault(df, {})
    if name not in found:
        found[name] = write_stage(make(df), name)
    return found[name]


def drop_stages(spark: SparkSession) -> int:
    """Delete the stage files that this driver wrote, once the results that read them are written; their number."""
    n = len(_written)
    _kept.clear()
    while _written:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(_written.pop())
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    return n


@dataclass
class Settled:
    """A frame whose rows are known: ``rows`` is None where it was too large for the driver."""

    df: DataFrame
    n: int
    rows: list | None

    def hinted(self) -> DataFrame:
        """Broadcast a frame of checked size, leave a larger one to a shuffle join."""
        return F.broadcast(self.df) if self.rows is not None else self.df


def settle(df: DataFrame, name: str = "frame", at_most: int | None = None) -> Settled:
    """Run ``df`` once. Where ``at_most`` says that it fits, its rows come straight to the driver; else it becomes a
    stage file, and at most LOCAL_ROWS rows are read back from there."""
    spark = df.sparkSession
    if at_most is not None and at_most <= LOCAL_ROWS:
        return settled_rows(spark, df.collect(), df.schema)
    staged = write_stage(df, name)
    rows = staged.limit(LOCAL_ROWS + 1).collect()
    return settled_rows(spark, rows, df.schema) if len(rows) <= LOCAL_ROWS else Settled(staged, staged.count(), None)


def settled_rows(spark: SparkSession, rows: list, schema) -> Settled:
    """Rows that the driver holds, as a local relation (its size is known to the optimizer)."""
    kind = schema if isinstance(schema, T.StructType) else T.StructType.fromDDL(schema)
    make = Row(*kind.names)
    rows = [r if isinstance(r, Row) else make(*r) for r in rows]
    columns = [pa.array([r[k] for r in rows], to_arrow_type(f.dataType)) for k, f in enumerate(kind)]
    return Settled(spark.createDataFrame(pa.Table.from_arrays(columns, names=kind.names), kind), len(rows), rows)


def numbered(df: DataFrame, name: str, *order) -> DataFrame:
    """``df`` with a column ``name``: 1, 2, ... in the given order. Ranges are sorted by themselves and numbered from the
    rows before them, so no task holds all rows; a number a range reaches the driver."""
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    staged = write_stage(df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn(name, F.monotonically_increasing_id()), "numbered")
    part, low = F.shiftright(name, 33), F.col(name).bitwiseAND(F.lit((1 << 33) - 1))
    sizes = sorted(tuple(r) for r in staged.groupBy(part.alias("part")).count().collect())
    before = settled_rows(spark, [(p, sum(c for _, c in sizes[:k])) for k, (p, _) in enumerate(sizes)], "numbered_part long, numbered_before long")
    return staged.join(before.hinted(), part == F.col("numbered_part")).withColumn(name, (low + F.col("numbered_before") + 1).cast("int")).drop("numbered_part", "numbered_before")
