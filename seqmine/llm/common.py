"""Shared helpers of the corpus operators: tables, stage files, caches, checked broadcasts, components."""

from __future__ import annotations

import contextlib
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Most rows and bytes (numbers and strings, before compression) of a key table that is broadcast; larger ones take a
#: shuffle join.
BROADCAST_ROWS, BROADCAST_BYTES = 500_000, 24_000_000


#: Rows of an Arrow batch where the session has Spark's default of 10,000: whole texts are long.
BATCH_ROWS = 1_000


def _small_batches(spark: SparkSession) -> None:
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(key) == "10000":
        spark.conf.set(key, str(BATCH_ROWS))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    _small_batches(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stage_root(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``, else (tests) one of our own."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
        global _local_root
        if _local_root is None:
            _local_root = "file://" + tempfile.mkdtemp(prefix="corpus-stages-")
        return _local_root
    raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")


_local_root: str | None = None


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and read it back: the lineage ends there,
    and a lost executor costs only the tasks that were running."""
    spark = df.sparkSession
    _small_batches(spark)
    path = f"{stage_root(spark)}/{name}-{uuid.uuid4().hex}"
    _stages.append(path)
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stage = path
    return out


_stages: list[str] = []


def _delete(spark: SparkSession, paths: list[str]) -> None:
    for p in paths:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def drop_stages(spark: SparkSession) -> int:
    """Delete the stage files that this driver wrote, once the results that read them are written; their number."""
    paths = _stages[:]
    _stages.clear()
    _delete(spark, paths)
    return len(paths)


def discard(stage: DataFrame) -> None:
    """Delete one stage file that nothing will read again."""
    _stages.remove(stage._stage)
    _delete(stage.sparkSession, [stage._stage])


class Scratch:
    """Stage files written in this context are deleted at its end, but for those given to ``keep``."""

    def __init__(self, spark: SparkSession):
        self.spark, self.kept = spark, set()

    def keep(self, stage: DataFrame) -> DataFrame:
        self.kept.add(stage._stage)
        return stage

    def __enter__(self):
        self.before = set(_stages)
        return self

    def __exit__(self, kind, *_):
        gone = [p for p in _stages if p not in self.before and p not in self.kept]
        for p in gone:
            _stages.remove(p)
        if kind is None:
            _delete(self.spark, gone)


def checked_broadcast(small: DataFrame, limit: int = BROADCAST_ROWS, most_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """Hint a broadcast if ``small`` (a stage file) has at most ``limit`` rows and ``most_bytes`` bytes, else leave a
    shuffle join. Arrays count eight bytes an element, strings their length."""
    of = {"array": lambda c: 8 * F.size(c), "string": F.octet_length, "binary": F.octet_length}
    sizes = [F.coalesce(of[f.dataType.typeName()](F.col(f.name)), F.lit(0)) for f in small.schema if f.dataType.typeName() in of]
    fixed = 16 + 8 * len(small.columns)
    rows, more = small.agg(F.count("*"), F.coalesce(F.sum(sum(sizes, F.lit(0)).cast("long")), F.lit(0))).first()
    return F.broadcast(small) if rows <= limit and rows * fixed + more <= most_bytes else small


def free_names(df: DataFrame, *wanted: str) -> list[str]:
    """The names, made longer where a column of ``df`` has one (in any letter case)."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in wanted:
        while name.lower() in taken:
            name += "_"
        out.append(name)
    return out


class Memo(dict):
    """``memo[key]`` computes missing values. Two generations of at most ``limit`` entries: when the young one is
    full it becomes the old one, and entries used again come back from there; keys longer than ``longest`` are not
    kept. So memory stays bounded and frequent keys stay."""

    def __init__(self, compute: Callable | None, limit: int = 400_000, longest: int = 64):
        super().__init__()
        self.compute, self.limit, self.longest, self.old = compute, limit, longest, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.compute(key)
        self.keep(key, value)
        return value

    def keep(self, key, value) -> None:
        if len(key) <= self.longest:
            if len(self) >= self.limit:
                self.old = dict(self)
                self.clear()
            self[key] = value


def tidy(run: Callable) -> Callable:
    """A batch function that gives memory back when its task ends: idle Python workers stay beside the JVM."""

    def wrapped(batches):
        yield from run(batches)
        import ctypes

        import pyarrow

        pyarrow.default_memory_pool().release_unused()
        with contextlib.suppress(OSError, AttributeError):  # not glibc
            ctypes.CDLL("libc.so.6").malloc_trim(0)

    return wrapped


def slices(batches, rows: int = 256):
    """Arrow batches in small parts, so that few rows at a time become Python objects."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def _star(edges: DataFrame, larger: bool) -> DataFrame:
    """One contraction step on edges (a > b). larger: every neighbour above a node moves to the node's least
    neighbour; else every neighbour below does. Minima are partial aggregates, joins can be split by AQE."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))) if larger else edges
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    joined = both.join(least, "a")
    if larger:
        out = joined.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = joined.select(F.when(F.col("b") == F.col("m"), F.col("a")).otherwise(F.col("b")).alias("a"), F.col("m").alias("b"))
    return out.where("a <> b").distinct()


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """Connected components of edges (a, b): rows (node, component), component the smallest node reachable.

    Alternates large-star and small-star contraction until nothing changes; each round is a stage file, so no
    links reach the driver (two numbers do) and no node's neighbours meet in one task."""
    cur = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()
    cur = materialize(cur, name)
    mark = None
    while True:
        now = cur.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0))).first()
        if now[0] == 0 or (now[0], now[1]) == mark:
            break
        mark = (now[0], now[1])
        before, cur = cur, materialize(_star(_star(cur, True), False), name)
        discard(before)
    return cur.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(cur.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
