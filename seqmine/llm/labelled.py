"""A bounded sample of labelled documents to fit classifiers on."""

from __future__ import annotations

import zlib

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from seqmine.llm.common import tidy

#: Most labelled rows that a classifier is fitted on; which ones is a hash of the id.
LABEL_ROWS = 20_000


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, keep: Column | None = None, limit: int = LABEL_ROWS) -> DataFrame:
    """(doc_id, text, y): at most ``limit`` labelled rows that fulfil ``keep``, taken by hashed id. The ids are
    a bounded broadcast, so no text is shuffled. Null labels and ids count as unlabelled."""
    ids = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull())
    if keep is not None:
        ids = ids.where(keep)
    ids = ids.select("doc_id", F.col(label).cast("int").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)
    return docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(ids), "doc_id")


def _least_window(batches):
    """(id, text, y, key): key is the least CRC of a three-word window, one pass over the words."""
    for batch in batches:
        keys = []
        for text in batch.column(1).to_pylist():
            words = text.lower().encode().split()
            keys.append(min(map(zlib.crc32, map(b" ".join, zip(words, words[1:], words[2:], strict=False))), default=zlib.crc32(b" ".join(words))))
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(keys, pa.int64())], ["doc_id", "text", "y", "key"])


def one_per_copy(sample: DataFrame) -> DataFrame:
    """Of rows of a bounded sample whose least hashed three-word window is the same (copies and most near copies), the
    one with the smallest id: repeated text is no independent evidence."""
    keyed = sample.select("doc_id", "text", "y").mapInArrow(tidy(_least_window), "doc_id long, text string, y int, key long")
    rank = F.row_number().over(Window.partitionBy("key").orderBy("doc_id"))
    return keyed.withColumn("rank", rank).where("rank = 1").drop("rank", "key")
