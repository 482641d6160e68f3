"""Quality by importance resampling: hashed n-gram models of target and raw text, drawn by Gumbel top-k.

Target text is what the labels call good; raw text is the whole corpus. A document's importance weight is the
likelihood ratio of the two models over all its n-grams; the k documents with the largest log weight plus standard
Gumbel noise are the sample without replacement that the weights ask for. So the noise decides between documents whose
weights differ by a few units, and only k says how many stay: given, or as many as weigh no less than the least good
labelled row beyond the best cut between good and bad ones."""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from seqmine.llm.common import Memo, checked_broadcast, materialize, slices, table, tidy
from seqmine.llm.labelled import LABEL_ROWS, labelled_sample

#: Buckets of the hashed n-grams.
BUCKETS = 1 << 14
_TOKEN = re.compile(r"\w+|[^\w\s]")
_REPEAT = zlib.crc32(b"<repeat>")
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _code(token: str) -> int:
    """Hash of a token's spelling (high half) and of its shape: shapes are common enough for pairs of them to be
    modelled."""
    if token.isupper() and len(token) > 1:
        shape = "X"
    elif token.isdigit():
        shape = "9"
    elif not token[0].isalnum():
        shape = token
    else:
        shape = ("X" if token[0].isupper() else "x") + str(min(len(token), 12) // 3)
    return zlib.crc32(token.lower().encode()) << 32 | zlib.crc32(shape.encode())


class Features:
    """Hashed n-gram buckets of whole texts: tokens, token pairs, and pairs and triples of shapes; a token that
    repeats the one before it is marked, so that repetition is a feature of its own."""

    def __init__(self):
        self.codes = Memo(_code, 100_000)

    def buckets(self, text: str) -> np.ndarray:
        tokens = _TOKEN.findall(text)
        if not tokens:
            return np.zeros(0, np.int64)
        codes = np.fromiter(map(self.codes.__getitem__, tokens), np.uint64, len(tokens))
        word, shape = codes >> np.uint64(32), codes & np.uint64(0xFFFFFFFF)
        shape[1:][word[1:] == word[:-1]] = _REPEAT
        parts = [word * np.uint64(3), word[:-1] * np.uint64(5) + word[1:] * np.uint64(7919), shape[:-1] * np.uint64(11) + shape[1:] * np.uint64(104729), shape[:-2] * np.uint64(13) + shape[1:-1] * np.uint64(7907) + shape[2:] * np.uint64(15485863)]
        return ((np.concatenate(parts) * _MIX) >> np.uint64(64 - 14)).astype(np.int64)


def bucket_counts(docs: DataFrame) -> np.ndarray:
    """n-grams in each bucket over all rows: sums a task, then a partial aggregate; ``BUCKETS`` rows reach the driver."""

    def run(batches):
        made, total = Features(), np.zeros(BUCKETS, np.int64)
        for batch in slices(batches, 64):
            total += np.bincount(np.concatenate([made.buckets(text or "") for text in batch.column(0).to_pylist()]), minlength=BUCKETS)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(total[at], pa.int64())], ["bucket", "n"])

    out = np.zeros(BUCKETS)
    for r in docs.select("text").mapInArrow(tidy(run), "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        out[r["bucket"]] = r["n"]
    return out


@dataclass
class Importance:
    """Log ratio of the target's to the raw model's probability of each bucket, and the calibrated boundary."""

    ratio: np.ndarray
    boundary: float = 0.0

    def weigh(self, docs: DataFrame, more: tuple[str, ...] = ()) -> DataFrame:
        """(doc_id, log_weight, n_grams) and the columns ``more`` of every row; an empty text weighs 0."""
        ratio = self.ratio
        kinds = {f.name: f.dataType.simpleString() for f in docs.schema}

        def run(batches):
            made = Features()
            for batch in slices(batches, 1_000):
                weights, sizes = [], []
                for text in batch.column(0).to_pylist():
                    b = made.buckets(text or "")
                    weights.append(float(ratio[b].sum()))
                    sizes.append(len(b))
                yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(weights, pa.float64()), pa.array(sizes, pa.int64())], ["doc_id", *more, "log_weight", "n_grams"])

        return docs.select("text", "doc_id", *more).mapInArrow(tidy(run), ", ".join([f"doc_id {kinds['doc_id']}", *(f"{c} {kinds[c]}" for c in more), "log_weight double", "n_grams long"]))


def _log_model(counts: np.ndarray) -> np.ndarray:
    return np.log((counts + 1) / (counts.sum() + len(counts)))


def fit(docs: DataFrame, labels: DataFrame, limit: int = LABEL_ROWS) -> Importance:
    """Raw model over all documents; target model and boundary from at most ``limit`` labelled rows. The boundary
    is the least weight of a good row beyond the cut with the best balanced accuracy. Without labelled rows of both
    kinds, all is kept. Null texts count as empty, null labels as unlabelled; rows that repeat count as often."""
    sample = materialize(labelled_sample(docs, labels, "quality", None, limit), "quality-sample")
    model = Importance(_log_model(bucket_counts(sample.where("y = 1"))) - _log_model(bucket_counts(docs)), float("-inf"))
    rows = model.weigh(sample, ("y",)).select("log_weight", "y").collect()  # at most `limit` rows
    w, good = np.array([r[0] for r in rows]), np.array([r[1] == 1 for r in rows], bool)
    if good.any() and not good.all():
        order = np.argsort(w, kind="stable")
        w, good = w[order], good[order]
        lost = np.concatenate([[0], np.cumsum(good)]) / good.sum()  # good rows below a cut
        caught = np.concatenate([[0], np.cumsum(~good)]) / (~good).sum()
        gain = caught - lost
        # Cuts as good as the best up to a tenth of a per cent of the rejected class; the lowest of them keeps most.
        cut = int(np.flatnonzero(gain >= gain.max() - 0.001)[0])
        if 0 < cut < len(w):
            model.boundary = float(w[cut:][good[cut:]].min(initial=w[-1]))
    return model


def kth_largest(keys: DataFrame, column: str, k: int, bins: int = 1024) -> float:
    """The k-th largest value of a column by histograms: each pass counts ``bins`` ranges and enters the one
    that holds it; only counts reach the driver."""
    lo, hi = keys.agg(F.min(column), F.max(column)).first()
    while True:
        width = (hi - lo) / bins
        if lo + width / 2 <= lo:
            return lo
        at = F.least(F.floor((F.col(column) - lo) / width), F.lit(bins - 1))
        counts = {r["b"]: r["n"] for r in keys.where(F.col(column).between(lo, hi)).groupBy(at.alias("b")).agg(F.count("*").alias("n")).collect()}
        for b in range(bins - 1, -1, -1):
            n = counts.get(b, 0)
            if k <= n:
                break
            k -= n
        inside = keys.where(F.col(column).between(lo, hi) & (at == b))
        if n <= 4096:
            return sorted((r[0] for r in inside.select(column).collect()), reverse=True)[k - 1]
        lo, hi = inside.agg(F.min(column), F.max(column)).first()
        if lo == hi:
            return lo


def resample(weights: DataFrame, k: int | None = None, boundary: float = 0.0, seed: int = 11) -> DataFrame:
    """Gumbel top-k over (doc_id, log_weight, ...): adds gumbel_key and kept. Without ``k``, as many rows as
    weigh at least ``boundary``. The noise is a hash of doc_id and seed, so runs agree; equal keys at the border
    (repeated rows) stay together."""
    uniform = (F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
    keyed = materialize(weights.withColumn("gumbel_key", F.col("log_weight") - F.log(-F.log(uniform))), "quality-keys")
    total = keyed.count()
    k = keyed.where(F.col("log_weight") >= boundary).count() if k is None else min(k, total)
    if k == 0:
        return keyed.withColumn("kept", F.lit(False))
    border = float("-inf") if k == total else kth_largest(keyed, "gumbel_key", k)
    return keyed.withColumn("kept", F.col("gumbel_key") >= F.lit(border))


def judge(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, log_weight, n_grams, gumbel_key, kept for every row of ``docs``, null ids included. Empty and null texts
    weigh 0; rows that repeat an id and text have one key and stay or go together; an empty table gives no rows."""
    model = fit(docs, labels)
    return resample(model.weigh(docs), boundary=model.boundary)


def op4_quality_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def drop_rejected(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the resampling keeps, all columns kept. Rows that share a doc_id are one document
    and go together; rows without one stay."""
    gone = materialize(judge(docs, labels).where("not kept and doc_id is not null").select("doc_id").distinct(), "quality-gone")
    return docs.join(checked_broadcast(gone), "doc_id", "left_anti").select(*docs.columns)
