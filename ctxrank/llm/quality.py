"""Quality by importance resampling: hashed n-gram models of target and raw text, sampled by Gumbel top-k.

Both models are bags of hashed features: words, word pairs, and triples of word shapes (case, digits and
punctuation of a word, and whether it repeats the one before). The raw model counts all documents; the target
model counts labelled good documents, at most ``TARGET_DOCS`` of them by hash order. A document's log weight is the
sum of its features' log ratios. Documents are sampled without replacement by Gumbel top-k: the k largest values of
log weight plus Gumbel noise, the noise a hash of doc_id and seed. k is the number of documents whose log weight
reaches a cut that is calibrated on the labelled sample.

Cases: null and empty texts have weight 0 and are treated like any other; null labels are ignored, of several labels
of a document the best counts; without labels of both kinds everything is kept; repeated rows are scored alike.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise
from .words import Words, slices

BUCKETS = 1 << 15
TARGET_DOCS = 20_000  # labelled good documents that the target model counts at most
CONTRAST_DOCS = 20_000  # labelled poor documents used for the cut at most
TABLE_WORDS = 400_000
SEED = 7
M1, M2, M3, M4 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93))


#: letters of one case, and digits, look alike; other bytes of ASCII stay
LOOKS = bytes(65 if 65 <= c <= 90 else 97 if 97 <= c <= 122 or c >= 128 else 48 if 48 <= c <= 57 else c for c in range(256))
RUN = re.compile(rb"(.)\1+", re.DOTALL)


def shape_of(word: bytes) -> bytes:
    """Runs of letters of one case, digits and equal signs."""
    return RUN.sub(rb"\1", word.translate(LOOKS))


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * M4
    return x ^ (x >> np.uint64(29))


class Features:
    """Buckets of the features of a batch of texts; hashes of distinct words are kept in bounded tables."""

    def __init__(self):
        from xxhash import xxh3_64_intdigest

        self.hash = xxh3_64_intdigest
        self.shapes: dict[bytes, int] = {}

    def _shape(self, word: bytes) -> int:
        looks = word.translate(LOOKS)
        found = self.shapes.get(looks)
        if found is None:
            if len(self.shapes) >= TABLE_WORDS:
                self.shapes.clear()
            found = self.hash(RUN.sub(rb"\1", looks))
            if len(looks) <= 64:
                self.shapes[looks] = found
        return found

    def of(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(bucket, number of the text) of every feature of a binary column of texts."""
        found = Words(column)
        h = np.fromiter((self.hash(w.lower()) for w in found.table), np.uint64, len(found.table))[found.codes]
        s = np.fromiter(map(self._shape, found.table), np.uint64, len(found.table))[found.codes]
        text = np.repeat(np.arange(len(found)), found.lengths)
        two, three = text[1:] == text[:-1], text[2:] == text[:-2]
        same = np.zeros(len(h), dtype=np.uint64)
        same[1:] = two & (found.codes[1:] == found.codes[:-1])
        s = mix(s * M1 + same)
        parts = [mix(h * M1), mix(h[:-1] * M2 + h[1:] * M3)[two], mix(s[:-2] * M1 + s[1:-1] * M2 + s[2:] * M3 + np.uint64(1))[three]]
        return (np.concatenate(parts) % np.uint64(BUCKETS)).astype(np.int64), np.concatenate([text, text[1:][two], text[2:][three]])


def labelled_sample(labels: DataFrame) -> DataFrame:
    """(doc_id, quality): at most TARGET_DOCS good and CONTRAST_DOCS poor documents, by hash order."""
    one = labels.where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    return one.where("quality = 1").orderBy(*order).limit(TARGET_DOCS).unionByName(one.where("quality <> 1").orderBy(*order).limit(CONTRAST_DOCS))


def fit(docs: DataFrame, sample: DataFrame) -> np.ndarray:
    """Log ratio of target and raw probability per bucket."""
    marked = docs.select("doc_id", F.col("text").cast("binary").alias("raw")).join(F.broadcast(sample.where("quality = 1").select("doc_id", F.lit(1).alias("good"))), "doc_id", "left")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features, raw, target = Features(), np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
        for part in slices(batches):
            bucket, text = features.of(part.column("raw"))
            good = part.column("good").fill_null(0).to_numpy(zero_copy_only=False) > 0
            raw += np.bincount(bucket, minlength=BUCKETS)
            target += np.bincount(bucket[good[text]], minlength=BUCKETS)
        at = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(raw[at]), pa.array(target[at])], ["bucket", "raw", "target"])

    counts = materialise(marked.select("raw", "good").mapInArrow(count, "bucket long, raw long, target long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("target").alias("target")), "buckets").toPandas()
    raw, target = np.ones(BUCKETS), np.ones(BUCKETS)
    raw[counts.bucket] += counts.raw
    target[counts.bucket] += counts.target
    if not counts.target.sum():
        return np.zeros(BUCKETS)
    return np.log(target / target.sum()) - np.log(raw / raw.sum())


def weigh(docs: DataFrame, ratio: np.ndarray) -> DataFrame:
    """(doc_id, n_features, log_weight) of every whole text."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        features = Features()
        for part in slices(batches):
            bucket, text = features.of(part.column("raw"))
            n, weight = (np.bincount(text, w, minlength=part.num_rows) for w in (None, ratio[bucket]))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n.astype(np.int64)), pa.array(weight.astype(np.float64))], ["doc_id", "n_features", "log_weight"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("raw")).mapInArrow(run, f"doc_id {kind}, n_features long, log_weight double")


def calibrate(good: np.ndarray, poor: np.ndarray) -> float:
    """The cut below which documents count as poor: of the cuts that keep nearly all good ones, the least wrong."""
    if not len(good) or not len(poor):
        return -np.inf
    good, poor = np.sort(good), np.sort(poor)
    cuts = np.unique(np.concatenate([good, poor]))
    lost = np.searchsorted(good, cuts) / len(good)
    passed = 1 - np.searchsorted(poor, cuts) / len(poor)
    cost = 20 * lost + passed  # a lost clean document is worth twenty junk ones that pass
    best = int(np.argmin(cost))
    below = cuts[best - 1] if best else cuts[best] - 1
    return float((cuts[best] + below) / 2)


def kth_largest(keys: DataFrame, col: str, k: int) -> float | None:
    """The k-th largest value of a column by counting in ever finer bins; only bin counts reach the driver."""
    lo, hi = keys.agg(F.min(col), F.max(col)).first()
    bins = 4096
    while hi > lo:
        width = (hi - lo) / bins
        if width <= 0 or lo + width == lo:
            break
        inside = keys.where(F.col(col).between(lo, hi))
        if (n := inside.count()) <= 20_000:
            values = sorted((r[0] for r in inside.select(col).collect()), reverse=True)
            return values[k - 1] if k <= n else None
        counts = {r[0]: r[1] for r in inside.groupBy(F.least(F.floor((F.col(col) - lo) / width), F.lit(bins - 1)).alias("b")).count().collect()}
        for b in sorted(counts, reverse=True):
            if k <= counts[b]:
                lo, hi = lo + b * width, lo + (b + 1) * width if b < bins - 1 else hi
                break
            k -= counts[b]
    return lo


def classify(docs: DataFrame, labels: DataFrame, seed: int = SEED) -> DataFrame:
    """doc_id, n_features, log_weight, gumbel_key, kept for every document."""
    sample = materialise(labelled_sample(labels), "sample")
    scored = materialise(weigh(docs, fit(docs, sample)), "weights")
    known = scored.join(F.broadcast(sample), "doc_id").select("quality", "log_weight").toPandas()
    cut = calibrate(known[known.quality == 1].log_weight.to_numpy(), known[known.quality != 1].log_weight.to_numpy())
    uniform = (F.shiftrightunsigned(F.xxhash64("doc_id", F.lit(seed)), 11).cast("double") + 0.5) / float(1 << 53)
    keyed = scored.withColumn("gumbel_key", F.col("log_weight") - F.log(-F.log(uniform)))
    n, k = scored.agg(F.count(F.lit(1)), F.count_if(F.col("log_weight") >= cut)).first()
    if k >= n:
        return keyed.withColumn("kept", F.lit(True))
    if not k:
        return keyed.withColumn("kept", F.lit(False))
    return keyed.withColumn("kept", F.col("gumbel_key") >= kth_largest(keyed, "gumbel_key", k))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of ``docs`` that are sampled, with all their columns; rows without doc_id stay."""
    gone = classify(docs, labels).where(~F.col("kept")).select("doc_id").distinct()
    return docs.join(gone.hint("shuffle_hash"), "doc_id", "left_anti").select(*docs.columns)
