"""Language identification by interpolated Kneser-Ney character models, one per language.

Training reads at most ``SAMPLE_DOCS`` labelled documents per language, by hash order, and keeps every n-gram of them;
one in ``CALIBRATION`` of the documents is set aside for calibration. N-grams of up to five
characters run inside words (runs of letters), which are padded by a blank on either side. The models of all languages share sorted
arrays of n-gram hashes: for every n-gram that some language has, each language's fully interpolated log
probability, and for every context each language's back-off weight. A text's score under a language is the mean
cross-entropy of its characters; the lowest wins. Words are scored once per task and summed by position.

``accepted`` is the calibrated rejection: the winner's cross-entropy lies within what ``ACCEPT_SHARE`` of the documents
of its language show that were set aside. The prediction itself is always a learned language, or ``und`` without letters.

Cases: null and empty texts and texts without a letter give ``und`` with score 0; null languages take no part in
training; without training documents every text is ``und``; ties go to the language that sorts first.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise
from .words import Words, slices

ORDER = 5
SAMPLE_DOCS = 800  # labelled documents per language at most; so few that Spark ranks them in each partition first
CALIBRATION = 5  # one in so many of them is for calibration
ACCEPT_SHARE = 0.999
TABLE_WORDS = 400_000
LETTERS = regex.compile(r"\p{L}+")
PRIME = np.uint64(0x100000001B3)


def runs_of(word: str) -> list[str]:
    return [f" {r} " for r in LETTERS.findall(word.lower())]


def count_ngrams(texts) -> Counter:
    """Counts of all n-grams (orders 1 to ORDER) that end at a position after the first blank of a padded word."""
    words = Counter()
    for t in texts:
        words.update((t or "").split())
    runs: Counter = Counter()
    for w, c in words.items():
        for r in runs_of(w):
            runs[r] += c
    grams: Counter = Counter()
    for r, c in runs.items():
        for end in range(2, len(r) + 1):
            for n in range(1, min(ORDER, end) + 1):
                grams[r[end - n : end]] += c
    return grams


def hash_ngram(gram: str) -> int:
    h = len(gram)
    for ch in gram:
        h = ((h ^ ord(ch)) * 0x100000001B3 + 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF
    return h


class Model:
    """Sorted hash arrays for all languages; built on the driver from bounded counts, sent to tasks as it is."""

    def __init__(self, counts: dict[str, dict[str, int]]):
        self.languages = sorted(counts)
        probs = [self._interpolate(counts[lang]) for lang in self.languages]
        self.grams, self.contexts = [], []
        self.floor = np.array([p[2] for p in probs])
        for n in range(1, ORDER + 1):
            grams = sorted({g for p in probs for g in p[0] if len(g) == n})
            table = np.array([[self._full(p, g) for p in probs] for g in grams]).reshape(len(grams), len(probs))
            self.grams.append(self._sorted(grams, np.log2(table)))
            contexts = sorted({g for p in probs for g in p[1] if len(g) == n - 1}) if n > 1 else []
            back = np.array([[np.log2(p[1].get(g, 1.0)) for p in probs] for g in contexts]).reshape(len(contexts), len(probs))
            self.contexts.append(self._sorted(contexts, back))
        self.cutoffs = np.full(len(self.languages), np.inf)

    @staticmethod
    def _sorted(keys: list[str], values: np.ndarray):
        hashes = np.array([hash_ngram(k) for k in keys], dtype=np.uint64)
        order = np.argsort(hashes)
        return hashes[order], values[order].astype(np.float64)

    @staticmethod
    def _interpolate(counts: dict[str, int]):
        """(probability of each n-gram's last character, back-off weight of each context, floor)."""
        by_order = [{g: c for g, c in counts.items() if len(g) == n} for n in range(1, ORDER + 1)]
        # Below the highest order a gram counts once for each character seen before it; grams at a word's start have none.
        used = [dict() for _ in by_order]
        used[-1] = by_order[-1]
        for n in range(ORDER - 1):
            continued: Counter = Counter(g[1:] for g in by_order[n + 1])
            used[n] = {g: (c if g[0] == " " and n else continued.get(g, 0) or 1) for g, c in by_order[n].items()}
        prob: dict[str, float] = {}
        back: dict[str, float] = {}
        floor = 1.0 / (len(by_order[0]) + 1000)
        for n, table in enumerate(used):
            ones, twos = (sum(1 for c in table.values() if c == k) for k in (1, 2))
            discount = ones / (ones + 2 * twos) if ones else 0.5
            discount = min(max(discount, 0.1), 0.9)
            totals: Counter = Counter()
            kinds: Counter = Counter()
            for g, c in table.items():
                totals[g[:-1]] += c
                kinds[g[:-1]] += 1
            for ctx, total in totals.items():
                back[ctx] = discount * kinds[ctx] / total
            for g, c in table.items():
                lower = prob.get(g[1:], floor) if n else floor
                prob[g] = (c - discount) / totals[g[:-1]] + back[g[:-1]] * lower
        return prob, back, floor * back.get("", 1.0)

    @staticmethod
    def _full(p, gram: str) -> float:
        prob, back, floor = p
        weight = 1.0
        while gram:
            if gram in prob:
                return weight * prob[gram]
            weight *= back.get(gram[:-1], 1.0) if len(gram) > 1 else 1.0
            gram = gram[1:]
        return weight * floor

    def score_runs(self, runs: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(log2 probability per run and language, characters per run) of padded runs."""
        codes = np.array(list(map(ord, "".join(runs))), dtype=np.uint64)
        lengths = np.fromiter(map(len, runs), np.int64, len(runs))
        starts = np.cumsum(lengths) - lengths
        place = np.arange(len(codes)) - np.repeat(starts, lengths)  # within its run
        at = np.flatnonzero(place > 0)
        value = np.tile(np.log2(self.floor), (len(at), 1))
        mult, add = PRIME, np.uint64(0x9E3779B97F4A7C15)

        def hashes(n: int, ends: np.ndarray) -> np.ndarray:
            h = np.full(len(ends), n, dtype=np.uint64)
            for k in range(n - 1, -1, -1):
                h = (h ^ codes[ends - k]) * mult + add
            return h

        for n in range(1, ORDER + 1):
            rows = np.flatnonzero(place[at] >= n - 1)
            ends = at[rows]
            keys, table = self.contexts[n - 1]
            if n > 1 and len(keys):
                h = hashes(n - 1, ends - 1)
                i = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
                value[rows] += np.where((keys[i] == h)[:, None], table[i], 0.0)
            keys, table = self.grams[n - 1]
            if len(keys):
                h = hashes(n, ends)
                i = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
                hit = keys[i] == h
                value[rows[hit]] = table[i[hit]]
        totals = np.add.reduceat(value, np.cumsum(lengths - 1) - (lengths - 1), axis=0)
        return totals, lengths - 1


class Scorer:
    """Words of a task with their scores under every language."""

    def __init__(self, model: Model):
        self.model = model
        self._begin()

    def _begin(self) -> None:
        self.codes: dict[bytes, int] = {}
        self.values = np.zeros((1 << 14, len(self.model.languages) + 1))

    def _learn(self, words: list[bytes]) -> None:
        runs, owner = [], []
        for w in words:
            code = self.codes[w] = len(self.codes)
            for r in runs_of(w.decode("utf-8", "replace")):
                runs.append(r)
                owner.append(code)
        while len(self.codes) > len(self.values):
            self.values = np.concatenate([self.values, np.zeros_like(self.values)])
        self.values[len(self.codes) - len(words) : len(self.codes)] = 0
        if runs:
            totals, chars = self.model.score_runs(runs)
            np.add.at(self.values, np.array(owner), np.column_stack([totals, chars]))

    def score(self, column: pa.Array) -> np.ndarray:
        """Per text of a binary column: log2 probability under each language, and the number of characters."""
        found = Words(column)
        fresh = [w for w in found.table if w not in self.codes]
        if len(self.codes) + len(fresh) > TABLE_WORDS and self.codes:
            self._begin()
            fresh = found.table
        if fresh:
            self._learn(fresh)
        values = self.values[np.fromiter(map(self.codes.__getitem__, found.table), np.int64, len(found.table))]
        out = np.zeros((len(found), self.values.shape[1]))
        some = np.flatnonzero(found.lengths)
        if len(some):
            for k in range(out.shape[1]):
                out[some, k] = np.add.reduceat(values[found.codes, k], found.starts[some])
        return out


def decide(model: Model, scores: np.ndarray):
    """(index of the language or -1, confidence, cross-entropy) per text."""
    chars = scores[:, -1]
    entropy = -scores[:, :-1] / np.maximum(chars, 1)[:, None]
    best = np.argmin(entropy, axis=1)
    lowest = entropy[np.arange(len(best)), best]
    # Posterior over languages as if at most 40 characters had been seen, so that it doesn't saturate at once.
    odds = np.exp2(-(entropy - lowest[:, None]) * np.minimum(chars, 40)[:, None])
    sure = 1 / odds.sum(axis=1)
    best[chars == 0], sure[chars == 0] = -1, 0.0
    return best, sure, lowest


def training_sample(docs: DataFrame, held_out) -> DataFrame:
    """(lang, text, aside) of at most SAMPLE_DOCS documents per language by hash order; only ids are ranked."""
    ids = docs.where(~held_out & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang")
    w = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    ranked = ids.withColumn("__n", F.row_number().over(w)).where(F.col("__n") <= SAMPLE_DOCS)
    chosen = materialise(ranked.groupBy("doc_id").agg((F.min("__n") % CALIBRATION == 0).alias("aside")), "chosen")
    return docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang", "text").join(F.broadcast(chosen), "doc_id").select("lang", "text", "aside")


def fit(sample: DataFrame) -> Model | None:
    """The model of all languages; each language's n-grams are counted in a task of its own."""
    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        grams = count_ngrams(pdf.text)
        return pd.DataFrame({"lang": pdf.lang.iloc[0], "gram": list(grams.keys()), "n": list(grams.values())})

    rows = sample.select("lang", "text").groupBy("lang").applyInPandas(count, "lang string, gram string, n long").toPandas()
    counts = {lang: dict(zip(part.gram, part.n, strict=True)) for lang, part in rows.groupby("lang") if len(part)}
    return Model(counts) if counts else None


def predict(docs: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, lang_pred, score, cross_entropy, accepted."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    if model is None:
        return docs.select("doc_id", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(0.0).alias("cross_entropy"), F.lit(False).alias("accepted"))
    names = [*model.languages, "und"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        cutoffs = np.append(model.cutoffs, -np.inf)
        for part in slices(batches):
            best, sure, entropy = decide(model, scorer.score(part.column("raw")))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array([names[b] for b in best]), pa.array(sure), pa.array(entropy), pa.array(entropy <= cutoffs[best])], ["doc_id", "lang_pred", "score", "cross_entropy", "accepted"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("raw")).mapInArrow(run, f"doc_id {kind}, lang_pred string, score double, cross_entropy double, accepted boolean")


def identify(docs: DataFrame, held_out) -> DataFrame:
    """Fit on the documents that ``held_out`` (a Column) leaves and predict all."""
    sample = materialise(training_sample(docs, held_out).where("lang <> 'und'"), "training")
    model = fit(sample.where(~F.col("aside")))
    if model is not None:
        own = predict(sample.where("aside").select(F.col("lang").alias("doc_id"), "text"), model).where("doc_id = lang_pred")
        limits = {r[0]: r[1] for r in own.groupBy("lang_pred").agg(F.expr(f"percentile(cross_entropy, {ACCEPT_SHARE})")).collect()}
        model.cutoffs = np.array([limits.get(lang, np.inf) for lang in model.languages])
    flag = docs.select("doc_id", "text", held_out.alias("held_out"))
    return predict(flag.select(F.struct("doc_id", "held_out").alias("doc_id"), "text"), model).select("doc_id.doc_id", "doc_id.held_out", "lang_pred", "score", "cross_entropy", "accepted")
