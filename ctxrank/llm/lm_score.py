"""Language-model scores by a probabilistic suffix tree over words.

Symbols are all training words and the end of a text. States are contexts of up to ``DEPTH`` symbols. A context is a
candidate when it occurs ``MIN_COUNT`` times in training, and is retained when the divergence of its next-symbol
distribution from that of its longest proper suffix reaches ``DIVERGENCE``; suffixes of retained contexts stay.
Distributions are smoothed towards the suffix's distribution in proportion to the number of different next symbols, down
to the root, which is the add-one base model. A token is scored in the longest state that ends the text before it.
Contexts don't reach across texts.

Counts are exact over all training documents. Texts are dealt into blocks, split once and written by numbers of the block's
own words; these go to buckets by hash as lines, which count them. Words are numbered by falling count, so the count of a
number is a step function with few steps, and a word's number follows from its place in its bucket. Of every block its distinct pairs, and
later triples, go to buckets by hash as arrays with their counts in training; a bucket adds them up and answers each block
in the order in which it asked, so no key is a row of its own. All keys of a context lie in one bucket, which judges it,
but contexts of ``HOT`` occurrences are spread over buckets by next symbol and judged from sums over these. Blocks and
buckets have a bounded size, and both grow in number with the corpus. A context of two words is frequent only if its words
are a frequent pair, so only those triples are counted.

Cases: null and empty texts are their end token alone; a null doc_id is never held out; without training documents all
counts are 0; repeated rows are scored alike; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, materialise, materialise_by
from .words import Words, slices

MIN_COUNT = 8  # occurrences of a candidate context
DEPTH = 2
DIVERGENCE = 0.02  # nats
BLOCK_BYTES = 12_000_000  # characters per block of texts, about
WORD_BYTES = 24_000_000  # characters of all texts per bucket of words
BUCKET_KEYS = 1_000_000  # keys of all blocks per bucket, about
HOT = 1_000_000  # occurrences of a context whose next symbols are spread over buckets
END = 0


PLACES = np.random.default_rng(7).integers(1 << 62, size=4096).astype(np.uint64) * np.uint64(2) + np.uint64(1)


def word_hashes(words: pa.Array) -> np.ndarray:
    """A hash of each word, none of which is empty."""
    words = words.cast(pa.large_binary())
    ends = np.cumsum(pc.binary_length(words).to_numpy().astype(np.int64))
    if not len(ends):
        return np.zeros(0, np.uint64)
    starts = np.concatenate([[0], ends[:-1]])
    first = np.frombuffer(words.buffers()[1], np.int64)[words.offset]
    letters = np.frombuffer(words.buffers()[2], np.uint8)[first : first + ends[-1]]
    place = np.arange(len(letters)) - np.repeat(starts, ends - starts)
    h = np.add.reduceat((letters + np.uint64(1)) * PLACES[place & 4095], starts)
    return h ^ (h >> np.uint64(29))


def lines(words: pa.Array, starts: np.ndarray) -> list[bytes]:
    """Words as lines, one text from each of ``starts`` to the next."""
    table = words.to_pylist()
    return [b"\n".join(table[i:j]) for i, j in zip(starts, [*starts[1:], len(table)], strict=False)]


def of_lines(column) -> tuple[pa.Array, np.ndarray]:
    """(words of all rows one after the other, their number per row)."""
    texts = pa.array(column.to_pylist(), pa.large_binary()).view(pa.large_string())
    lists = pc.split_pattern(texts, "\n")
    return lists.flatten(), lists.value_lengths().to_numpy().astype(np.int64)


class Numbers:
    """Counts and base probabilities by word number: END, the words by falling count, and one number for unknown words."""

    def __init__(self, steps: list[tuple[int, int]], ends: int):
        c, n = (np.array([s[i] for s in steps], np.int64) for i in (0, 1))
        kinds = int(n.sum())
        self.first = np.concatenate([[END], 1 + np.cumsum(n) - n, [1 + kinds]])
        self.value = np.concatenate([[ends], c, [0]])
        self.unknown = 1 + kinds
        self.base = kinds + 2
        self.tokens = ends + int((c * n).sum())
        self.total = self.tokens + kinds + (ends > 0) + 1
        self.id_type = np.dtype("<u4" if self.base < 2**32 else "<u8")
        self.count_type = np.dtype("<u4" if self.tokens < 2**32 else "<u8")

    def count(self, x: np.ndarray) -> np.ndarray:
        return self.value[np.searchsorted(self.first, x, "right") - 1]

    def root(self, x: np.ndarray) -> np.ndarray:
        return (self.count(x) + 1) / self.total

    def codes(self, *columns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row of the first of equal keys, number of the key of every row)."""
        code, top = columns[0] + 1, self.base
        for column in columns[1:]:
            if top * (self.base + 1) >= 2**63:
                code = np.unique(code, return_inverse=True)[1]
                top = len(code)
            code, top = code * (self.base + 1) + column + 1, top * (self.base + 1) + self.base
        _, row, at = np.unique(code, return_index=True, return_inverse=True)
        return row, at


def arrays(table, *names: str) -> list[np.ndarray]:
    return [table.column(n).to_numpy().astype(np.int64, copy=False) for n in names]


def joined(column, kind: np.dtype) -> np.ndarray:
    """The numbers of several texts one after the other."""
    return np.frombuffer(b"".join(column.to_pylist()), kind).astype(np.int64)


def before(x: np.ndarray, steps: int) -> np.ndarray:
    """The symbol so many places back; every text is closed by END, so it's END before the first one too."""
    return np.concatenate([np.zeros(steps, np.int64), x])[: len(x)]


def ranked(high: np.ndarray, low: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(row of one of the equal pairs, in rising order of pairs; number of the pair of every row), for ``low`` of so many bits.

    Where a pair and its row fit in 64 bits, they are sorted as one number.
    """
    code, n = high.astype(np.uint64) << np.uint64(width) | low.astype(np.uint64), len(high)
    bits = n.bit_length()
    if not n or int(code.max()).bit_length() + bits > 64:
        return np.unique(code, return_index=True, return_inverse=True)[1:]
    code <<= np.uint64(bits)
    code |= np.arange(n, dtype=np.uint64)
    code.sort()
    row = (code & np.uint64((1 << bits) - 1)).astype(np.int64)
    code >>= np.uint64(bits)
    new = np.concatenate([[True], code[1:] != code[:-1]])
    at = np.empty(n, np.int64)
    at[row] = np.cumsum(new) - 1
    return row[new], at


def mixed(columns: list[np.ndarray]) -> np.ndarray:
    """A hash of each row."""
    h = np.zeros(len(columns[0]), np.uint64)
    for column in columns:
        h = (h ^ column.astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(29)
    return h


class Level:
    """Contexts of ``len(names) - 1`` symbols: keys (context, next symbol) of blocks, their buckets and what these answer.

    A request holds a block's distinct keys that belong to a bucket, their counts in the block's training texts, and the
    probabilities of the next symbols after the context's suffix (none where that is the root). Buckets from ``buckets``
    on hold keys of hot contexts. Requests with a negative bucket only name symbols of a block. An answer has the counts of
    the whole corpus and, per key, the number of different next symbols of its context, negative if it doesn't diverge.
    """

    REQUEST = "bucket long, block long, a binary, b binary, s binary, c binary, lower binary"
    ANSWER = f"{REQUEST}, kinds binary"

    def __init__(self, number: int, numbers: Numbers, buckets: int):
        self.number, self.numbers, self.buckets, self.hot, self.least = number, numbers, buckets, HOT, DIVERGENCE
        self.names = ["a", "b", "s"][2 - number :]
        self.context = self.names[:-1]

    def table(self, rows: list[dict], schema: str) -> pa.Table:
        kinds = {"long": pa.int64(), "binary": pa.binary()}
        return pa.Table.from_pylist(rows, pa.schema([(n, kinds[t]) for n, t in (f.split() for f in schema.split(", "))]))

    def deal(self, keys: list[np.ndarray], n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(order of keys by bucket, the buckets, where each begins), for contexts of ``n`` occurrences."""
        m = np.uint64(self.buckets)
        bucket = np.where(n >= self.hot, mixed(keys) % m + m, mixed(keys[:-1]) % m).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        found, starts = np.unique(bucket[order], return_index=True)
        return order, found, starts

    def heads(self, keys: list[np.ndarray]) -> np.ndarray:
        """Whether a sorted key is the first of its context."""
        new = np.zeros(len(keys[0]), bool)
        new[:1] = True
        for column in keys[:-1]:
            new[1:] |= column[1:] != column[:-1]
        return new

    def ask(self, block: int, keys: list[np.ndarray], n: np.ndarray, c: np.ndarray, lower: np.ndarray | None = None, dormant: np.ndarray | None = None) -> pa.Table:
        """A block's requests. Those of a bucket of its own name its hot contexts, and as ``s`` the ``dormant`` symbols: contexts
        that stay only if they are suffixes of retained ones."""
        order, buckets, starts = self.deal(keys, n)
        columns = dict(zip(self.names, (k[order].astype(self.numbers.id_type) for k in keys), strict=True)) | {"c": c[order].astype(self.numbers.count_type)}
        if lower is not None:
            columns["lower"] = lower[order].astype("<f4")
        ends = np.append(starts[1:], len(order))
        rows = [{"bucket": int(at), "block": block, **{k: v[i:j].tobytes() for k, v in columns.items()}} for at, i, j in zip(buckets, starts, ends, strict=True)]
        heads = self.heads(keys) & (n >= self.hot)
        if heads.any():
            rows.append({"bucket": -1 - block, "block": block, **{k: v[heads].astype(self.numbers.id_type).tobytes() for k, v in zip(self.context, keys, strict=False)}})
        if dormant is not None and len(dormant):
            rows.append({"bucket": -1 - block, "block": block, "s": dormant.astype(self.numbers.id_type).tobytes()})
        return self.table(rows, self.REQUEST)

    def gain(self, keys: list[np.ndarray], c: np.ndarray, lower: np.ndarray, totals=None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(number of each sorted key's context, next symbols of the contexts, their occurrences, their divergence or its
        part in these keys), with the numbers of ``totals`` (next symbols, occurrences), if given."""
        at = np.cumsum(self.heads(keys)) - 1
        kinds, n = np.bincount(at, c > 0), np.bincount(at, c)
        k, m = totals or (kinds, n)
        seen = np.flatnonzero(c)
        p, q = (c[seen] + k[at[seen]] * lower[seen]) / (k + m)[at[seen]], lower[seen]
        return at, kinds.astype(np.int64), n.astype(np.int64), np.bincount(at[seen], p * np.log(p / q), len(kinds))

    def keys_of(self, table) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
        """(keys, counts, probabilities after the suffix) of requests or of a hot bucket's sums."""
        keys = [joined(table.column(n), self.numbers.id_type) for n in self.names]
        lower = self.numbers.root(keys[-1]) if self.number == 1 else np.frombuffer(b"".join(table.column("lower").to_pylist()), "<f4").astype(np.float64)
        return keys, joined(table.column("c"), self.numbers.count_type), lower

    def answer(self, key, table):
        bucket = key[0].as_py()
        if bucket < 0:
            return table.append_column("kinds", pa.nulls(table.num_rows, pa.binary()))
        keys, c, lower = self.keys_of(table)
        row, at = self.numbers.codes(*keys)
        total = np.bincount(at, c).astype(np.int64)
        keys, lower = [k[row] for k in keys], lower[row]
        counts = total.astype(self.numbers.count_type)[at]
        rows, kinds = [], None
        if bucket >= self.buckets:
            own = {n: k.astype(self.numbers.id_type).tobytes() for n, k in zip(self.names, keys, strict=True)}
            rows.append({"bucket": bucket, **own, "c": total.astype(self.numbers.count_type).tobytes(), "lower": lower.astype("<f4").tobytes()})
        else:
            head, k, _, d = self.gain(keys, total, lower)
            kinds = np.where(d >= self.least, k, -k)[head][at].astype("<i4")
            if self.number > 1:
                kept = np.unique(keys[-2][d[head] >= self.least])
                rows.append({"bucket": bucket, "b": kept.astype(self.numbers.id_type).tobytes()})
        ends = np.cumsum(pc.binary_length(table.column("s")).to_numpy().astype(np.int64) // self.numbers.id_type.itemsize)
        for block, i, j in zip(table.column("block").to_pylist(), [0, *ends[:-1]], ends, strict=True):
            rows.append({"bucket": bucket, "block": block, "c": counts[i:j].tobytes(), "kinds": None if kinds is None else kinds[i:j].tobytes()})
        return self.table(rows, self.ANSWER)

    def answers(self, requests: DataFrame) -> DataFrame:
        return materialise(requests.groupBy("bucket").applyInArrow(lambda key, table: self.answer(key, table), self.ANSWER), "answers")

    def listed(self, rows: DataFrame, by: str, names: list[str]) -> DataFrame:
        """(by, names) of arrays of symbols, one row each."""
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in slices(batches, 16):
                sizes = pc.binary_length(batch.column(names[0])).to_numpy().astype(np.int64) // self.numbers.id_type.itemsize
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(batch.column(by).to_numpy(), sizes)), *(pa.array(joined(batch.column(n), self.numbers.id_type)) for n in names)], [by, *names])

        return rows.select(by, *names).mapInArrow(run, ", ".join(f"{n} long" for n in [by, *names]))

    def hot_contexts(self, answers: DataFrame) -> DataFrame:
        """(context, kinds) of hot contexts, negative if they don't diverge."""
        names = self.context
        sums = answers.where(F.col("block").isNull() & (F.col("bucket") >= self.buckets)).select("bucket", *self.names, "c", "lower")

        def rows_of(keys, columns, bucket=None):
            first = self.heads(keys)
            start = {} if bucket is None else {"bucket": np.full(int(first.sum()), bucket)}
            return pa.table(start | dict(zip(names, (k[first] for k in keys[:-1]), strict=True)) | columns)

        def count(key, table):
            keys, c, lower = self.keys_of(table)
            _, k, n, _ = self.gain(keys, c, lower)
            return rows_of(keys, {"kinds": k, "n": n}, key[0].as_py())

        def judge(key, table, totals):
            keys, c, lower = self.keys_of(table)
            order = np.lexsort([totals.column(n).to_numpy() for n in reversed(names)])
            k, n = (totals.column(x).to_numpy()[order] for x in ("kinds", "n"))
            return rows_of(keys, {"d": self.gain(keys, c, lower, (k, n))[3]})

        typed = ", ".join(f"{n} long" for n in names)
        parts = materialise(sums.groupBy("bucket").applyInArrow(count, f"bucket long, {typed}, kinds long, n long"), "heads")
        totals = parts.groupBy(*names).agg(F.sum("kinds").alias("kinds"), F.sum("n").alias("n"))
        gains = sums.groupBy("bucket").cogroup(parts.select("bucket", *names).join(totals, names).groupBy("bucket")).applyInArrow(judge, f"{typed}, d double")
        hot = materialise(gains.groupBy(*names).agg(F.sum("d").alias("d")).join(totals, names).select(*names, F.when(F.col("d") >= self.least, F.col("kinds")).otherwise(-F.col("kinds")).alias("kinds")), "hot")
        discard(parts)
        return hot

    def entries(self, answers: DataFrame, hot: DataFrame) -> DataFrame:
        """What blocks learn of this level: answers of buckets, and hot contexts (with a null bucket)."""
        null = F.lit(None)
        given = answers.where(F.col("block").isNotNull() & (F.col("bucket") >= 0)).select("block", F.lit(self.number).alias("level"), "bucket", null.cast("long").alias("a"), null.cast("long").alias("b"), null.cast("long").alias("n"), "c", "kinds")
        of_hot = self.listed(answers.where("bucket < 0 and s is null"), "block", self.context).join(hot, self.context)
        return given.union(of_hot.select("block", F.lit(self.number).alias("level"), null.cast("long"), F.col("a") if self.number > 1 else null.cast("long"), "b", F.col("kinds").alias("n"), null.cast("binary"), null.cast("binary")))

    def values(self, entries: pa.Table, keys: list[np.ndarray], n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(counts, next symbols of the context or their negative) of a block's keys."""
        mine = entries.filter(pc.equal(entries.column("level"), self.number))
        given = mine.filter(pc.is_valid(mine.column("bucket"))).sort_by("bucket")
        order = self.deal(keys, n)[0]
        c, kinds = np.zeros(len(order), np.int64), np.zeros(len(order), np.int64)
        c[order] = joined(given.column("c"), self.numbers.count_type)
        some = pc.drop_null(given.column("kinds"))
        cold = order[: len(order) - int((n >= self.hot).sum())]
        kinds[cold] = joined(some, np.dtype("<i4"))
        hot = mine.filter(pc.is_null(mine.column("bucket")))
        if hot.num_rows:
            there = np.flatnonzero(n >= self.hot)
            table = arrays(hot, *self.context)
            row, at = self.numbers.codes(*(np.concatenate([t, k[there]]) for t, k in zip(table, keys, strict=False)))
            value = np.zeros(len(row), np.int64)
            value[at[: hot.num_rows]] = arrays(hot, "n")[0]
            kinds[there] = value[at[hot.num_rows :]]
        return c, kinds


class Block:
    """A block of encoded texts: ``x``, all symbols as places in ``ids``, the block's numbers in rising order, with their
    counts ``n`` and base probabilities ``root``."""

    def __init__(self, table: pa.Table, numbers: Numbers):
        named = pc.is_valid(table.column("ids"))
        self.numbers, self.texts = numbers, table.filter(pc.invert(named))
        self.ids = joined(table.filter(named).column("ids"), numbers.id_type)
        self.n, self.root = numbers.count(self.ids), numbers.root(self.ids)
        self.width = len(self.ids).bit_length()
        self.x = joined(self.texts.column("codes"), np.dtype("<u4"))
        self.lengths = arrays(self.texts, "n_tokens")[0]
        a = before(self.x, 1)
        self.at1 = np.flatnonzero(self.n[a] >= MIN_COUNT)
        self.row1, self.key1 = ranked(a[self.at1], self.x[self.at1], self.width)
        first = self.at1[self.row1]
        self.pairs = [self.ids[a[first]], self.ids[self.x[first]]]
        self.pair_n = self.n[a[first]]

    def training(self) -> np.ndarray:
        return np.repeat(~self.texts.column("held_out").to_numpy(zero_copy_only=False), self.lengths)

    def after_one(self, level: Level, entries: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Per position: count of its pair, its probability after one symbol, whether that context diverges."""
        c, kinds = level.values(entries, self.pairs, self.pair_n)
        count, p, kept = np.zeros(len(self.x), np.int64), self.root[self.x], np.zeros(len(self.x), bool)
        k = np.abs(kinds)
        q = (c + k * self.numbers.root(self.pairs[1])) / (self.pair_n + k)
        count[self.at1], p[self.at1], kept[self.at1] = c[self.key1], q[self.key1], (kinds > 0)[self.key1]
        return count, p, kept

    def triples(self, count: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[np.ndarray], np.ndarray]:
        """(positions of keys, number of the key of each, distinct keys, a row of each), from the counts of pairs."""
        a = before(self.x, 1)
        at = np.flatnonzero((a != END) & (before(count, 1) >= MIN_COUNT))
        # A frequent pair has a frequent first word, so it has a number.
        key = np.zeros(len(self.x), np.int64)
        key[self.at1] = self.key1
        row, of = ranked(key[at - 1], self.x[at], self.width)
        first = at[row]
        return at, of, [self.ids[v[first]] for v in (before(self.x, 2), a, self.x)], row


def score(docs: DataFrame, held_out: Column) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, block-independent and in no order."""
    spark = docs.sparkSession
    ends = docs.where(~held_out).count()
    id_type = docs.schema["doc_id"].dataType.simpleString()
    size = docs.agg(F.coalesce(F.sum(F.length("text")), F.lit(0))).first()[0]
    blocks, word_buckets = (max(1, -(-size // n)) for n in (BLOCK_BYTES, WORD_BYTES))
    dealt = docs.select("doc_id", held_out.alias("held_out"), F.col("text").cast("binary").alias("raw"), F.pmod(F.xxhash64("doc_id", F.col("text")), F.lit(blocks)).alias("block"))

    def read(key, table):
        """The texts of a block by numbers of its own words, and its words with their counts in training, by bucket."""
        parts = [(part, Words(part.column("raw"), lower=True)) for part in slices(table.to_batches())]
        words = pa.concat_arrays([w.words.cast(pa.large_binary()) for _, w in parts]).dictionary_encode()
        spread, to = words.indices.to_numpy().astype(np.int64), np.cumsum([0] + [len(w.words) for _, w in parts])
        parts = [(part, w, spread[i : i + len(w.words)][w.codes]) for (part, w), i in zip(parts, to, strict=False)]
        seen, c = np.zeros(len(words.dictionary), bool), np.zeros(len(words.dictionary), np.int64)
        for part, w, x in parts:
            seen[x] = True
            c += np.bincount(x[np.repeat(~part.column("held_out").to_numpy(zero_copy_only=False), w.lengths)], minlength=len(c))
        kinds = np.flatnonzero(seen)
        bucket = (word_hashes(words.dictionary.take(pa.array(kinds))) % np.uint64(word_buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        kinds = kinds[order]
        found, starts = np.unique(bucket[order], return_index=True)
        number = np.zeros(len(c), np.int64)
        number[kinds] = 1 + np.arange(len(kinds))
        outs = []
        for part, w, x in parts:
            lengths = w.lengths + 1
            x = np.insert(number[x], w.starts[1:], END).astype("<u4")
            codes = [i.tobytes() for i in np.split(x, np.cumsum(lengths)[:-1])]
            outs.append(pa.table({"doc_id": part.column("doc_id"), "held_out": part.column("held_out"), "n_tokens": lengths, "codes": pa.array(codes, pa.binary())}))
        counts = [i.astype("<u8").tobytes() for i in np.split(c[kinds], starts[1:])] if len(found) else []
        outs.append(pa.table({"bucket": found, "words": pa.array(lines(words.dictionary.take(pa.array(kinds)), starts), pa.binary()), "c": pa.array(counts, pa.binary())}))
        out = pa.concat_tables(outs, promote_options="default")
        return out.append_column("block", pa.array(np.full(len(out), key[0].as_py()))).select(["doc_id", "held_out", "block", "n_tokens", "codes", "bucket", "words", "c"])

    def count(key, table):
        """A bucket's words by falling count: their places in that order for each block, and how many have each count."""
        words, sizes = of_lines(table.column("words"))
        coded = words.dictionary_encode()
        at = coded.indices.to_numpy().astype(np.int64)
        total = np.bincount(at, joined(table.column("c"), np.dtype("<u8")), len(coded.dictionary)).astype(np.int64)
        known = np.flatnonzero(total)
        order = known[pc.sort_indices(pa.table({"c": total[known], "word": coded.dictionary.take(pa.array(known))}), [("c", "descending"), ("word", "ascending")]).to_numpy().astype(np.int64)]
        place = np.full(len(total), -1)
        place[order] = np.arange(len(order))
        places = np.split(place[at].astype("<i8"), np.cumsum(sizes)[:-1])
        value, n = np.unique(total[known], return_counts=True)
        rows = [{"bucket": key[0].as_py(), "block": b, "places": p.tobytes()} for b, p in zip(table.column("block").to_pylist(), places, strict=True)]
        rows.append({"bucket": key[0].as_py(), "c": value.astype("<i8").tobytes(), "n": n.astype("<i8").tobytes()})
        return pa.Table.from_pylist(rows, pa.schema([("bucket", pa.int64()), ("block", pa.int64()), ("places", pa.binary()), ("c", pa.binary()), ("n", pa.binary())]))

    def sizes_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                c, n = (np.frombuffer(row[k], "<i8") for k in ("c", "n"))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(c), row["bucket"])), pa.array(c), pa.array(n)], ["bucket", "c", "n"])

    local = materialise_by(dealt.groupBy("block").applyInArrow(read, f"doc_id {id_type}, held_out boolean, block long, n_tokens long, codes binary, bucket long, words binary, c binary"), "local", "block")
    counted = materialise(local.where(F.col("words").isNotNull()).select("bucket", "block", "words", "c").groupBy("bucket").applyInArrow(count, "bucket long, block long, places binary, c binary, n binary"), "counted")
    kinds_of = materialise(counted.where(F.col("block").isNull()).select("bucket", "c", "n").mapInArrow(sizes_of, "bucket long, c long, n long"), "kinds")
    numbers = Numbers([tuple(r) for r in kinds_of.groupBy("c").agg(F.sum("n")).orderBy(F.desc("c")).collect()], ends)
    earlier = Window.partitionBy("c").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = kinds_of.withColumn("before", F.coalesce(F.sum("n").over(earlier), F.lit(0)))

    def number(key, table, offsets):
        """The numbers of a bucket's words for each block."""
        c, n, before = (v[::-1] for v in arrays(offsets.sort_by("c"), "c", "n", "before"))
        start = numbers.first[1 + np.searchsorted(-numbers.value[1:-1], -c)] + before
        ids = np.append(np.arange(n.sum()) + np.repeat(start - np.cumsum(n) + n, n), numbers.unknown).astype(numbers.id_type)
        found = [ids[np.frombuffer(p, "<i8")].tobytes() for p in table.column("places").to_pylist()]
        return pa.table({"bucket": table.column("bucket"), "block": table.column("block"), "ids": pa.array(found, pa.binary())})

    facts = ["doc_id", "held_out", "block", "n_tokens", "n_known", "base_score", "codes", "ids"]
    fact_schema = f"doc_id {id_type}, held_out boolean, block long, n_tokens long, n_known long, base_score double, codes binary, ids binary"

    def encode(key, texts, entries):
        ids, place = np.unique(np.concatenate([[END], joined(entries.sort_by("bucket").column("ids"), numbers.id_type)]), return_inverse=True)
        c = numbers.count(ids)
        base = np.log10((c + 1) / numbers.total)
        outs = [pa.table({"ids": pa.array([ids.astype(numbers.id_type).tobytes()], pa.binary())})]
        for batch in slices(texts.to_batches(), column="codes"):
            x, lengths = place[joined(batch.column("codes"), np.dtype("<u4"))], arrays(batch, "n_tokens")[0]
            at = np.cumsum(lengths) - lengths
            codes = [p.tobytes() for p in np.split(x.astype("<u4"), at[1:])]
            outs.append(pa.table({"doc_id": batch.column("doc_id"), "held_out": batch.column("held_out"), "n_tokens": lengths, "n_known": np.add.reduceat((c > 0).astype(np.int64)[x], at), "base_score": np.add.reduceat(base[x], at), "codes": pa.array(codes, pa.binary())}))
        out = pa.concat_tables(outs, promote_options="default")
        return out.append_column("block", pa.array(np.full(len(out), key[0].as_py()))).select(facts)

    named = counted.where(F.col("block").isNotNull()).select("bucket", "block", "places").groupBy("bucket").cogroup(offsets.groupBy("bucket")).applyInArrow(number, "bucket long, block long, ids binary")
    encoded = materialise_by(local.where(F.col("codes").isNotNull()).select("doc_id", "held_out", "block", "n_tokens", "codes").groupBy("block").cogroup(named.groupBy("block")).applyInArrow(encode, fact_schema), "encoded", "block")
    for table in (local, counted, kinds_of):
        discard(table)

    buckets = max(1, -(-(encoded.agg(F.sum("n_tokens")).first()[0] or 0) // BUCKET_KEYS))
    one, two = (Level(number, numbers, buckets) for number in (1, 2))
    asked = encoded.select("block", "held_out", "n_tokens", "codes", "ids")

    def ask_pairs(key, texts):
        b = Block(texts, numbers)
        return one.ask(key[0].as_py(), b.pairs, b.pair_n, np.bincount(b.key1, b.training()[b.at1], len(b.row1)))

    def ask_triples(key, texts, entries):
        if not texts.num_rows:
            return two.table([], two.REQUEST)
        b = Block(texts, numbers)
        c1, p1, kept1 = b.after_one(one, entries)
        at, of, keys, row = b.triples(c1)
        first = at[row]
        return two.ask(key[0].as_py(), keys, c1[first - 1], np.bincount(of, b.training()[at], len(row)), p1[first], b.ids[np.unique(before(b.x, 1)[b.at1[~kept1[b.at1]]])])

    def apply(key, texts, entries):
        if not texts.num_rows:
            return pa.schema([("doc_id", texts.schema.field("doc_id").type), ("held_out", pa.bool_()), *((n, pa.int64()) for n in ("n_tokens", "n_known", "train_tokens")), ("base_score", pa.float64()), ("score", pa.float64())]).empty_table()
        b = Block(texts, numbers)
        c1, p1, kept1 = b.after_one(one, entries)
        suffixes = entries.filter(pc.equal(entries.column("level"), 0)).column("b").to_numpy()
        kept1[b.at1] |= np.isin(b.ids, suffixes)[before(b.x, 1)[b.at1]]
        p = np.where(kept1, p1, b.root[b.x])
        at, of, keys, row = b.triples(c1)
        n = before(c1, 1)[at]
        c, kinds = (v[of] for v in two.values(entries, keys, n[row]))
        # A context that isn't retained leaves the suffix's probability.
        p[at] = np.where(kinds > 0, (c + kinds * p1[at]) / (n + np.maximum(kinds, 0)), p[at])
        lengths, texts = b.lengths, b.texts
        total = np.add.reduceat(np.log10(p), np.cumsum(lengths) - lengths)
        return pa.table({"doc_id": texts.column("doc_id"), "held_out": texts.column("held_out"), "n_tokens": lengths, "n_known": texts.column("n_known"), "train_tokens": np.full(len(lengths), numbers.tokens), "base_score": texts.column("base_score"), "score": total})

    pairs_answered = one.answers(asked.groupBy("block").applyInArrow(ask_pairs, Level.REQUEST))
    hot1 = one.hot_contexts(pairs_answered)
    learnt = one.entries(pairs_answered, hot1)
    triples_answered = two.answers(asked.groupBy("block").cogroup(learnt.groupBy("block")).applyInArrow(ask_triples, Level.REQUEST))
    hot2 = two.hot_contexts(triples_answered)
    # Suffixes of retained contexts of two symbols.
    kept = two.listed(triples_answered.where(F.col("block").isNull() & (F.col("bucket") < buckets)), "bucket", ["b"]).select("b").union(hot2.where("kinds > 0").select("b")).distinct()
    null = F.lit(None)
    suffixes = two.listed(triples_answered.where("bucket < 0 and s is not null"), "block", ["s"]).withColumnRenamed("s", "b").join(kept, "b").select("block", F.lit(0), null.cast("long"), null.cast("long"), "b", null.cast("long"), null.cast("binary"), null.cast("binary"))
    learnt = learnt.union(two.entries(triples_answered, hot2)).union(suffixes)
    schema = f"doc_id {id_type}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return encoded.groupBy("block").cogroup(learnt.groupBy("block")).applyInArrow(apply, schema)
