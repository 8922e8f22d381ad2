"""BPE encoding and decoding through distinct-word tables (see ``wordtable``).

Cases: null and empty texts give no tokens (n_tokens 0, digests of the empty string); very long words are encoded
whole; strings of special tokens in a text are that token, as the tokenizers library has it; repeated rows give
repeated results; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import itertools
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .wordtable import default_vocabulary, table_for
from .words import slices


def encode(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, ids array<int>) of every whole text."""
    where = vocabulary or default_vocabulary()
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = table_for(where)
        for part in slices(batches, keep=where):
            ids, starts = table.encode_column(part.column("raw"))
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.ListArray.from_arrays(pa.array(starts, pa.int32()), pa.array(ids.astype("int32")))], ["doc_id", "ids"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("raw")).mapInArrow(run, f"doc_id {kind}, ids array<int>")


def decode(encoded: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """(doc_id, text) of (doc_id, ids): the id-to-piece join."""
    where = vocabulary or default_vocabulary()
    kind = encoded.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = table_for(where)
        for part in slices(batches, keep=where):
            texts = [" ".join([table.pieces[i] for i in ids or []]) for ids in part.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(texts, pa.string())], ["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, f"doc_id {kind}, text string")


def digest_round_trip(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: encoding and decoding in one pass over the texts."""
    where = vocabulary or default_vocabulary()
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = table_for(where)
        names = [str(i) for i in range(len(table.pieces))]
        for part in slices(batches, keep=where):
            n, a, b = [], [], []
            ids, starts = table.encode_column(part.column("raw"))
            for first, last in itertools.pairwise(starts.tolist()):
                listed = ids[first:last].tolist()
                n.append(len(listed))
                a.append(hashlib.sha256(" ".join(map(names.__getitem__, listed)).encode()).hexdigest())
                b.append(hashlib.sha256(" ".join(map(table.pieces.__getitem__, listed)).encode()).hexdigest())
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(n, pa.int64()), pa.array(a), pa.array(b)], ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])

    return docs.select("doc_id", F.col("text").cast("binary").alias("raw")).mapInArrow(run, f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string")
