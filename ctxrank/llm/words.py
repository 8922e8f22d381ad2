"""Words of whole texts, one Arrow batch at a time: every occurrence is a number, every distinct word an entry of a table.

Arrow splits and numbers the words, so Python only sees the distinct words of a batch.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cached_property
from typing import Any

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BATCH_ROWS = 1024
BATCH_BYTES = 1 << 25  # of text in a part, unless one text alone is longer

#: What a Python worker keeps between tasks, by name; a task over texts that doesn't name an entry drops it.
KEPT: dict[str, Any] = {}


def give_back() -> None:
    """Return free memory to the system: a worker lives longer than its operator, beside other stages."""
    import ctypes

    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def slices(batches: Iterator[pa.RecordBatch], rows: int = BATCH_ROWS, column: str = "raw", keep: str | None = None) -> Iterator[pa.RecordBatch]:
    """Arrow batches cut into parts of at most ``rows`` rows and about BATCH_BYTES of ``column``, if there is one. Entries of
    KEPT other than ``keep`` go before the first batch, so tables of an earlier operator don't add to what this one takes."""
    for name in [k for k in KEPT if k != keep]:
        del KEPT[name]
    give_back()
    for batch in batches:
        pa.default_memory_pool().release_unused()
        if column not in batch.schema.names:
            yield from (batch.slice(at, rows) for at in range(0, batch.num_rows, rows))
            continue
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        at = 0
        while at < batch.num_rows:
            before = ends[at - 1] if at else 0
            to = min(at + rows, max(at + 1, int(np.searchsorted(ends, before + BATCH_BYTES, "right"))))
            yield batch.slice(at, to - at)
            at = to
    batch = None
    give_back()


class Words:
    """Words ``[^\\x20\\x09-\\x0D]+`` of a column of texts (binary UTF-8): ``codes`` of all occurrences, ``starts`` of the
    texts in it (one more than texts), and ``table``, the distinct words as bytes (``words``: as an Arrow array). Null texts
    have no words."""

    def __init__(self, column: pa.Array, lower: bool = False):
        texts = pc.fill_null(column, b"")
        texts = (texts if pa.types.is_large_binary(texts.type) else texts.cast(pa.binary())).view(pa.large_string() if pa.types.is_large_binary(texts.type) else pa.string())
        lists = pc.ascii_split_whitespace(pc.ascii_lower(texts) if lower else texts)
        coded = lists.flatten().dictionary_encode()
        codes = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64, copy=False)
        starts = np.concatenate([[0], np.cumsum(lists.value_lengths().to_numpy(zero_copy_only=False))]).astype(np.int64)
        self.words = coded.dictionary.cast(pa.large_binary() if pa.types.is_large_string(coded.dictionary.type) else pa.binary())
        # Blanks at either end of a text give empty words.
        empty = np.flatnonzero(pc.binary_length(self.words).to_numpy() == 0)
        if len(empty):
            real = codes != empty[0]
            starts = np.concatenate([[0], np.cumsum(real)])[starts]
            codes = codes[real]
        self.codes, self.starts = codes, starts

    @cached_property
    def table(self) -> list[bytes]:
        return self.words.to_pylist()

    def __len__(self) -> int:
        return len(self.starts) - 1

    @property
    def lengths(self) -> np.ndarray:
        return np.diff(self.starts)
