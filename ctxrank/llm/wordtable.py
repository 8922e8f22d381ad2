"""Distinct-word tables for the public word-BPE tokenizer.

The tokenizer drops white space and never lets a token cross it, so the ids of a text are the ids of its
blank-separated words in order. Arrow splits and numbers the words of a batch (``words``); each worker keeps a table of
the distinct words that it has met, so a word is encoded once, and the ids of a text are joined back by position with
array look-ups. Both tables are dropped and begun anew beyond their size, so memory is bounded whatever the vocabulary.

A word of printable ASCII and Latin-1 letters is its lower-cased pre-tokens (letters, a digit, other signs) in order, and
each distinct pre-token goes through the tokenizer's BPE model once. Other words go through the whole tokenizer.
"""

from __future__ import annotations

import os
import re
from array import array

import numpy as np
import pyarrow as pa

from .words import KEPT, Words, slices

TABLE_WORDS = 349_000  # words, and pre-tokens, in a worker's table at most; fits a dict of 1 << 19 places
TABLE_WORD_BYTES = 64  # longer words are encoded where they stand and not kept
#: Fixed values of the tokenizer's file, on the characters of ``PLAIN``: what splits a word, and how BPE sees bytes.
PLAIN = re.compile("[!-~À-ÖØ-öø-ÿ]+")
PRE_TOKEN = re.compile("'s|'t|'re|'ve|'m|'ll|'d|[a-zß-öø-ÿ]+|[0-9]|[^0-9a-zß-öø-ÿ]+")
SPLIT_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def default_vocabulary() -> str:
    """Where the vocabulary file is; a parameter of every operator that uses it."""
    set_by_hand = os.environ.get("CTXRANK_WORD_BPE")
    if set_by_hand:
        return set_by_hand
    from ctxrank import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def byte_letters() -> list[str]:
    """The letter that byte-level BPE uses for each byte: itself where it prints in Latin-1, else the next one from 256 on."""
    own = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = [b for b in range(256) if b not in own]
    return [chr(b) if b in own else chr(256 + rest.index(b)) for b in range(256)]


class WordTable:
    """word -> ids, filled as words are met; ``encode_column`` gives the ids of whole texts."""

    def __init__(self, vocabulary: str):
        import json

        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        with open(vocabulary, encoding="utf-8") as f:
            shape = json.load(f)
        if shape.get("decoder") or shape.get("post_processor"):
            raise ValueError("a vocabulary with a decoder or post-processor is not a word-BPE one")
        splits = json.dumps(shape.get("pre_tokenizer"))
        lowers = json.dumps(shape.get("normalizer"))
        #: whether words of PLAIN may go by their pre-tokens; another file's words all go through the whole tokenizer
        self.known_shape = json.dumps(SPLIT_PATTERN) in splits and "ByteLevel" in splits and "Lowercase" in lowers and "NFC" in lowers
        self.tokenizer = Tokenizer.from_file(vocabulary)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.marks = [t.content.encode() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.pieces = [self.tokenizer.id_to_token(i) or "" for i in range(self.tokenizer.get_vocab_size())]
        self.letters = byte_letters()
        self.parts: dict[str, bytes] = {}  # ids as 32-bit numbers
        self._begin()

    def _begin(self) -> None:
        self.codes: dict[bytes, int] = {}
        self.ids = np.empty(1 << 16, dtype=np.uint32)  # ids of all words, one after the other
        self.starts = np.zeros(1 << 15, dtype=np.int64)
        self.lengths = np.zeros(1 << 15, dtype=np.int64)
        self.used = 0

    def _part(self, part: str) -> bytes:
        """The ids of a pre-token."""
        if len(self.parts) >= TABLE_WORDS:
            self.parts.clear()
        seen = part if part.isascii() else "".join([self.letters[b] for b in part.encode()])
        found = array("I", [t.id for t in self.tokenizer.model.tokenize(seen)]).tobytes()
        if len(part) <= TABLE_WORD_BYTES:
            self.parts[part] = found
        return found

    def _encode(self, words: list[bytes]) -> tuple[np.ndarray, list[int]]:
        """(ids of all words, one after the other; number of ids per word)."""
        found: list[bytes | None] = []
        hard: list[str] = []
        get = self.parts.get
        for w in words:
            s = w.decode("utf-8", "replace")
            if not self.known_shape or not PLAIN.fullmatch(s) or (b"<|" in w and any(m in w for m in self.marks)):
                found.append(None)
                hard.append(s)
                continue
            pieces = PRE_TOKEN.findall(s.lower())
            if len(pieces) == 1:
                ids = get(pieces[0])
                found.append(self._part(pieces[0]) if ids is None else ids)
            else:
                each = [get(p) for p in pieces]
                found.append(b"".join([self._part(p) if one is None else one for p, one in zip(pieces, each, strict=True)]))
        if hard:
            rest = iter(self.tokenizer.encode_batch_fast(hard, add_special_tokens=False))
            found = [array("I", next(rest).ids).tobytes() if ids is None else ids for ids in found]
        return np.frombuffer(b"".join(found), np.uint32), [len(ids) // 4 for ids in found]

    def _learn(self, words: list[bytes]) -> None:
        ids, lengths = self._encode(words)
        first, n = len(self.codes), len(ids)
        while first + len(words) > len(self.starts):
            self.starts = np.concatenate([self.starts, np.zeros_like(self.starts)])
            self.lengths = np.concatenate([self.lengths, np.zeros_like(self.lengths)])
        while self.used + n > len(self.ids):
            self.ids = np.concatenate([self.ids, np.empty_like(self.ids)])
        self.ids[self.used : self.used + n] = ids
        self.lengths[first : first + len(words)] = lengths
        self.starts[first : first + len(words)] = self.used + np.cumsum(lengths) - lengths
        self.used += n
        self.codes.update(zip(words, range(first, first + len(words)), strict=True))

    def encode_batch(self, texts: list[bytes | None]) -> list[np.ndarray]:
        """The ids of each text."""
        ids, starts = self.encode_column(pa.array(texts, pa.binary()))
        return np.split(ids, starts[1:-1]) if texts else []

    def encode_column(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts of a binary column one after the other, starts of the texts in them, one more than texts)."""
        found = Words(column)
        get = self.codes.get
        fresh = [w for w in found.table if w not in self.codes and len(w) <= TABLE_WORD_BYTES]
        if len(self.codes) + len(fresh) > TABLE_WORDS and self.codes:
            self._begin()
            get, fresh = self.codes.get, [w for w in found.table if len(w) <= TABLE_WORD_BYTES]
        if fresh:
            self._learn(fresh)
        # Words of this batch that the table doesn't keep follow its ids.
        codes = [get(w, -1) for w in found.table]
        code = np.array(codes, dtype=np.int64)
        starts, lengths, ids = self.starts[code], self.lengths[code], self.ids
        loose = np.flatnonzero(code < 0)
        if len(loose):
            more, n = self._encode([found.table[i] for i in loose])
            starts[loose] = self.used + np.cumsum(n) - n
            lengths[loose] = n
            ids = np.concatenate([self.ids[: self.used], more])
        counts = lengths[found.codes]
        ends = np.cumsum(counts)
        at = np.arange(int(ends[-1]) if len(ends) else 0, dtype=np.int64)
        at += np.repeat(starts[found.codes] - (ends - counts), counts)
        return ids[at], np.concatenate([[0], ends])[found.starts]

    def decode(self, ids: np.ndarray) -> str:
        """The text of ids through the id-to-piece table; this vocabulary has no decoder, so pieces are joined by blanks."""
        return " ".join(map(self.pieces.__getitem__, ids.tolist()))


def table_for(vocabulary: str) -> WordTable:
    """One table per Python worker and vocabulary; a reused worker keeps its words until a task over texts doesn't name it."""
    if vocabulary not in KEPT:
        KEPT[vocabulary] = WordTable(vocabulary)
    return KEPT[vocabulary]
