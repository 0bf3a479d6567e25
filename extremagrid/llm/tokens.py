"""Token ids of whole texts with a vocabulary file of the tokenizers library.

A vocabulary that splits at white space before any merge and drops it gives a text the
ids of its space-separated words in a row. Each worker keeps the ids of the first words
it meets, up to a bound; the library tokenizes every other word anew. With any other
vocabulary the library gets whole texts.
"""

from __future__ import annotations

import os
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Words longer than this (bytes) are never kept.
LONGEST_KEPT = 40
#: Bytes of text that are encoded at once.
SLICE = 4 << 20
#: A worker keeps the ids of so many words.
MOST_KEPT = 500_000
#: A run of letters that neither normalization nor merging across borders can change beyond
#: lower-casing, and the ASCII signs that may follow it: two pre-tokens.
LETTERS = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u00ff]+")
SIGNS = bytes(c for c in range(33, 127) if not chr(c).isalnum())

#: Texts that tell whether a vocabulary gives a text the ids of its words.
PROBES = ["ab cd", " ab", "ab ", "a  b", "a\tb\nc", "Ab, (cd) ef.", "x1 2y 33", "\u00e9t\u00e9 \u00fcber \u4e2d \u6587", "don't  stop", "\n\n ab\r\n"]

_encoders: dict[str, "WordEncoder"] = {}


def byte_letters() -> dict[int, str]:
    """The printable letter that byte-level vocabularies use for each byte."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(b) for b in shown} | {b: chr(256 + k) for k, b in enumerate(hidden)}


class WordEncoder(dict):
    """word -> ids as little-endian unsigned 16-bit (up to 65,536 ids) or 32-bit bytes."""

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer
        from tokenizers.models import BPE

        self.tokenizer = Tokenizer.from_file(path)
        self.dtype = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        self.code = {2: "H", 4: "I"}[self.dtype.itemsize]  # the machine's order, little-endian wherever Spark runs
        self.letters, self.signs = byte_letters(), {}
        # the short cut is for byte-level BPE over lower-cased words; others take the long way
        sure = self.tokenizer.encode("Abcde, fghij", add_special_tokens=False).ids
        lower = self.tokenizer.normalizer is not None and self.tokenizer.normalizer.normalize_str("\u00c0B") == "\u00e0b"
        self.model = self.tokenizer.model if isinstance(self.tokenizer.model, BPE) and lower else None
        if self.model is not None:
            parts = [t.id for w in ("abcde", ",", "fghij") for t in self.model.tokenize(w)]
            self.model = self.model if parts == sure else None
        self.tokenize = self.model.tokenize if self.model is not None else None
        ids = lambda t: self.tokenizer.encode(t, add_special_tokens=False).ids
        self.by_word = all(ids(t) == [i for w in t.split() for i in ids(w)] for t in PROBES)

    def __missing__(self, word: bytes) -> bytes:
        if self.tokenize is None or len(word) > LONGEST_KEPT:
            return self._whole(word)
        core = word.rstrip(SIGNS)
        low = core.lower()
        if low == word and low.isalpha():
            found = array(self.code, [t.id for t in self.tokenize(low.decode())]).tobytes()
        else:
            found = self._form(word, core, low)
        if len(self) < MOST_KEPT:
            self[word] = found
        return found

    def _whole(self, word: bytes) -> bytes:
        return array(self.code, self.tokenizer.encode(word.decode("utf-8", "replace"), add_special_tokens=False).ids).tobytes()

    def _form(self, word: bytes, core: bytes, low: bytes) -> bytes:
        """Capitals, and signs at the end, are taken off a run of letters, so that it is merged once for all its forms."""
        if not low.isalpha() and not LETTERS.fullmatch(text := core.decode("utf-8", "replace")):
            return self._whole(word)
        if len(core) < len(word):
            signs = word[len(core) :]
            if signs not in self.signs:
                self.signs[signs] = array(self.code, [t.id for t in self.tokenize(signs.decode())]).tobytes()
            return self[low] + self.signs[signs]
        if low.isalpha():
            return self[low]
        lower = text.lower()
        if lower != text:
            return self[lower.encode()]
        return array(self.code, [t.id for t in self.tokenize(lower.encode().decode("latin-1").translate(self.letters))]).tobytes()

    def encode(self, texts: pa.Array, end_id: int) -> list[np.ndarray]:
        """Ids of each text of a binary array (null: empty), with the end id last."""
        if not self.by_word:
            found = self.tokenizer.encode_batch([(t or b"").decode("utf-8", "replace") for t in texts.to_pylist()], add_special_tokens=False)
            return [np.array(f.ids + [end_id], self.dtype) for f in found]
        ids_of, end = self.__getitem__, array(self.code, [end_id]).tobytes()
        return [np.frombuffer(b"".join(map(ids_of, t.split())) + end if t else end, self.dtype) for t in texts.to_pylist()]  # ASCII white space: always a border for the pre-tokenizer


def encoder(path: str) -> WordEncoder:
    """The worker's encoder of this vocabulary."""
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def encoded(batches: Iterator[pa.RecordBatch], path: str, end_id: int, size: int = SLICE) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    """Slices of batches with a binary column `text`, of about `size` bytes, and the ids of each text, the end id last."""
    coder = encoder(path)
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy(zero_copy_only=False).astype(np.int64) + 1)
        at = 0
        while at < batch.num_rows:
            stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + size, "right")))
            part = batch.slice(at, stop - at)
            yield part, coder.encode(part.column("text"), end_id)
            at = stop


def default_vocabulary() -> str:
    """The public word vocabulary that the queries use; operators take any path."""
    from extremagrid import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
