"""Token ids of whole texts by the tokenizers library, with each distinct word encoded once a worker.

A tokenizer that drops white space and never joins characters across it encodes a text to the concatenation of its
words' ids. For such a tokenizer Arrow splits a batch into words and numbers the distinct ones; only these are looked up
in a bounded table, words not in it are encoded many at a time, joined by a digit that stands between them as a
pre-token of its own, and the ids of all words are gathered at once. Other tokenizers encode whole texts.
"""

from __future__ import annotations

import json
import os
import unicodedata
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from closurelake.llm.common import LOWER, SPACES, buffers, slices

#: words that a worker keeps, and bytes of text that it takes at once; ``LARGE`` where a stage has the worker for itself
TABLE_WORDS, SLICE_BYTES = 400_000, 4 << 20
LARGE = {"words": 1_000_000, "limit": 8 << 20}
_JOINED = 256
_MARK = "0"
_LOWER = np.frombuffer(LOWER, np.uint8)
_STOP, _WORD, _SPACE = (np.isin(np.arange(256), list(x)) for x in (b".,", b"abcdefghijklmnopqrstuvwxyz0123456789", SPACES))
_ENCODERS: dict[tuple[str, int, int], WordEncoder] = {}


class WordEncoder:
    def __init__(self, path: str, words: int = TABLE_WORDS, limit: int = SLICE_BYTES):
        self.most, self.limit = words, limit
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, models, pre_tokenizers

        self.full = Tokenizer.from_file(path)
        self.full.no_truncation()
        self.full.no_padding()
        said = json.loads(self.full.to_str())
        split = (said["pre_tokenizer"] or {}).get("pretokenizers", [{}])[0]
        self.dtype = np.dtype("<u2") if self.full.get_vocab_size() <= 1 << 16 else np.dtype("<u4")
        self.by_word = split.get("type") == "Split" and split.get("behavior") == "Removed" and split.get("invert") is True and split["pattern"].get("Regex", "").endswith(r"[^\s\p{L}\p{N}]+") and "Lowercase" in str(said["normalizer"])
        if not self.by_word:
            return
        m = said["model"]
        self.full.model = models.BPE(vocab=m["vocab"], merges=[tuple(x) if isinstance(x, list) else tuple(x.split(" ")) for x in m["merges"]], cache_capacity=0, end_of_word_suffix=m["end_of_word_suffix"])  # words come once
        self.ascii, self.letters = Tokenizer(self.full.model), Tokenizer(self.full.model)
        self.ascii.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        self.letters.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        (self.mark,) = self.full.encode(_MARK, add_special_tokens=False).ids
        self._clear()

    def _clear(self) -> None:
        """Word to row; a row has its ids at flat[start : start + length]. Row 0 is the empty word."""
        self.rows: dict[str, int] = {"": 0}
        self.start, self.length = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64)
        self.flat, self.used = np.zeros(1 << 18, self.dtype), 0

    def _put(self, words: list[str], lengths: np.ndarray, ids: np.ndarray) -> None:
        first, n = len(self.rows), len(words)
        while first + n > len(self.start):
            self.start, self.length = np.resize(self.start, 2 * len(self.start)), np.resize(self.length, 2 * len(self.length))
        while self.used + len(ids) > len(self.flat):
            self.flat = np.resize(self.flat, 2 * len(self.flat))
        self.start[first : first + n] = self.used + np.cumsum(lengths) - lengths
        self.length[first : first + n] = lengths
        self.flat[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        self.rows.update(zip(words, range(first, first + n), strict=True))

    def _joined(self, tokenizer, words: list[str], texts: list[str]) -> None:
        """Encode words many at a time; ``texts``: what the tokenizer gets for them."""
        groups = [slice(i, i + _JOINED) for i in range(0, len(texts), _JOINED)]
        for g, e in zip(groups, tokenizer.encode_batch_fast([f" {_MARK} ".join(texts[g]) for g in groups], add_special_tokens=False), strict=True):
            ids, group = np.array(e.ids, self.dtype), words[g]
            is_mark = ids == self.mark
            cut = np.flatnonzero(is_mark)
            if len(cut) != len(group) - 1:  # a word made the mark itself
                self._alone(group)
            else:
                self._put(group, np.diff(cut, prepend=-1, append=len(ids)) - 1, ids[~is_mark])

    def _alone(self, words: list[str]) -> None:
        for w, e in zip(words, self.full.encode_batch_fast(words, add_special_tokens=False), strict=True):
            self._put([w], np.array([len(e.ids)]), np.array(e.ids, self.dtype))

    def _learn(self, new: list[str]) -> None:
        """Encode words that the table lacks. Lower-case letters alone are one pre-token, which needs no normalizer."""
        plain, letters, other, rest = [], ([], []), [], []
        for w in new:
            if w.isalpha():
                if w.isascii():
                    plain.append(w)
                    continue
                low = w.lower()
                if low.isalpha() and "Σ" not in w and unicodedata.is_normalized("NFC", w) and unicodedata.is_normalized("NFC", low):
                    letters[0].append(w)
                    letters[1].append(low)
                    continue
            (rest if _MARK in w else other).append(w)
        for tokenizer, words, texts in ((self.ascii, plain, plain), (self.letters, *letters), (self.full, other, other)):
            self._joined(tokenizer, words, texts)
        self._alone(rest)

    def _rows_of(self, words: list[str]) -> np.ndarray:
        if len(self.rows) > self.most or self.used > 10 * self.most:
            self._clear()
        at = np.fromiter(map(self.rows.get, words, repeat(-1)), np.int64, len(words))
        new = np.flatnonzero(at < 0)
        if len(new):
            unknown = [words[i] for i in new.tolist()]
            self._learn(unknown)
            at[new] = np.fromiter(map(self.rows.__getitem__, unknown), np.int64, len(unknown))
        return at

    def _gather(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of these rows one after another, and each row's number of ids."""
        n = self.length[rows]
        ends = np.cumsum(n)
        total = int(ends[-1]) if len(ends) else 0
        return self.flat[np.repeat(self.start[rows] - (ends - n), n) + np.arange(total)], n

    def _whole(self, texts: list[str], end: int | None) -> tuple[np.ndarray, np.ndarray]:
        found = []
        for i in range(0, len(texts), 64):
            found += [np.array(e.ids if end is None else [*e.ids, end], self.dtype) for e in self.full.encode_batch_fast(texts[i : i + 64], add_special_tokens=False)]
        return np.concatenate(found) if found else np.zeros(0, self.dtype), np.cumsum([0, *map(len, found)])

    def _by_word(self, column: pa.Array, end: int | None) -> tuple[np.ndarray, np.ndarray]:
        words = pc.ascii_split_whitespace(_apart(column))
        coded = words.flatten().dictionary_encode()
        rows = self._rows_of(coded.dictionary.to_pylist())[coded.indices.to_numpy()]
        ids, n = self._gather(rows)
        upto = np.concatenate([[0], np.cumsum(n)])[words.offsets.to_numpy() - words.offsets[0].as_py()]
        if end is None:
            return ids, upto
        docs = len(column)
        bounds = upto + np.arange(docs + 1)
        out = np.empty(len(ids) + docs, self.dtype)
        own = np.ones(len(out), np.bool_)
        own[bounds[1:] - 1] = False
        out[own], out[bounds[1:] - 1] = ids, end
        return out, bounds

    def encode(self, column: pa.Array, end: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts one after another, each followed by ``end``, and the n+1 borders of the texts in them. Null: empty."""
        column = pc.fill_null(column.cast(pa.string()), "")
        if not self.by_word:
            return self._whole(column.to_pylist(), end)
        special = pc.match_substring(column, "<|")  # a special token's string may be in it
        if not pc.any(special).as_py():
            return self._by_word(column, end)
        runs = np.flatnonzero(np.diff(special.to_numpy(zero_copy_only=False), prepend=not special[0].as_py()))
        parts, bounds, at = [], [np.zeros(1, np.int64)], 0
        for a, b in zip(runs.tolist(), [*runs.tolist()[1:], len(column)], strict=True):
            run = column.slice(a, b - a)
            ids, cut = self._whole(run.to_pylist(), end) if special[a].as_py() else self._by_word(run, end)
            parts.append(ids)
            bounds.append(cut[1:] + at)
            at += len(ids)
        return np.concatenate(parts), np.concatenate(bounds)


def _apart(column: pa.Array) -> pa.Array:
    """The texts with A-Z lower-cased and a space before each stop or comma that ends a word of its own."""
    raw, bounds = buffers(column)
    if not len(raw):
        return column.cast(pa.large_string())
    low = _LOWER[raw]
    at = np.flatnonzero(_STOP[low])
    last = np.zeros(len(raw) + 1, np.bool_)
    last[bounds] = True  # a text begins here
    at = at[(at > 0) & ~last[at]]
    at = at[_WORD[low[at - 1]] & (last[at + 1] | _SPACE[low[np.minimum(at + 1, len(low) - 1)]])]
    return pa.LargeStringArray.from_buffers(len(column), pa.py_buffer(bounds + np.searchsorted(at, bounds)), pa.py_buffer(np.insert(low, at, 32)))


def encoded(encoder: WordEncoder, batch: pa.RecordBatch, text: int, end: int):
    """Yield (rows, ids, borders) for runs of rows of bounded size."""
    for part in slices(batch, text, encoder.limit):
        yield part, *encoder.encode(part.column(text), end)


def encoder(path: str, words: int = TABLE_WORDS, limit: int = SLICE_BYTES) -> WordEncoder:
    if (path, words, limit) not in _ENCODERS:
        _ENCODERS[path, words, limit] = WordEncoder(path, words, limit)
    return _ENCODERS[path, words, limit]


def default_path() -> str:
    from closurelake import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
