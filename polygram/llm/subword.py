"""Ids of a public tokenizer for whole texts, word by word through a bounded memory.

The tokenizer drops white space before it splits and lower-cases, so the ids of a text are those of its words in order, and
ASCII capitals are lowered before the words are looked up (not in texts with the opening of a special token, whose spelling
counts). The library encodes each word that isn't remembered; `tests/llm/test_operators.py` holds the result against the
library's ids of whole texts.
"""

from __future__ import annotations

import contextlib
import json
import os

import numpy as np

#: Words in each of the two generations that a worker remembers.
WORD_LIMIT = 250_000
#: Words given to the library at once, and words in one of its texts.
SLICE, CHUNK = 20_000, 400
#: ASCII marks that end a word; behind letters they are a token group of their own.
MARKS = b"!\"#$%&()*+,-./:;<=>?@[]^_`{|}~"
SPECIAL = b"<|"


class SubwordCache:
    """Maps words (bytes without ASCII white space) to their ids as little-endian unsigned integers.

    Words live in two generations: a full one becomes the old one, and words that are met again move to the new one, so
    frequent words are never forgotten and at most 2 * `limit` words, and those of one group of texts, are held.
    """

    def __init__(self, path: str, limit: int = WORD_LIMIT):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import Split

        self.tokenizer = Tokenizer.from_file(path)
        self.size = self.tokenizer.get_vocab_size()
        self.dtype = np.dtype("<u2" if self.size <= 1 << 16 else "<u4")
        # For words of lower-case ASCII letters normalising and splitting by kind change nothing, so this one only splits at blanks.
        plain = json.loads(self.tokenizer.to_str()) | {"normalizer": None, "pre_tokenizer": None, "post_processor": None, "added_tokens": []}
        self.plain = Tokenizer.from_str(json.dumps(plain))
        self.plain.pre_tokenizer = Split(" ", "removed")
        self.limit = limit
        self.known: dict[bytes, bytes] = {}
        self.old: dict[bytes, bytes] = {}
        self.final = np.zeros(self.size, bool)
        for token, i in self.tokenizer.get_vocab().items():
            self.final[i] = token.endswith("</w>")

    def _pack(self, ids) -> bytes:
        return np.asarray(ids, self.dtype).tobytes()

    def _encode(self, texts: list[str], plain: bool = False) -> list[list[int]]:
        return [e.ids for e in (self.plain if plain else self.tokenizer).encode_batch_fast(texts, add_special_tokens=False)]

    def _one_by_one(self, items: list[bytes]) -> None:
        for word, ids in zip(items, self._encode([w.decode() for w in items]), strict=True):
            self.known[word] = self._pack(ids)

    def _letters(self, items: list[bytes], plain: bool) -> None:
        """Words of letters (`plain`: all of them lower-case ASCII) end in exactly one word-final token each, so many can share a call."""
        known, width = self.known, self.dtype.itemsize
        groups = [items[i : i + CHUNK] for i in range(0, len(items), CHUNK)]
        for group, found in zip(groups, self._encode([b" ".join(g).decode() for g in groups], plain), strict=True):
            ids = np.asarray(found, self.dtype)
            ends = np.flatnonzero(self.final[ids]) + 1
            if len(ends) != len(group) or ends[-1] != len(ids):
                self._one_by_one(group)
                continue
            raw, start = ids.tobytes(), 0
            for word, end in zip(group, (ends * width).tolist(), strict=True):
                known[word] = raw[start:end]
                start = end

    def learn(self, items: set[bytes]) -> None:
        """Adds the ids of all words in `items`."""
        items = list(items)
        for i in range(0, len(items), SLICE):
            self._learn(items[i : i + SLICE])

    def _learn(self, items: list[bytes]) -> None:
        known, plain, letters, trailed, other = self.known, {}, {}, [], {}
        for word in items:
            stem = word.rstrip(MARKS)
            ascii_letters = stem.isalpha()
            if not (ascii_letters or stem.decode().isalpha()):
                other[word] = None
                continue
            if len(stem) < len(word):
                marks = word[len(stem) :]
                trailed.append((word, stem, marks))
                if marks not in known:
                    other[marks] = None
                if stem in known:
                    continue
            (plain if ascii_letters and stem.islower() else letters)[stem] = None
        self._letters(list(plain), True)
        self._letters(list(letters), False)
        self._one_by_one(list(other))
        for word, stem, marks in trailed:
            known[word] = known[stem] + known[marks]

    def documents(self, texts: list[bytes]) -> list[bytes]:
        """The packed ids of each text (UTF-8 bytes)."""
        return self.sequences([(t if SPECIAL in t else t.lower()).split() for t in texts])

    def sequences(self, split: list[list[bytes]]) -> list[bytes]:
        """The packed ids of each list of words."""
        if len(self.known) > self.limit:
            self.old, self.known = self.known, {}
        known = self.known
        found = [list(map(known.get, ws)) for ws in split]
        gaps = [(ws, ids, [i for i, x in enumerate(ids) if x is None]) for ws, ids in zip(split, found, strict=True) if not all(ids)]
        fresh = {ws[i] for ws, _, at in gaps for i in at}
        if fresh:
            again = fresh.intersection(self.old)
            known.update(zip(again, map(self.old.__getitem__, again), strict=True))
            self.learn(fresh - again)
            for ws, ids, at in gaps:
                for i in at:
                    ids[i] = known[ws[i]]
        return list(map(b"".join, found))

    def release(self) -> None:
        """Forgets all words and gives freed memory back, so that an idle worker holds little."""
        import ctypes

        self.known, self.old = {}, {}
        with contextlib.suppress(OSError, AttributeError):
            ctypes.CDLL("libc.so.6").malloc_trim(0)


_caches: dict[str, SubwordCache] = {}


def cache(path: str) -> SubwordCache:
    """The one memory of this worker process for a tokenizer."""
    if path not in _caches:
        _caches[path] = SubwordCache(path)
    return _caches[path]


def public_path(name: str) -> str:
    from polygram import _tokenizer_assets

    return _tokenizer_assets.path(name)


def text_groups(batch, n_bytes: int = 2 << 20):
    """(start, rows) slices of an Arrow text column so that each holds about `n_bytes` at most."""
    start, held = 0, 0
    values = batch.to_pylist() if not isinstance(batch, list) else batch
    for i, v in enumerate(values):
        held += len(v or b"")
        if held >= n_bytes:
            yield start, values[start : i + 1]
            start, held = i + 1, 0
    if start < len(values):
        yield start, values[start:]
