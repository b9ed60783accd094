"""Token ids by the tokenizers library, with a cache of pieces.

Byte-level BPE splits a text by a fixed pattern and encodes each piece by itself,
so a piece's ids are the same in every text. All texts of a call are split at once
with numpy, pieces are known by a 64-bit hash, and only pieces that the worker has
not seen are encoded by the library. Texts that the split below doesn't cover
(characters beyond extended Latin, apostrophes, control characters, strings of
special tokens) go to the library whole.
"""

from __future__ import annotations

import os
import re
import unicodedata
from functools import lru_cache

import numpy as np

from nearpattern.llm.text import run_hashes

#: Pieces kept by a worker (about 50 MB); the cache starts anew when it is full.
CACHE = 1_500_000

#: Pieces encoded in one call, which bounds the library's own objects.
LEARNED = 20_000

#: Classes of the characters up to U+024F: 0 letter, 1 number, 2 other, 3 white space.
_KIND = np.full(0x250, 2, np.uint8)
for _c in range(0x250):
    _KIND[_c] = {"L": 0, "N": 1}.get(unicodedata.category(chr(_c))[0], 2)
_KIND[[9, 10, 11, 12, 13, 32, 0x85, 0xA0]] = 3

_UNCOVERED = re.compile("[\x00-\x08\x0e-\x1f'\u0250-\U0010ffff]")


def vocabulary(name: str = "byte_bpe_50k.json") -> str:
    from nearpattern import _tokenizer_assets

    return _tokenizer_assets.path(name)


def split_pieces(codes: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Starts of the pieces of covered texts laid end to end; ``ends`` are the texts' ends.

    A piece is a run of letters, of numbers or of other characters, with one space
    before it if there is one. Of a longer run of white space the last character is
    split off, unless the text ends there.
    """
    n = len(codes)
    kind = _KIND[codes]
    first = np.zeros(n + 1, bool)
    first[0] = first[n] = True
    first[1:n] = kind[1:] != kind[:-1]
    first[ends] = True
    begins = np.flatnonzero(first)
    last_of_space = begins[1:][(kind[begins[:-1]] == 3)] - 1
    inner = np.ones(n + 1, bool)
    inner[ends] = False
    last_of_space = last_of_space[inner[last_of_space + 1]]
    first[last_of_space] = True
    first[last_of_space[codes[last_of_space] == 32] + 1] = False
    return np.flatnonzero(first[:n])


class Encoder:
    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        os.environ.setdefault("RAYON_NUM_THREADS", "1")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.special = tuple(t.content for t in self.tokenizer.get_added_tokens_decoder().values())
        self.clear()

    def clear(self) -> None:
        self.known = np.zeros(0, np.uint64)
        self.place = np.zeros(0, np.int64)
        self.bounds = np.zeros(1, np.int64)
        self.ids = np.zeros(0, np.int32)

    def _learn(self, hashes: np.ndarray, pieces: list[str]) -> None:
        encoded = [e.ids for e in self.tokenizer.encode_batch_fast(pieces, add_special_tokens=False)]
        counts = np.fromiter(map(len, encoded), np.int64, len(encoded))
        flat = np.fromiter((i for ids in encoded for i in ids), np.int32, int(counts.sum()))
        places = len(self.bounds) - 1 + np.arange(len(pieces))
        self.bounds = np.concatenate((self.bounds, self.bounds[-1] + np.cumsum(counts)))
        self.ids = np.concatenate((self.ids, flat))
        at = np.searchsorted(self.known, hashes)
        self.known, self.place = np.insert(self.known, at, hashes), np.insert(self.place, at, places)

    def _find(self, hashes: np.ndarray) -> np.ndarray:
        """Place of each hash in the cache, or -1."""
        if not len(self.known):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.known, hashes), len(self.known) - 1)
        return np.where(self.known[at] == hashes, self.place[at], -1)

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """The ids of each text, as int32 arrays."""
        out: list[np.ndarray] = [np.zeros(0, np.int32)] * len(texts)
        covered = []
        for k, text in enumerate(texts):
            if not text:
                continue
            if _UNCOVERED.search(text) or any(s in text for s in self.special):
                out[k] = np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, np.int32)
            else:
                covered.append(k)
        if not covered:
            return out
        if len(self.known) > CACHE:
            self.clear()
        joined = "".join(texts[k] for k in covered)
        codes = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        ends = np.cumsum([len(texts[k]) for k in covered])
        starts = split_pieces(codes, ends)
        stops = np.append(starts[1:], len(codes))
        different, first, which = np.unique(run_hashes(codes, starts, stops), return_index=True, return_inverse=True)
        places = self._find(different)
        fresh = np.flatnonzero(places < 0)
        if len(fresh):
            for a in range(0, len(fresh), LEARNED):
                some = fresh[a : a + LEARNED]
                self._learn(different[some], [joined[i:j] for i, j in zip(starts[first[some]].tolist(), stops[first[some]].tolist())])
            places = self._find(different)
        begin, count = self.bounds[places], self.bounds[places + 1] - self.bounds[places]
        count = count[which]
        stop = np.cumsum(count)
        flat = self.ids[np.repeat(begin[which] - (stop - count), count) + np.arange(stop[-1])]
        cut = np.concatenate(([0], stop))[np.concatenate(([0], np.searchsorted(starts, ends)))]
        for k, a, b in zip(covered, cut[:-1], cut[1:]):
            out[k] = flat[a:b]
        return out


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One encoder for each worker process."""
    return Encoder(path)


def text_runs(texts: list[str | None], most: int = 1 << 20) -> list[tuple[int, int]]:
    """Runs of texts of about ``most`` characters."""
    runs, start, size = [], 0, 0
    for k, text in enumerate(texts):
        size += len(text or "")
        if size >= most:
            runs.append((start, k + 1))
            start, size = k + 1, 0
    if start < len(texts):
        runs.append((start, len(texts)))
    return runs
