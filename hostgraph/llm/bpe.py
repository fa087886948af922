"""Byte-level BPE for many texts at once: numpy finds the pre-tokens, and each distinct one is merged once.

The vocabulary's own library gives the ids of each distinct pre-token, so ids are the library's; what is done
here is to cut texts where the library's pattern cuts them. Texts with an added token's string go to the library whole.
A worker knows a pre-token by 64 bits of fingerprint: two of the million that it remembers share them with a chance of 3e-8.
"""

from __future__ import annotations

import functools
import sys
import unicodedata
from itertools import chain

import numpy as np

from hostgraph.llm.common import CACHES, Rolling, mix, split_mix

LETTER, NUMBER, SPACE, OTHER = 0, 1, 2, 3
#: The code points of Unicode's White_Space property.
WHITE_SPACE = (0x09, 0x0A, 0x0B, 0x0C, 0x0D, 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
#: Endings that the pattern splits off after an apostrophe.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
APOSTROPHE, BLANK = 0x27, 0x20
#: Distinct pre-tokens that a worker remembers before it starts anew.
REMEMBERED = 1_000_000
#: Code points from here on are neither letters, numbers nor white space.
CLASSED = 0x40000


@functools.cache
def classes() -> np.ndarray:
    """The class of every code point."""
    out = np.full(sys.maxunicode + 1, OTHER, np.uint8)
    kind = np.array([unicodedata.category(chr(point))[0] for point in range(CLASSED)])
    out[:CLASSED][kind == "L"] = LETTER
    out[:CLASSED][kind == "N"] = NUMBER
    out[list(WHITE_SPACE)] = SPACE
    return out


def starts_of(points: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Where pre-tokens start in code points of several texts; ``bounds``: the texts' n + 1 offsets. Empty texts have none."""
    n = len(points)
    if not n:
        return np.zeros(0, np.int64)
    kind = classes()[points]
    edge = np.zeros(n + 1, bool)
    edge[bounds] = True
    change = edge[:n].copy()
    change[1:] |= kind[1:] != kind[:-1]
    start = change.copy()
    # the last white space before other text stands alone, and a blank there opens the next pre-token
    before = np.flatnonzero(change & (kind != SPACE) & ~edge[:n])
    before = before[kind[before - 1] == SPACE]
    start[before - 1] = True
    start[before[points[before - 1] == BLANK]] = False
    # an apostrophe that opens a pre-token takes a listed ending with it
    mark = np.flatnonzero(start & (points == APOSTROPHE))
    for ending in sorted(ENDINGS, key=len):
        stop = mark + len(ending) + 1
        fits = stop <= n
        at, stop = mark[fits], stop[fits]
        held = np.ones(len(at), bool)
        for k, letter in enumerate(ending, 1):
            held &= (points[at + k] == ord(letter)) & ~edge[at + k]
        at, stop = at[held], stop[held]
        start[at + 1] = False
        more = stop[stop < n]
        more = more[(kind[more] == LETTER) & ~edge[more]]
        start[more] = True
        mark = np.setdiff1d(mark, at, assume_unique=True)
    return np.flatnonzero(start)


def visible_bytes() -> np.ndarray:
    """The character by which the vocabulary writes each byte: itself where it is printable Latin-1, else from U+0100 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    hidden = iter(range(0x100, 0x200))
    return np.array([b if b in shown else next(hidden) for b in range(256)], "<u2")


VISIBLE = visible_bytes()


class Encoder:
    """Ids of texts by one tokenizer file, with a memory of distinct pre-tokens."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.special = [t.content for t in self.library.get_added_tokens_decoder().values()]
        self.value = split_mix(1 << 16, 23)
        self.forget()

    def forget(self) -> None:
        """What is known of no pre-token: fingerprints in order with their numbers; by number, the ids' count and first place."""
        self.keys, self.numbers = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.length, self.begin, self.ids = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint32)

    def whole(self, text: str) -> np.ndarray:
        """The ids that the library itself gives."""
        return np.array(self.library.encode(text, add_special_tokens=False).ids, np.uint32)

    def ids_of(self, points: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of pre-tokens one after another, and how many each has."""
        raw = points.astype("<u4").tobytes().decode("utf-32-le").encode()
        visible = VISIBLE[np.frombuffer(raw, np.uint8)].tobytes().decode("utf-16-le")
        at = np.concatenate([[0], np.cumsum(1 + (points > 0x7F) + (points > 0x7FF) + (points > 0xFFFF))])
        tokenize = self.library.model.tokenize
        ids = [[x.id for x in tokenize(visible[s:e])] for s, e in zip(at[starts].tolist(), at[ends].tolist(), strict=True)]
        return np.fromiter(chain.from_iterable(ids), np.uint32), np.fromiter(map(len, ids), np.int64, len(ids))

    def learn(self, keys: np.ndarray, points: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> None:
        ids, count = self.ids_of(points, starts, ends)
        self.numbers = np.insert(self.numbers, where := np.searchsorted(self.keys, keys), len(self.length) + np.arange(len(keys)))
        self.keys = np.insert(self.keys, where, keys)
        self.length = np.concatenate([self.length, count])
        self.begin = np.concatenate([self.begin, len(self.ids) + np.cumsum(count) - count])
        self.ids = np.concatenate([self.ids, ids])

    def pretokens(self, points: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts of the pre-tokens and the number under which each is remembered."""
        starts = starts_of(points, bounds)
        if not len(starts):
            return starts, np.zeros(0, np.int64)
        if len(self.keys) > REMEMBERED:
            self.forget()
        ends = np.append(starts[1:], len(points))
        keys = mix(Rolling(self.value[points & 0xFFFF] + (points >> 16).astype(np.uint64)).of(starts, ends) + (ends - starts).astype(np.uint64))
        distinct, first, inverse = np.unique(keys, return_index=True, return_inverse=True)
        at = np.searchsorted(self.keys, distinct)
        new = np.append(self.keys, np.uint64(0))[at] != distinct if len(self.keys) else np.ones(len(distinct), bool)
        new |= at == len(self.keys)
        if new.any():
            self.learn(distinct[new], points, starts[first[new]], ends[first[new]])
            at = np.searchsorted(self.keys, distinct)
        return starts, self.numbers[at][inverse]

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another, and the n + 1 offsets of the texts in them."""
        odd = [n for n, text in enumerate(texts) if any(s in text for s in self.special)]
        if odd:
            apart = {n: self.whole(texts[n]) for n in odd}
            ids, at = self.encode(["" if n in apart else text for n, text in enumerate(texts)])
            parts = [apart.get(n, ids[at[n] : at[n + 1]]) for n in range(len(texts))]
            return np.concatenate(parts), np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        points, bounds = code_points(texts)
        starts, number = self.pretokens(points, bounds)
        size = self.length[number]
        total = np.concatenate([[0], np.cumsum(size)])
        where = np.repeat(self.begin[number] - total[:-1], size) + np.arange(total[-1])
        return self.ids[where], total[np.searchsorted(starts, bounds)]

    def counts(self, texts: list[str]) -> np.ndarray:
        """Number of ids of each text."""
        odd = [n for n, text in enumerate(texts) if any(s in text for s in self.special)]
        if odd:
            out = self.counts(["" if n in set(odd) else text for n, text in enumerate(texts)])
            out[odd] = [len(self.whole(texts[n])) for n in odd]
            return out
        points, bounds = code_points(texts)
        starts, number = self.pretokens(points, bounds)
        total = np.concatenate([[0], np.cumsum(self.length[number])])
        return np.diff(total[np.searchsorted(starts, bounds)])

    def offsets(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """Starts of the pre-tokens of one text, in code points, and the number of ids before each (one more value: all)."""
        points, bounds = code_points([text])
        starts, number = self.pretokens(points, bounds)
        return starts, np.concatenate([[0], np.cumsum(self.length[number])])


def code_points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    points = np.frombuffer("".join(texts).encode("utf-32-le"), np.uint32)
    return points, np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)


@functools.cache
def encoder(path: str) -> Encoder:
    """One encoder for each worker and file."""
    return Encoder(path)


CACHES["encoder"] = encoder.cache_clear


def tokenizer_path(name: str) -> str:
    from hostgraph import _tokenizer_assets

    return _tokenizer_assets.path(name)
