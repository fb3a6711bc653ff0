"""Cutting texts into pieces that tokenizers treat independently, and encoding distinct pieces once.

A cut is made only where the tokenizer's own pattern is sure to start a new match, judged by ASCII bytes, so a
piece is one pre-token or a few that could not be told apart by bytes; encoding pieces one by one and joining
the ids gives exactly what encoding the whole text gives.
"""

from __future__ import annotations

import base64
import os
from collections.abc import Callable
from itertools import chain

import numpy as np
import pyarrow as pa

from linkforge.llm import textvec

_letter = np.zeros(256, dtype=bool)
_letter[[*range(65, 91), *range(97, 123)]] = True
_digit = np.zeros(256, dtype=bool)
_digit[48:58] = True
# ASCII signs but the apostrophe, with which contractions begin
_sign = np.zeros(256, dtype=bool)
_sign[[x for x in range(0x21, 0x7F) if not (_letter[x] or _digit[x] or x == 0x27)]] = True
# first bytes of characters that are no white space for sure
_solid = np.zeros(256, dtype=bool)
_solid[[*range(0x21, 0x7F), *(x for x in range(0xC3, 0xF5) if x not in (0xE1, 0xE2, 0xE3))]] = True
_space = np.zeros(256, dtype=bool)
_space[[0x20, *range(0x09, 0x0E)]] = True
_class = np.zeros(256, dtype=np.int8)
_class[_letter], _class[_digit], _class[_sign] = 1, 2, 3
_BLANK = textvec.byte_class((0x20, 0x20), (0x09, 0x0A), (0x0D, 0x0D))


def _changes(data: np.ndarray) -> np.ndarray:
    """Truth for each byte that differs in class (letter, digit, sign) from the byte before it, both being ASCII."""
    c = _class[data]
    out = np.zeros(len(data), dtype=bool)
    if len(data) > 1:
        np.logical_and(c[1:] != c[:-1], (c[1:] > 0) & (c[:-1] > 0), out=out[1:])
    return out


def covering_pieces(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(starts, ends, first piece of each text and one past the last) for patterns in which one space belongs to what follows it."""
    start = _changes(data)
    if len(data) > 1:
        turn = _space[data[:-1]] & _solid[data[1:]]
        last = np.unique(offsets[1:-1]) - 1  # what follows a text's last byte is another text
        turn[last[(last >= 0) & (last < len(turn))]] = False
        start[:-1] |= turn
        start[1:] |= turn & (data[:-1] != 0x20)
    starts = np.flatnonzero(start)
    edges = np.unique(offsets[:-1])
    starts = np.union1d(starts, edges[edges < len(data)])
    return starts, np.append(starts[1:], len(data)) if len(starts) else starts, np.searchsorted(starts, offsets)


def blank_separated_pieces(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The same for patterns that drop white space: pieces hold no blank, tab or line end."""
    starts, ends, _ = textvec.word_spans(data, offsets, _BLANK)
    at = np.flatnonzero(_changes(data))
    # a change lies within a word, and not at a text's start unless a word starts there
    at = at[~np.isin(at, starts)]
    starts, ends = np.sort(np.concatenate([starts, at])), np.sort(np.concatenate([ends, at]))
    return starts, ends, np.searchsorted(starts, offsets)


def ragged(flat: np.ndarray, first: np.ndarray, sizes: np.ndarray, which: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """flat[first[w] : first[w] + sizes[w]] for each w of which, end to end, and where each begins (one more at the end)."""
    n = sizes[which]
    ends = np.concatenate([[0], np.cumsum(n)])
    return flat[np.repeat(first[which] - ends[:-1], n) + np.arange(ends[-1])], ends


class Numbers:
    """Numbers of 64-bit hashes in the order in which they were added: open addressing in arrays, so that all hashes of an array are looked
    up at once."""

    def __init__(self, room: int = 1 << 16):
        self.keys, self.at, self.count = np.zeros(room, np.uint64), np.zeros(room, np.int32), 0  # key 0: a free place

    def find(self, h: np.ndarray) -> np.ndarray:
        """The number of each hash, -1 for one that isn't there."""
        last = len(self.keys) - 1
        place = (h & np.uint64(last)).astype(np.int64)
        there = self.keys[place]
        out = np.where(there == h, self.at[place], -1)
        left = np.flatnonzero((there != h) & (there != 0))
        while len(left):
            place[left] = (place[left] + 1) & last
            there = self.keys[place[left]]
            same = there == h[left]
            out[left[same]] = self.at[place[left[same]]]
            left = left[~same & (there != 0)]
        return out

    def _put(self, h: np.ndarray, number: np.ndarray) -> None:
        last = len(self.keys) - 1
        place = (h & np.uint64(last)).astype(np.int64)
        while len(h):
            free = np.flatnonzero(self.keys[place] == 0)
            self.keys[place[free]] = h[free]
            won = self.keys[place] == h  # of several on one free place the last has it
            self.at[place[won]] = number[won]
            h, number, place = h[~won], number[~won], (place[~won] + 1) & last

    def add(self, h: np.ndarray) -> None:
        """Distinct hashes that aren't there get the next numbers."""
        while 2 * (self.count + len(h)) > len(self.keys):
            keys, at = self.keys, self.at
            self.keys, self.at = np.zeros(2 * len(keys), np.uint64), np.zeros(2 * len(keys), np.int32)
            self._put(keys[keys != 0], at[keys != 0])
        self._put(h, np.arange(self.count, self.count + len(h), dtype=np.int32))
        self.count += len(h)


class PieceCache:
    """Ids of distinct pieces. encode gets a list of new pieces and returns their ids end to end and how many each has; over `most` pieces
    it starts anew."""

    def __init__(self, encode: Callable[[list[bytes]], tuple[np.ndarray, np.ndarray]], most: int = 600_000):
        self.encode, self.most = encode, most
        self._clear()

    def _clear(self) -> None:
        self.numbers = Numbers()
        self.flat, self.first, self.sizes, self.used = np.zeros(1 << 16, np.int32), np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64), 0

    def _grown(self, a: np.ndarray, n: int) -> np.ndarray:
        return a if len(a) >= n else np.concatenate([a, np.zeros(max(n, len(a)), a.dtype)])

    def ids(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all pieces end to end, where each piece's begin and one more)."""
        h = textvec.span_hashes(data, starts, ends)
        h[h == 0] = 1
        where = self.numbers.find(h)
        unknown = np.flatnonzero(where < 0)
        if len(unknown):
            new, at = np.unique(h[unknown], return_index=True)
            if self.numbers.count and self.numbers.count + len(new) > self.most:
                self._clear()
                return self.ids(data, starts, ends)
            raw, at = data.tobytes(), unknown[at]
            found, sizes = self.encode([raw[a:b] for a, b in zip(starts[at].tolist(), ends[at].tolist(), strict=True)])
            n = self.numbers.count
            self.flat = self._grown(self.flat, self.used + len(found))
            self.first, self.sizes = self._grown(self.first, n + len(new)), self._grown(self.sizes, n + len(new))
            self.flat[self.used : self.used + len(found)] = found
            self.first[n : n + len(new)] = self.used + np.cumsum(sizes) - sizes
            self.sizes[n : n + len(new)] = sizes
            self.used += len(found)
            self.numbers.add(new)
            where[unknown] = self.numbers.find(h[unknown])
        return ragged(self.flat, self.first, self.sizes, where)


_encoders: dict = {}


def rank_encoder(path: str, pattern: str):
    """The tiktoken encoding of a rank file, once a process."""
    if (path, pattern) not in _encoders:
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        _encoders[path, pattern] = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    return _encoders[path, pattern]


def rank_cache(path: str, pattern: str) -> PieceCache:
    key = ("cache", path, pattern)
    if key not in _encoders:
        encoding = rank_encoder(path, pattern)

        def encode(new: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
            found = [encoding.encode_ordinary(x.decode()) for x in new]
            sizes = np.fromiter(map(len, found), np.int64, len(found))
            return np.fromiter(chain.from_iterable(found), np.int32, int(sizes.sum())), sizes

        _encoders[key] = PieceCache(encode)
    return _encoders[key]


def file_cache(path: str) -> PieceCache:
    """Pieces by a tokenizers file; strings of special tokens in a text are ordinary text."""
    key = ("file", path)
    if key not in _encoders:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has a core
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        tokenizer = Tokenizer.from_file(path)
        tokenizer.encode_special_tokens = True

        suffix = tokenizer.model.end_of_word_suffix
        vocabulary = tokenizer.get_vocab(with_added_tokens=False)
        marked = bool(suffix) and all(c + suffix in vocabulary for c in ByteLevel.alphabet())  # every word's last token says that it is the last
        last = np.zeros(tokenizer.get_vocab_size(), bool)
        last[[k for token, k in vocabulary.items() if marked and token.endswith(suffix)]] = True

        def words(part: list[str]) -> tuple[np.ndarray, np.ndarray] | None:
            """Pieces of letters, encoded as one text and cut after the tokens that end words; None if some piece is more than one word."""
            ids = np.array(tokenizer.encode_batch_fast([" ".join(part)], add_special_tokens=False)[0].ids, np.int32)
            ends = np.flatnonzero(last[ids]) + 1
            return (ids, np.diff(ends, prepend=0)) if len(ends) == len(part) and ends[-1] == len(ids) else None

        def any_pieces(part: list[str]) -> tuple[np.ndarray, np.ndarray]:
            e = tokenizer.encode(part, is_pretokenized=True, add_special_tokens=False)
            return np.array(e.ids, np.int32), np.bincount(np.array(e.word_ids, np.int64), minlength=len(part))

        def encode(new: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
            texts = [x.decode() for x in new]
            plain = np.fromiter((marked and x.isalpha() for x in texts), bool, len(texts))
            flat, sizes, order = [], [], np.concatenate([np.flatnonzero(plain), np.flatnonzero(~plain)])
            for rows, one in ((order[: int(plain.sum())], words), (order[int(plain.sum()) :], any_pieces)):
                for k in range(0, len(rows), 2_000):
                    part = [texts[r] for r in rows[k : k + 2_000].tolist()]
                    ids, n = one(part) or any_pieces(part)
                    flat.append(ids)
                    sizes.append(n)
            held, n = np.concatenate(flat), np.concatenate(sizes)
            back = np.argsort(order)
            return ragged(held, np.cumsum(n) - n, n, back)[0], n[back]

        _encoders[key] = PieceCache(encode)
    return _encoders[key]


def token_bytes(path: str) -> pa.Array:
    """The token-byte table of a rank file: the bytes of each id, empty for an id that has none."""
    with open(path, "rb") as f:
        table = {int(b): base64.b64decode(a) for a, b in map(bytes.split, f)}
    return pa.array([table.get(k, b"") for k in range(max(table) + 1)], pa.large_binary())
