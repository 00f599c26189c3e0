"""Whole-text encoding by pieces: a text is cut at safe boundaries and each distinct piece is encoded once.

A boundary stands between a printable ASCII character and ASCII white space. No pre-token of the two public
vocabularies spans such a place (white space only begins a pre-token, or is dropped), no special string contains white
space, and normalisation does not join across it; so the pieces' ids in a row are the whole text's ids. A vocabulary that
drops white space is cut into words instead.

New pieces go to the library in long strings, with a special token between them: it divides its input there before it
normalises or splits anything, so each piece is encoded as if it stood alone.
"""

from __future__ import annotations

import numpy as np
from gridjoin import _tokenizer_assets
import pyarrow as pa
import xxhash
from tokenizers import Tokenizer

from gridjoin.llm.textbatch import SPACE, raw, strings, words

# Bytes that a worker's store of known pieces may take; beyond that it drops the pieces that were never asked for again.
STORE_BYTES = 64 << 20

_loaded: dict[str, "PieceEncoder"] = {}


def encoder(name: str) -> "PieceEncoder":
    """The worker's encoder for a vocabulary file: a name in the public folder, or a path."""
    if name not in _loaded:
        _loaded[name] = PieceEncoder(name if "/" in name else _tokenizer_assets.path(name))
    return _loaded[name]


class PieceStore:
    """Ids of known pieces, as arrays in the order of the pieces' 128-bit names; a piece takes about 22 bytes and its ids."""

    def __init__(self, limit: int = STORE_BYTES):
        self.limit = limit
        self._set(np.zeros(0, np.uint64), np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(0, bool), np.zeros(0, np.uint32))

    def _set(self, low: np.ndarray, high: np.ndarray, size: np.ndarray, asked: np.ndarray, flat: np.ndarray) -> None:
        self.low, self.high, self.size, self.asked, self.flat = low, high, size, asked, flat
        self.head = np.cumsum(size, dtype=np.int64) - size

    def n_bytes(self) -> int:
        return sum(x.nbytes for x in (self.low, self.high, self.size, self.asked, self.flat, self.head))

    def find(self, names: np.ndarray) -> np.ndarray:
        """Place of each name (rows of two words), or -1."""
        if not len(self.low):
            return np.full(len(names), -1)
        at = np.minimum(np.searchsorted(self.low, names[:, 0]), len(self.low) - 1)
        return np.where((self.low[at] == names[:, 0]) & (self.high[at] == names[:, 1]), at, -1)

    def add(self, names: np.ndarray, size: np.ndarray, flat: np.ndarray) -> None:
        """Put in pieces that aren't there (two that share the first word: one of them); old ones go if it is too full."""
        keep = np.ones(len(self.low), bool) if self.n_bytes() + names.nbytes + 3 * size.nbytes + flat.nbytes <= self.limit else self.asked
        low, high = np.concatenate([self.low[keep], names[:, 0]]), np.concatenate([self.high[keep], names[:, 1]])
        sizes, asked = np.concatenate([self.size[keep], size.astype(np.int32)]), np.concatenate([np.zeros(keep.sum(), bool) if not keep.all() else self.asked, np.zeros(len(size), bool)])
        head = np.concatenate([self.head[keep], len(self.flat) + np.cumsum(size, dtype=np.int64) - size])
        _, order = np.unique(low, return_index=True)
        every = np.concatenate([self.flat, flat])
        self._set(low[order], high[order], sizes[order], asked[order], every[spans(head[order], sizes[order])])


def spans(head: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The places head .. head + size - 1 of every row, in a row."""
    size = size.astype(np.int64)
    return np.arange(size.sum()) + np.repeat(head - (np.cumsum(size) - size), size)


class PieceEncoder:
    def __init__(self, path: str):
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        self.mark, self.mark_id = max((t.content, i) for i, t in self.tokenizer.get_added_tokens_decoder().items())
        parts = self.tokenizer.normalizer is not None
        self.drops_space = parts and self.tokenizer.encode(" a \n b", add_special_tokens=False).ids == self.tokenizer.encode("a b", add_special_tokens=False).ids
        # Where white space is dropped and a mark ends every pre-token's last id, words need no special token between them.
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.closing = np.zeros(max(vocabulary.values()) + 1, bool)
        self.closing[[i for t, i in vocabulary.items() if t.endswith("</w>")]] = True
        self.store = PieceStore()

    def _pieces(self, texts: pa.Array) -> tuple[pa.DictionaryArray, np.ndarray]:
        if self.drops_space:
            found, counts = words(texts)
            return found.dictionary_encode(), counts
        data, off = raw(texts)
        space = SPACE[data]
        cut = np.zeros(len(data), bool)
        cut[1:] = space[1:] & (data[:-1] > 0x20) & (data[:-1] < 0x7F)
        cut[off[:-1][off[:-1] < off[1:]]] = True
        starts = np.flatnonzero(cut)
        counts = np.diff(np.searchsorted(starts, off))
        return (strings(data, starts) if len(starts) else pa.array([], pa.string())).dictionary_encode(), counts

    def _library(self, text: bytes) -> np.ndarray:
        return np.array(self.tokenizer.encode_batch_fast([text.decode()], add_special_tokens=False)[0].ids, np.uint32)

    def _encode(self, fresh: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Number of ids of each piece, and all ids in a row."""
        mark = self.mark.encode()
        size, parts, places = np.zeros(len(fresh), np.int64), [], []

        def done(where: list[int], ids: np.ndarray, n: np.ndarray) -> None:
            size[where] = n
            places.append(np.repeat(where, n))
            parts.append(ids)

        left = list(range(len(fresh)))
        if self.drops_space and self.closing.any():
            left = self._encode_words(fresh, done)
        plain = [k for k in left if mark not in fresh[k]]
        for begin in range(0, len(plain), 1024):
            part = plain[begin : begin + 1024]
            ids = self._library(mark.join(fresh[k] for k in part))
            ends = np.append(np.flatnonzero(ids == self.mark_id), len(ids))
            done(part, np.delete(ids, ends[:-1]), np.diff(ends, prepend=-1) - 1)
        for k in left if len(plain) < len(left) else ():
            if mark in fresh[k]:
                ids = self._library(fresh[k])
                done([k], ids, np.array([len(ids)]))
        where = np.concatenate(places) if places else np.zeros(0, np.int64)
        flat = np.concatenate(parts) if parts else np.zeros(0, np.uint32)
        return size, flat[np.argsort(where, kind="stable")]

    def _encode_words(self, fresh: list[bytes], done) -> list[int]:
        """Encode words of letters, maybe with one stop at the end, with spaces between; returns the places that are left.

        Such a word is one pre-token, or two with the stop, so counting the closing ids finds its end. Should a part not
        have as many as expected (letters that change their kind when lower-cased), it is left to the general way.
        """
        left: list[int] = []
        known: list[int] = []
        parts: list[int] = []
        for k, p in enumerate(fresh):
            word = p.decode()
            if word.isalpha():
                known.append(k)
                parts.append(1)
            elif word[-1] in ".,;:!?" and word[:-1].isalpha():
                known.append(k)
                parts.append(2)
            else:
                left.append(k)
        for begin in range(0, len(known), 1024):
            part, count = known[begin : begin + 1024], np.cumsum(parts[begin : begin + 1024])
            ids = self._library(b" ".join(fresh[k] for k in part))
            ends = np.flatnonzero(self.closing[ids]) + 1
            if len(ends) == count[-1]:
                done(part, ids, np.diff(ends[count - 1], prepend=0))
            else:
                left += part
        return left

    def _lookup(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Distinct piece at each place, pieces per text; head and size of the distinct pieces in the ids, and these."""
        coded, counts = self._pieces(texts)
        distinct = coded.dictionary.cast(pa.binary()).to_pylist()
        names = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, distinct)), np.uint64).reshape(-1, 2)
        place = self.store.find(names)
        old, new = np.flatnonzero(place >= 0), np.flatnonzero(place < 0)
        flat, at = self.store.flat, place[old]
        self.store.asked[at] = True
        size, head = np.zeros(len(distinct), np.int64), np.zeros(len(distinct), np.int64)
        size[old], head[old] = self.store.size[at], self.store.head[at]
        if len(new):
            n, ids = self._encode([distinct[i] for i in new])
            size[new], head[new] = n, len(flat) + np.cumsum(n) - n
            flat = np.concatenate([flat, ids])
            self.store.add(names[new], n, ids)
        return coded.indices.to_numpy() if len(coded) else np.zeros(0, np.int64), counts, head, size, flat

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of all texts in a row, and their number per text."""
        at, counts, head, size, flat = self._lookup(texts)
        long = size[at]
        upto, ends = np.concatenate([[0], np.cumsum(long)]), np.cumsum(counts)
        return flat[spans(head[at], long)], upto[ends] - upto[ends - counts]

    def lengths(self, texts: pa.Array) -> np.ndarray:
        """Ids per text, without building them."""
        at, counts, _, size, _ = self._lookup(texts)
        upto, ends = np.concatenate([[0], np.cumsum(size[at])]), np.cumsum(counts)
        return upto[ends] - upto[ends - counts]
