"""Exact tokenisation at the speed of dictionary lookups.

Both public tokenizers used here split a text before they merge bytes into tokens, and never merge across certain
places. A text is therefore cut at such places, each distinct piece is encoded once per worker process, and the
ids of whole texts are gathered with numpy. Results equal those of encoding the whole text in one call.
"""

from __future__ import annotations

import base64
import os
import re
from collections.abc import Callable

import numpy as np

from .textkernel import SPACE, Block, coded_slices, entries, ragged

#: Flat ids, and the start and number of those of each piece.
Encoded = tuple[np.ndarray, np.ndarray, np.ndarray]


class PieceCache:
    """Token ids of distinct pieces. Forgets everything beyond a size, which costs time and changes no result."""

    MAX_PIECES, MAX_IDS = 1_000_000, 16_000_000

    def __init__(self, encode_many: Callable[[list[bytes]], Encoded]):
        self._encode_many = encode_many
        self.clear()

    def clear(self) -> None:
        self.known: dict[bytes, int] = {}
        self.flat, self.used = np.empty(1 << 16, np.uint32), 0
        self.begin, self.count = np.empty(1 << 14, np.int64), np.empty(1 << 14, np.int64)

    def lookup(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Start and number of each piece's ids in ``flat``."""
        if len(self.known) > self.MAX_PIECES or self.used > self.MAX_IDS:
            self.clear()
        known = self.known
        new = [p for p in pieces if p not in known]
        if new:
            ids, begin, count = self._encode_many(new)
            total, have = len(ids), len(known)
            self.flat = _room(self.flat, self.used + total)
            self.flat[self.used : self.used + total] = ids
            self.begin, self.count = _room(self.begin, have + len(new)), _room(self.count, have + len(new))
            self.begin[have : have + len(new)] = self.used + begin
            self.count[have : have + len(new)] = count
            known.update(zip(new, range(have, have + len(new)), strict=True))
            self.used += total
        at = np.fromiter((known[p] for p in pieces), np.int64, len(pieces))
        return self.begin[at], self.count[at]


def _flat(ids: list[list[int]]) -> Encoded:
    count = np.fromiter(map(len, ids), np.int64, len(ids))
    return np.fromiter((x for one in ids for x in one), np.uint32, int(count.sum())), np.cumsum(count) - count, count


def _room(have: np.ndarray, need: int) -> np.ndarray:
    if need <= len(have):
        return have
    out = np.empty(max(need, 2 * len(have)), have.dtype)
    out[: len(have)] = have
    return out


_CACHES: dict[tuple[str, str], PieceCache] = {}


def _kept(name: tuple[str, str], build: Callable[[], PieceCache]) -> PieceCache:
    if name not in _CACHES:
        _CACHES[name] = build()
    return _CACHES[name]


#: Lower-case words that are one pre-token and no normaliser changes, and how many of them are encoded as one text.
_PLAIN, JOINED = re.compile("[a-zß-öø-ÿ]+"), 1024


def word_cache(path: str) -> PieceCache:
    """For a tokenizers file whose pre-tokenizer drops white space, so that no token crosses it.

    Where its model marks the last token of a word, plain words are encoded many at a time, and the marks part them.
    """

    def build() -> PieceCache:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        suffix, vocabulary = getattr(tokenizer.model, "end_of_word_suffix", None), tokenizer.get_vocab()
        closes = np.zeros(max(vocabulary.values()) + 1, bool)
        closes[[i for token, i in vocabulary.items() if suffix and token.endswith(suffix)]] = True

        def encoded(texts: list[str]) -> list[list[int]]:
            return [e.ids for e in tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

        def encode(new: list[bytes]) -> Encoded:
            texts = b" ".join(new).decode("utf-8", "replace").split(" ")
            plain = np.fromiter((suffix is not None and _PLAIN.fullmatch(t) is not None for t in texts), bool, len(texts))
            order = np.concatenate([np.flatnonzero(plain), np.flatnonzero(~plain)])
            n_plain, parts, sizes = int(plain.sum()), [], []
            for at in range(0, n_plain, JOINED):
                words = [texts[i] for i in order[at : min(at + JOINED, n_plain)].tolist()]
                ids = np.array(encoded([" ".join(words)])[0], np.uint32)
                last = np.flatnonzero(closes[ids])
                if len(last) == len(words) and last[-1] == len(ids) - 1:
                    own = np.diff(last, prepend=-1)
                else:  # a tokenizer that parts such words
                    ids, _, own = _flat(encoded(words))
                parts.append(ids)
                sizes.append(own)
            ids, _, own = _flat(encoded([texts[i] for i in order[n_plain:].tolist()]))
            begin, count = np.empty(len(new), np.int64), np.empty(len(new), np.int64)
            count[order] = ordered = np.concatenate([*sizes, own])
            begin[order] = np.cumsum(ordered) - ordered
            return np.concatenate([*parts, ids]), begin, count

        return PieceCache(encode)

    return _kept(("word", path), build)


def byte_cache(path: str, pattern: str) -> PieceCache:
    """For byte-level ranks in tiktoken's format: keeps, instead of ids, the bytes each token covers."""

    def build() -> PieceCache:
        import tiktoken

        with open(path, "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
        encoding = tiktoken.Encoding("local", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        width = np.zeros(max(ranks.values()) + 1, np.int64)
        for token, rank in ranks.items():
            width[rank] = len(token)
        return PieceCache(lambda new: _flat([width[encoding.encode_ordinary(p.decode("utf-8"))].tolist() for p in new]))

    return _kept(("byte", path), build)


#: Byte classes for cuts inside a word: 1 letters, 2 ASCII punctuation but the apostrophe, 0 the rest.
_KIND = np.zeros(256, np.uint8)
_KIND[65:91] = _KIND[97:123] = 1
_KIND[[c for c in range(0x21, 0x7F) if not chr(c).isalnum() and chr(c) != "'"]] = 2
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
#: Second bytes, after 0xC3, of the letters from U+00C0 to U+00FF.
_LATIN, _LATIN_FOLD = np.zeros(256, bool), np.arange(256, dtype=np.uint8)
_LATIN[[*range(0x80, 0x97), *range(0x98, 0xB7), *range(0xB8, 0xC0)]] = True
_LATIN_FOLD[[*range(0x80, 0x97), *range(0x98, 0x9F)]] += 32


def word_ids(block: Block, cache: PieceCache) -> tuple[np.ndarray, np.ndarray]:
    """All ids of the block's texts in order, and how many each text has.

    Besides white space, pieces end between a letter (ASCII, or U+00C0 to U+00FF) and ASCII punctuation other than
    the apostrophe, where the pre-tokenizer always cuts, and these letters are folded, as the normaliser does; but
    not before other characters, as a mark may compose with the small letter alone, and the normaliser composes
    first. Where a special token's opening stands in the block, its pieces are whole words as they are.
    """
    buf = block.buf
    solid = ~SPACE[buf]
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    if b"<|" not in buf.tobytes():
        kind, folded = _KIND[buf], _FOLD[buf]
        lead = np.flatnonzero(buf[:-1] == 0xC3)
        lead = lead[_LATIN[buf[lead + 1]]]
        kind[lead] = kind[lead + 1] = 1
        folded[lead + 1] = _LATIN_FOLD[buf[lead + 1]]
        marked = np.flatnonzero((buf[1:] >= 0x80) & (kind[1:] == 0))
        folded[marked] = buf[marked]
        first[1:] |= (kind[1:] ^ kind[:-1]) == 3
        buf = folded
    start = np.flatnonzero(first)
    # a piece ends where the next begins or at the first white space: its solid bytes
    begins = np.flatnonzero(first[solid])
    packed = buf[solid]
    codes, vocabulary = coded_slices(packed, np.diff(begins, append=len(packed)))
    begin, count = cache.lookup(entries(vocabulary))
    counts = count[codes]
    running = np.zeros(len(counts) + 1, np.int64)
    np.cumsum(counts, out=running[1:])
    edge = np.searchsorted(start, block.start)
    return cache.flat[ragged(begin[codes], counts)], running[np.searchsorted(start, block.end)] - running[edge]


def token_widths(block: Block, cache: PieceCache) -> np.ndarray:
    """Bytes of every token of the block's texts, in order (texts laid end to end without a gap).

    Cuts stand where a text begins, and before ASCII white space that follows another ASCII byte: white space
    there starts a new pre-token in any case.
    """
    buf = block.buf
    if not len(buf):
        return np.empty(0, np.int64)
    blank = SPACE[buf]
    cut = np.zeros(len(buf), bool)
    cut[1:] = blank[1:] & ~blank[:-1] & (buf[:-1] < 0x80)
    cut[block.start[block.size > 0]] = True
    lengths = np.diff(np.flatnonzero(cut), append=len(buf))
    codes, vocabulary = coded_slices(buf, lengths)
    begin, count = cache.lookup(vocabulary.to_pylist())
    return cache.flat[ragged(begin[codes], count[codes])].astype(np.int64)
