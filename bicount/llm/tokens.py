"""Token ids by a public vocabulary, with each distinct piece encoded once.

A byte-level vocabulary splits a text into pieces by a fixed pattern and merges bytes
within a piece only, so a piece's ids do not depend on its neighbours. Pieces are found
by character classes with NumPy, as the vocabulary's pattern would; the tokenizers
library encodes those a worker has not seen; ids are then gathered. Vocabularies of
another build are encoded text by text.
"""

from __future__ import annotations

import json
import os

import numpy as np

from bicount.llm import bytescan as bs

#: Pieces a worker remembers before it starts afresh; bounds its memory only.
REMEMBERED = 1_000_000
#: Slots of the direct-mapped table from a piece's hash to its number.
SLOT_BITS = 21
VOCABULARY = "byte_bpe_50k.json"


def resolve(vocabulary: str) -> str:
    if os.path.exists(vocabulary):
        return vocabulary
    from bicount import _tokenizer_assets

    return _tokenizer_assets.path(vocabulary)


OTHER, LETTER, NUMBER, SPACE = range(4)
#: Endings that the pattern keeps with their apostrophe.
ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")


def character_classes() -> np.ndarray:
    """Class of every code point, as the pattern's classes have it."""
    import regex

    out = np.zeros(0x110000, np.uint8)
    every = "".join(map(chr, range(0xD800))) + "\0" * 0x800 + "".join(map(chr, range(0xE000, 0x110000)))
    for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\s+")):
        for m in regex.finditer(pattern, every):
            out[m.start() : m.end()] = kind
    return out


def piece_edges(cp: np.ndarray, kind: np.ndarray, begin: np.ndarray) -> np.ndarray:
    """Starts of the pieces of texts that stand one after the other; ``begin``: texts' starts.

    A run of one class is a piece. Of white space before something else the last
    character stands apart, and if it is a blank it goes with what follows. An apostrophe
    that starts a piece takes a listed ending with it.
    """
    n = len(cp)
    edge = np.empty(n + 1, bool)
    edge[0] = edge[n] = True
    np.not_equal(kind[1:], kind[:-1], out=edge[1:n])
    first = np.zeros(n + 1, bool)
    first[begin] = first[n] = True
    edge |= first
    last = np.flatnonzero((kind == SPACE) & edge[1:] & ~first[1:])
    edge[last] = True
    edge[last[cp[last] == 0x20] + 1] = False
    mark = np.flatnonzero(cp == 0x27)
    mark = mark[edge[mark]]
    for ending in ENDINGS:
        k = len(ending)
        at = mark[mark + k < n]
        for j, c in enumerate(ending):
            at = at[(cp[at + 1 + j] == ord(c)) & ~first[at + 1 + j]]
        edge[at + 1] = False
        edge[at + 1 + k] = True
    return np.flatnonzero(edge[:n])


class Encoder:
    def __init__(self, vocabulary: str = VOCABULARY) -> None:
        from tokenizers import Tokenizer

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        path = resolve(vocabulary)
        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = True  # their strings in a text are ordinary text
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        split = spec.get("pre_tokenizer") or {}
        self.by_piece = split.get("type") == "ByteLevel" and split.get("use_regex", False) and not split.get("add_prefix_space", True) and not spec.get("normalizer")
        size = self.library.get_vocab_size()
        self.dtype = np.uint16 if size <= 1 << 16 else np.uint32
        if self.by_piece:
            self.kinds = character_classes()
            # a blank is written so at the start of a token, and nowhere else in a word
            self.starts_word = np.array([(self.library.id_to_token(i) or "").startswith("\u0120") for i in range(size)])
            self._forget()

    def _forget(self) -> None:
        self.begin, self.length, self.known = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64), 0
        self.flat, self.used = np.zeros(1 << 18, self.dtype), 0
        self.slot_hash, self.slot_piece = np.zeros(1 << SLOT_BITS, np.uint64), np.full(1 << SLOT_BITS, -1, np.int32)

    def _append(self, ids: np.ndarray, size: np.ndarray) -> np.ndarray:
        """Remember pieces whose ids stand one after the other; returns their numbers."""
        first, n = self.known, self.known + len(size)
        while len(self.begin) < n:
            self.begin, self.length = (np.concatenate([x, np.zeros_like(x)]) for x in (self.begin, self.length))
        while len(self.flat) < self.used + len(ids):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.length[first:n] = size
        self.begin[first:n] = self.used + np.cumsum(size) - size
        self.flat[self.used : self.used + len(ids)] = ids
        self.used += len(ids)
        self.known = n
        return np.arange(first, n)

    def _learn(self, pieces: list[str], words: np.ndarray) -> np.ndarray:
        """Numbers of new pieces; those marked in ``words`` are a blank and letters."""
        number = np.zeros(len(pieces), np.int64)
        apart = [np.flatnonzero(~words)]
        at = np.flatnonzero(words)
        for k in range(0, len(at), 10_000):  # put together they split at the blanks again
            part = at[k : k + 10_000]
            ids = np.asarray(self.library.encode("".join([pieces[i] for i in part.tolist()]), add_special_tokens=False).ids, self.dtype)
            cut = np.flatnonzero(self.starts_word[ids])
            if len(cut) == len(part):
                number[part] = self._append(ids, np.diff(np.append(cut, len(ids))))
            else:
                apart.append(part)
        rest = np.concatenate(apart)
        for k in range(0, len(rest), 10_000):
            part = rest[k : k + 10_000]
            found = [e.ids for e in self.library.encode_batch_fast([pieces[i] for i in part.tolist()], add_special_tokens=False)]
            number[part] = self._append(np.array([x for ids in found for x in ids], self.dtype), np.fromiter(map(len, found), np.int64, len(found)))
        return number

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in a row, number of ids of each text)."""
        if not self.by_piece:
            found = [np.asarray(e.ids, self.dtype) for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]
            return np.concatenate([*found, np.zeros(0, self.dtype)]), np.array([len(x) for x in found], np.int64)
        if self.known > REMEMBERED:
            self._forget()
        joined = "".join(texts)
        if not joined:
            return np.zeros(0, self.dtype), np.zeros(len(texts), np.int64)
        cp = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
        text_end = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)))
        kind = self.kinds[cp]
        start = piece_edges(cp, kind, np.concatenate([[0], text_end[:-1]]))
        end = np.append(start[1:], len(cp))
        h = bs.span_hash(cp, start, end)
        slot = (h >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
        code = np.where(self.slot_hash[slot] == h, self.slot_piece[slot], -1).astype(np.int64)
        miss = np.flatnonzero(code < 0)
        if len(miss):
            new, at, back = np.unique(h[miss], return_index=True, return_inverse=True)
            s, e = start[miss[at]], end[miss[at]]
            words = (cp[s] == 0x20) & (kind[e - 1] == LETTER)
            number = self._learn([joined[i:j] for i, j in zip(s.tolist(), e.tolist(), strict=True)], words)
            code[miss] = number[back]
            put = (new >> np.uint64(64 - SLOT_BITS)).astype(np.int64)
            self.slot_hash[put], self.slot_piece[put] = new, number
        size = self.length[code]
        stop = np.cumsum(size)
        ids = self.flat[np.repeat(self.begin[code] - (stop - size), size) + np.arange(stop[-1])]
        edge = np.concatenate([[0], stop])[np.searchsorted(start, np.concatenate([[0], text_end]))]
        return ids, np.diff(edge)


_encoders: dict[str, Encoder] = {}


def encoder(vocabulary: str = VOCABULARY) -> Encoder:
    """One per Python worker."""
    if vocabulary not in _encoders:
        _encoders[vocabulary] = Encoder(vocabulary)
    return _encoders[vocabulary]


def with_end(ids: np.ndarray, counts: np.ndarray, end_id: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Append ``end_id`` to every document's ids."""
    return np.insert(ids, np.cumsum(counts), end_id), counts + 1
