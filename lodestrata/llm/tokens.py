"""Tokenizing with a public tokenizer file, each distinct white-space chunk once per worker.

A chunk is cut only where the tokenizer's own pre-tokenizer always cuts, so that ids of a text are the
ids of its chunks in a row; tests compare with encoding whole texts.
"""

from __future__ import annotations

import os
import re
import struct

import numpy as np
import pyarrow as pa

from .common import utf8_parts

CHUNK_LIMIT = 1_000_000  # cached chunks; about 200 bytes each
MARKS = '.,!?;:*%$&#|()[]{}-_=+/"'
_GLUED = re.compile(r"[,.](?=\s)(?<=[\W_][,.])(?<!\s[,.])")  # a comma or full stop that belongs to a run of marks
_ENCODERS: dict[tuple[str, str], "ChunkEncoder"] = {}

# Kinds of bytes. Latin letters of two bytes count as LETTER, white space beyond ASCII as WIDE.
MARK, LETTER, DIGIT, HIGH, SPACE, BLANK, WIDE = range(7)
_KIND = np.full(256, MARK, np.uint8)
_KIND[[*range(65, 91), *range(97, 123)]], _KIND[48:58], _KIND[128:], _KIND[32], _KIND[9:14] = LETTER, DIGIT, HIGH, SPACE, BLANK
_WIDE = [0xC285, 0xC2A0, 0xE19A80, *range(0xE28080, 0xE2808B), 0xE280A8, 0xE280A9, 0xE280AF, 0xE2819F, 0xE38080]
LATIN_END = "\u0250"
BETWEEN, BEFORE = 1, 2
#: for two kinds in a row, 8 * first + second: whether to cut between them, or before the first
_CUTS = np.zeros(64, np.uint8)
for _first in (MARK, LETTER, DIGIT, HIGH):
    _CUTS[[8 * _first + k for k in (SPACE, BLANK, WIDE)]] = BETWEEN
    _CUTS[8 * SPACE + _first], _CUTS[8 * BLANK + _first] = BEFORE, BEFORE | BETWEEN
_CUTS[[8 * LETTER + MARK, 8 * LETTER + DIGIT, 8 * DIGIT + MARK, 8 * DIGIT + LETTER]] = BETWEEN


def byte_cuts(offsets: np.ndarray, data: np.ndarray) -> np.ndarray:
    """Where the chunks of texts begin (kind 'byte'), and the end of the last; `offsets` begin at 0.

    Cuts are before a run of white space; before its last character, if text follows; after that, unless it is a
    space, which belongs to the text; and where letters or digits end at another kind of ASCII. A run with white
    space beyond ASCII goes whole with what follows.
    """
    n = len(data)
    cut = np.zeros(n + 1, bool)
    cut[offsets] = True
    if n > 1:
        kind = _KIND[data]
        at = np.flatnonzero(data[:-1] == 0xC3)
        at = at[(data[at + 1] != 0x97) & (data[at + 1] != 0xB7)]
        kind[at] = kind[at + 1] = LETTER
        at = np.flatnonzero((data == 0xC2) | ((data >= 0xE1) & (data <= 0xE3)))
        size = np.where(data[at] == 0xC2, 2, 3)
        at, size = at[at + size <= n], size[at + size <= n]
        code = (data[at].astype(np.int64) << 8) | data[at + 1]
        code = np.where(size == 2, code, (code << 8) | data[np.minimum(at + 2, n - 1)])
        wide = np.isin(code, _WIDE)
        at, size = at[wide], size[wide]
        kind[at] = kind[at + 1] = kind[at + size - 1] = WIDE
        flags = _CUTS[(kind[:-1] << 3) | kind[1:]]
        flags[offsets[(offsets > 0) & (offsets < n)] - 1] = 0
        if len(at):
            white = kind >= SPACE
            begins, lasts = np.flatnonzero(white & ~np.append(False, white[:-1])), np.flatnonzero(white[:-1] & ~white[1:])
            flags[lasts[np.isin(np.searchsorted(begins, lasts, "right"), np.searchsorted(begins, at, "right"))]] = 0
        cut[1:n] |= (flags & BETWEEN) > 0
        cut[: n - 1] |= (flags & BEFORE) > 0
    return np.flatnonzero(cut)


class ChunkEncoder:
    """kind 'word': white space is dropped by the tokenizer. kind 'byte': a space belongs to the next word."""

    def __init__(self, path: str, kind: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.kind, self.tokenizer = kind, Tokenizer.from_file(path)
        self.tokenizer.encode_special_tokens = True  # their strings are ordinary text
        self.bare: dict[str, bytes] = {"": b""}
        self.marks: dict[str, bytes] = {}
        if kind == "byte":
            self.merge, cut = self.tokenizer.model.tokenize, self.tokenizer.pre_tokenizer.pre_tokenize_str
            self.alphabet = {k: "".join(x for x, _ in cut(chr(k))) for k in (32, *range(128, ord(LATIN_END)))}

    def _learn(self, words: set[str]) -> None:
        """Adds the ids of new words. Both tokenizers always cut between a letter and trailing ASCII marks."""
        cache = self.bare
        new = words.difference(cache)
        plain, split = [w for w in new if w[-1:].isalpha()], []
        if len(plain) < len(new):
            for w in new:
                if not w[-1:].isalpha():
                    body = w.rstrip(MARKS)
                    if body and body[-1].isalpha():
                        split.append((w, body, w[len(body) :]))
                    else:
                        cache[w] = self._whole(w)
            marks = {m for _, _, m in split}.difference(self.marks)
            self.marks.update({m: self._whole(m) for m in marks})
            plain += {body for _, body, _ in split}.difference(cache, new)
        self._encode_plain(plain)
        for w, body, mark in split:
            cache[w] = cache[body] + self.marks[mark]

    def _whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()

    def _letters(self, word: str) -> bytes:
        """Latin letters, with or without a space before them, are one piece for the pre-tokenizer (kind 'byte'):
        they go to the tokenizer's model at once."""
        ids = [t.id for t in self.merge(word.translate(self.alphabet) if not word.isascii() else word.replace(" ", self.alphabet[32]))]
        return struct.pack(f"<{len(ids)}I", *ids)

    def _encode_plain(self, plain: list[str]) -> None:
        """Many words go through the tokenizer as one text, between marks of a known id."""
        cache = self.bare
        mark = "\x01" if self.kind == "word" else "\n"
        between = f" {mark} " if self.kind == "word" else mark
        mark_id = self.tokenizer.encode(mark, add_special_tokens=False).ids
        for lo in range(0, len(plain), 512):
            part = plain[lo : lo + 512]
            text = between.join(part)
            if text.count(mark) != len(part) - 1:
                for w in part:
                    cache[w] = self._whole(w)
                continue
            ids = np.array(self.tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")
            ends = np.append(np.flatnonzero(ids == mark_id[0]), len(ids))
            if len(mark_id) != 1 or len(ends) != len(part):
                raise ValueError("the tokenizer file doesn't keep the mark between chunks as one token")
            raw, at = ids.tobytes(), 0
            for w, end in zip(part, (ends * 4).tolist()):
                cache[w] = raw[at:end]
                at = end + 4

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        if self.kind == "byte":
            ids, ends = self.encode_bytes(pa.array(texts, pa.string()))
            raw, at = ids.tobytes(), [0, *(4 * ends).tolist()]
            return [raw[a:b] for a, b in zip(at, at[1:])]
        self._limit()
        return self._words(texts)

    def _limit(self) -> None:
        if len(self.bare) > CHUNK_LIMIT:
            self.bare = {"": b""}

    def _words(self, texts: list[str]) -> list[bytes]:
        parts = []
        for t in texts:
            if "\u03a3" not in t and "\u0130" not in t:  # their lower case depends on what surrounds them
                t = t.lower()
            t = t.replace("\n", " ")
            if not _GLUED.search(t):
                t = t.replace(", ", " , ").replace(". ", " . ")
            parts.append(t.split(" "))
        self._learn(set().union(*parts))
        get = self.bare.__getitem__
        return [b"".join(map(get, p)) for p in parts]

    def encode_bytes(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of a column of texts in a row, and where those of each text end (kind 'byte')."""
        self._limit()
        offsets, data = utf8_parts(texts)
        data, offsets = data[offsets[0] : offsets[-1]], offsets - offsets[0]
        cuts = byte_cuts(offsets, data)
        buffers = [None, pa.py_buffer(cuts.astype(np.int32)), pa.py_buffer(data)]
        chunks = pa.Array.from_buffers(pa.string(), len(cuts) - 1, buffers).dictionary_encode()
        words = chunks.dictionary.to_numpy(zero_copy_only=False).tolist()
        found = list(map(self.bare.get, words))
        new, plain = [k for k, ids in enumerate(found) if ids is None], []
        for w in map(words.__getitem__, new):
            body = w[w[0] == " " :]
            if body.isalpha() and (body.isascii() or max(body) < LATIN_END):
                self.bare[w] = self._letters(w)
            elif w.split() == [body]:
                plain.append(w)
            else:
                self.bare[w] = self._whole(w)
        if plain:
            self._encode_plain(plain)
        for k in new:
            found[k] = self.bare[words[k]]
        known = np.frombuffer(b"".join(found), "<u4")
        size = np.fromiter(map(len, found), np.int32, len(found)) >> 2
        which = chunks.indices.to_numpy()
        own = size[which]
        ends = np.cumsum(own, dtype=np.int32)
        at = np.repeat((np.cumsum(size, dtype=np.int32) - size)[which] - (ends - own), own)
        at += np.arange(len(at), dtype=np.int32)
        return known[at], np.append(0, ends)[np.searchsorted(cuts, offsets[1:])]


def encoder(path: str, kind: str) -> ChunkEncoder:
    """The worker's encoder for a tokenizer file; kept between tasks."""
    return _ENCODERS.setdefault((path, kind), None) or _ENCODERS.__setitem__((path, kind), ChunkEncoder(path, kind)) or _ENCODERS[path, kind]
