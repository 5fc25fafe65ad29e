"""Public tokenizers over whole texts, with results exactly as their library gives them."""

from __future__ import annotations

import hashlib
import re
import unicodedata
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex

CACHE_WORDS = 400_000


def path(name: str) -> str:
    from keysplit import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=8)
def version(name: str) -> str:
    """Digest of the tokenizer file: what a stored count is valid for."""
    with open(path(name), "rb") as f:
        return hashlib.sha256(f.read()).hexdigest()


@lru_cache(maxsize=4)
def library(name: str):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(path(name))


class Counts:
    """Token counts under a byte-level BPE.

    The same vocabulary as ranks gives the same tokens several times faster; texts that hold one of the
    tokenizer's special strings go to the library itself.
    """

    def __init__(self, name: str):
        import tiktoken

        self.tok = library(name)
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        special = set(self.special)
        to_byte = _bytes_of_chars()
        ranks = {bytes(to_byte[c] for c in w): i for w, i in self.tok.get_vocab(with_added_tokens=False).items() if w not in special}
        from keysplit import _tokenizer_assets

        self.fast = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def count(self, text: str) -> int:
        if any(s in text for s in self.special):
            return len(self.tok.encode(text, add_special_tokens=False).ids)
        return len(self.fast.encode_ordinary(text))


def _bytes_of_chars() -> dict[str, int]:
    """The printable stand-ins of byte-level vocabularies: printable Latin-1 stands for itself, the rest follows from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class WordIds:
    """Token ids under a BPE with word ends that drops white space: each distinct word of a slice is encoded once.

    Words of Latin letters and signs are cut, and merged over byte ranks in which a space, never part of a
    word, stands for the end of a word; all others, and special strings, go to the library. New words are
    encoded many at a time, a line feed after each.
    """

    END = b" "
    SIMPLE = re.compile(r"[\x21-\x7e\xa1-\u024f]+")
    CUT = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|\p{L}+|\p{N}|[^\s\p{L}\p{N}]+")

    def __init__(self, name: str):
        import json

        import tiktoken

        self.tok = library(name)
        with open(path(name), encoding="utf-8") as f:
            model = json.load(f)["model"]
        to_byte = _bytes_of_chars()

        def raw(piece: str) -> bytes:
            closed = piece.endswith("</w>")
            return bytes(to_byte[c] for c in (piece[:-4] if closed else piece)) + (self.END if closed else b"")

        ranks = {bytes([b]): b for b in range(256)} | {bytes([b]) + self.END: 256 + b for b in range(256) if b != self.END[0]}
        for pair in model["merges"]:
            left, right = pair.split(" ") if isinstance(pair, str) else pair
            ranks.setdefault(raw(left) + raw(right), len(ranks) + 1)
        self.fast = tiktoken.Encoding(name, pat_str=r"[^ \n]+ |\n", mergeable_ranks=ranks, special_tokens={})
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        self.id_of = np.full(max(ranks.values()) + 1, -1, np.int64)
        for piece, i in model["vocab"].items():
            if piece not in self.special and (r := ranks.get(raw(piece))) is not None:
                self.id_of[r] = i
        self.ends_sentence = np.zeros(max(model["vocab"].values()) + 1, bool)
        for piece, i in model["vocab"].items():
            if piece.endswith("</w>") and piece[-5:-4] in {".", "!", "?"}:
                self.ends_sentence[i] = True
        self._clear()

    def _clear(self) -> None:
        self.index: dict[str, int] = {}
        self.pool, self.used = np.empty(1 << 20, "<u4"), 0
        self.start, self.size = np.empty(1 << 16, np.int64), np.empty(1 << 16, np.int64)

    def _add(self, words: list[str]) -> None:
        """Encodes new words into the pool."""
        line, plain, odd = [], [], []
        for w in words:
            if not self.SIMPLE.fullmatch(w) or "<|" in w:
                odd.append(w)
                continue
            low = (w if w.isascii() else unicodedata.normalize("NFC", w)).lower()
            line.append(low + " \n" if low.isalpha() else "".join(p + " " for p in self.CUT.findall(low)) + "\n")
            plain.append(w)
        if plain:
            ranks = np.array(self.fast.encode_ordinary("".join(line)), np.int64)
            ends = np.flatnonzero(ranks == 10)
            self._store(plain, self.id_of[np.delete(ranks, ends)], np.diff(np.concatenate([[-1], ends])) - 1)
        for w in odd:
            got = self.tok.encode(w, add_special_tokens=False).ids
            self._store([w], np.array(got, np.int64), np.array([len(got)]))

    def _store(self, words: list[str], flat: np.ndarray, sizes: np.ndarray) -> None:
        n = len(self.index)
        while self.used + len(flat) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.empty_like(self.pool)])
        while n + len(words) > len(self.start):
            self.start, self.size = (np.concatenate([x, np.empty_like(x)]) for x in (self.start, self.size))
        self.pool[self.used : self.used + len(flat)] = flat
        self.start[n : n + len(words)] = self.used + np.cumsum(sizes) - sizes
        self.size[n : n + len(words)] = sizes
        self.used += len(flat)
        self.index.update(zip(words, range(n, n + len(words)), strict=True))

    def ids(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts, one after the other, and the number of each text's ids."""
        if len(self.index) > CACHE_WORDS:
            self._clear()
        words = pc.ascii_split_whitespace(pc.fill_null(pc.cast(texts, pa.large_string()), ""))
        sizes = pc.list_value_length(words).to_numpy()
        coded = pc.dictionary_encode(words.flatten())
        if not len(coded):
            return np.empty(0, "<u4"), np.zeros(len(texts), np.int64)
        distinct, index = coded.dictionary.to_pylist(), self.index
        if new := [w for w in distinct if w and w not in index]:
            self._add(new)
        at = np.fromiter((index[w] if w else -1 for w in distinct), np.int64, len(distinct))
        k = at[coded.indices.to_numpy()]
        n = np.where(k >= 0, self.size[k], 0)
        ends = np.cumsum(n)
        flat = self.pool[np.repeat(self.start[k] - ends + n, n) + np.arange(ends[-1])]
        upto = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(sizes)])]
        return flat, np.diff(upto)


def ids_crc(ids: np.ndarray) -> int:
    return zlib.crc32(np.ascontiguousarray(ids, "<u4").tobytes())


@lru_cache(maxsize=2)
def shared_ids(name: str) -> WordIds:
    """One per worker process: its words outlive a task."""
    return WordIds(name)


@lru_cache(maxsize=2)
def shared_counts(name: str) -> Counts:
    return Counts(name)
