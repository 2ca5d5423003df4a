"""Token ids of whole texts by a public word vocabulary, with each distinct word of a step encoded once.

The vocabulary's pre-tokeniser never joins what white space parts, so the ids of a text are those of its space-parted
words in order. Words are cut and numbered in Arrow; distinct words of Latin letters are merged together in numpy, all
words of a step side by side; everything else (digits, signs, other scripts, special tokens) goes through the tokenizers
library. Nothing is kept of plain words, so a worker's memory is that of one step. tests/llm compares both ways with the
library's encoding of whole texts.
"""

from __future__ import annotations

import json
import os
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

VOCABULARY = "word_bpe_49k.json"
#: Words that a worker keeps of those that numpy does not merge; beyond it they are forgotten and learned anew.
KEPT_WORDS = 100_000

#: Latin letters that have their lower case and canonical form letter by letter (one capital I with a dot has not).
_PLAIN = "^[A-Za-zÀ-ÖØ-öø-įı-ɏ]+$"
_NONE = np.uint32(0xFFFFFFFF)
#: Signs after a word's letters: a run of them is a pre-token of its own (apostrophes and the brackets of special tokens are not).
_SIGNS = "!\"#$%&()*+,-./:;=?@[\\]^_`{}~"


def byte_letters() -> list[str]:
    """The letter by which a byte-level vocabulary writes each byte: itself where it prints, else one from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = iter(range(256, 512))
    return [chr(b if b in shown else next(others)) for b in range(256)]


class Merges:
    """A vocabulary's pair merges as a hash table, applied to many words at once."""

    SLOTS = 19
    SIDE = 20_000

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        vocab, suffix = model["vocab"], model["end_of_word_suffix"]
        letters = byte_letters()
        self.inner = np.array([vocab[x] for x in letters], np.uint32)
        self.last = np.array([vocab[x + suffix] for x in letters], np.uint32)
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        a, b = (np.array([vocab[p[k]] for p in pairs], np.uint32) for k in (0, 1))
        self.made = np.array([vocab[x + y] for x, y in pairs], np.uint32)
        keys = a << np.uint32(16) | b
        if max(vocab.values()) >= 1 << 16:
            raise ValueError("ids beyond 16 bits")
        self.keys = np.full(1 << self.SLOTS, _NONE, np.uint32)
        self.ranks = np.full(1 << self.SLOTS, _NONE, np.uint32)
        left, at = np.arange(len(keys)), self.slot(keys)
        while len(left):
            free = self.keys[at[left]] == _NONE
            own, first = np.unique(at[left[free]], return_index=True)
            took = left[free][first]
            self.keys[own], self.ranks[own] = keys[took], took
            left = np.setdiff1d(left, took)
            at[left] = (at[left] + 1) & (1 << self.SLOTS) - 1

    def slot(self, keys: np.ndarray) -> np.ndarray:
        return (keys * np.uint32(0x9E3779B1) >> np.uint32(32 - self.SLOTS)).astype(np.int64)

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The rank of each pair; the highest number where it is no merge."""
        key = a << np.uint32(16) | b
        at = self.slot(key)
        seen = self.keys[at]
        out = np.where(seen == key, self.ranks[at], _NONE)
        left = np.flatnonzero((seen != key) & (seen != _NONE))
        while len(left):
            at[left] = (at[left] + 1) & (1 << self.SLOTS) - 1
            seen = self.keys[at[left]]
            hit = seen == key[left]
            out[left[hit]] = self.ranks[at[left[hit]]]
            left = left[~hit & (seen != _NONE)]
        return out

    def encode(self, raw: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of words that are one pre-token each, one word after another, and how many each has.

        raw: the bytes of all words; size: how many each has. Words are merged side by side, some thousand at a time so that
        the arrays stay in the processor's cache.
        """
        ids, counts, ends = [], [], np.cumsum(size)
        for k in range(0, len(size), self.SIDE):
            own = size[k : k + self.SIDE]
            made = self._encode(raw[ends[k] - own[0] : ends[k + len(own) - 1]], own)
            ids.append(made[0])
            counts.append(made[1])
        return (np.concatenate(ids), np.concatenate(counts)) if ids else (np.zeros(0, np.uint32), np.zeros(0, np.int64))

    def _encode(self, raw: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        symbols = self.inner[raw]
        ends = np.cumsum(size)
        symbols[ends - 1] = self.last[raw[ends - 1]]
        word = np.repeat(np.arange(len(size), dtype=np.int32), size)
        # The rank of each symbol with the next one; none at the end of a word.
        rank = np.full(len(symbols), _NONE, np.uint32)
        rank[:-1] = self.rank(symbols[:-1], symbols[1:])
        rank[ends - 1] = _NONE
        done_symbols, done_words = [], []
        while len(symbols):
            start = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            best = np.minimum.reduceat(rank, start)
            count = np.diff(np.append(start, len(symbols)))
            over = best == _NONE
            if over.any():
                whole = np.repeat(over, count)
                done_symbols.append(symbols[whole])
                done_words.append(word[whole])
                go = ~whole
                symbols, word, rank = symbols[go], word[go], rank[go]
                best, count = best[~over], count[~over]
            if not len(symbols):
                break
            pick = np.flatnonzero(rank == np.repeat(best, count))
            # Of equal letters in a row, a pair begins at each second one.
            if len(pick) > 1:
                run = np.concatenate([[True], np.diff(pick) != 1])
                if not run.all():
                    first = np.maximum.accumulate(np.where(run, np.arange(len(pick)), 0))
                    pick = pick[(np.arange(len(pick)) - first) % 2 == 0]
            symbols[pick] = self.made[rank[pick]]
            keep = np.ones(len(symbols), bool)
            keep[pick + 1] = False
            symbols, word, rank = symbols[keep], word[keep], rank[keep]
            # Only the pairs on either side of a new symbol have another rank than before.
            at = pick - np.arange(len(pick))
            at = np.concatenate([at, at[at > 0] - 1])
            inside = at < len(symbols) - 1
            inside[inside] = word[at[inside]] == word[at[inside] + 1]
            rank[at[~inside]] = _NONE
            at = at[inside]
            rank[at] = self.rank(symbols[at], symbols[at + 1])
        symbols, word = np.concatenate(done_symbols), np.concatenate(done_words)
        return symbols[np.argsort(word, kind="stable")], np.bincount(word, minlength=len(size))


def gathered(pool: np.ndarray, first: np.ndarray, size: np.ndarray) -> np.ndarray:
    """The runs pool[first : first + size], one after another."""
    ends = np.cumsum(size)
    total = int(ends[-1]) if len(ends) else 0
    return pool[np.repeat(first - ends + size, size) + np.arange(total)]


def bytes_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of a large string column without nulls, and where each value begins (and the last one ends)."""
    _, offsets, data = texts.buffers()
    at = np.frombuffer(offsets, np.int64)[texts.offset : texts.offset + len(texts) + 1]
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), at


def strings(raw: np.ndarray, size: np.ndarray) -> pa.Array:
    at = np.concatenate([[0], np.cumsum(size)]).astype(np.int64)
    return pa.Array.from_buffers(pa.large_string(), len(size), [None, pa.py_buffer(at), pa.py_buffer(np.ascontiguousarray(raw))])


class WordIds:
    """Encodes columns of text. What it keeps from call to call is bounded: ids of words that numpy does not merge."""

    def __init__(self, path: str | None = None, kept: int = KEPT_WORDS):
        from driftcontrast import _tokenizer_assets
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        path = path or _tokenizer_assets.path(VOCABULARY)
        self.library, self.merges = Tokenizer.from_file(path), Merges(path)
        self.kept, self.known = kept, {}

    def by_library(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of words by the library, and how many each has."""
        words = words.to_numpy(zero_copy_only=False).tolist()
        new = [w for w in words if w not in self.known]
        if len(self.known) + len(new) > self.kept:
            self.known, new = {}, words
        for w, e in zip(new, self.library.encode_batch_fast(new, add_special_tokens=False), strict=True):
            self.known[w] = np.array(e.ids, np.uint32)
        found = [self.known[w] for w in words]
        return np.concatenate([np.zeros(0, np.uint32), *found]), np.fromiter(map(len, found), np.int64, len(found))

    def word_ids(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of distinct words, one word after another, and how many each has.

        Signs at the end of a word are a pre-token of their own; what stands before them is merged in numpy where it is of
        plain letters. Lower case and the distinct ones of those come from Arrow.
        """
        stem = pc.ascii_rtrim(words, _SIGNS)
        plain = pc.match_substring_regex(stem, _PLAIN).to_numpy(zero_copy_only=False)
        pools, first, size = [], np.zeros((2, len(words)), np.int64), np.zeros((2, len(words)), np.int64)
        base = 0

        def put(part: int, rows: np.ndarray, number: np.ndarray, ids: np.ndarray, count: np.ndarray) -> None:
            nonlocal base
            first[part, rows] = base + (np.cumsum(count) - count)[number]
            size[part, rows] = count[number]
            pools.append(ids)
            base += len(ids)

        rows = np.flatnonzero(plain)
        if len(rows):
            low = pc.utf8_lower(stem.take(pa.array(rows))).dictionary_encode()
            raw, at = bytes_of(low.dictionary)
            put(0, rows, low.indices.to_numpy(), *self.merges.encode(raw[at[0] : at[-1]], np.diff(at)))
        raw, at = bytes_of(words)
        tail = np.where(plain, np.diff(at) - np.diff(bytes_of(stem)[1]), 0)
        rows = np.flatnonzero(tail)
        if len(rows):
            signs = strings(gathered(raw, at[rows + 1] - tail[rows], tail[rows]), tail[rows]).dictionary_encode()
            put(1, rows, signs.indices.to_numpy(), *self.by_library(signs.dictionary))
        rows = np.flatnonzero(~plain)
        if len(rows):
            put(0, rows, np.arange(len(rows)), *self.by_library(words.take(pa.array(rows))))
        pool = np.concatenate([np.zeros(0, np.uint32), *pools])
        return gathered(pool, first.T.ravel(), size.T.ravel()), size.sum(0)

    def encode_column(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts one after another, and where each text begins (and the last one ends). Null has none.

        Words are cut and numbered in Arrow, each distinct one is encoded once, and ids are gathered in numpy. Only ASCII
        white space is cut here; other white space stays inside a word, for the library.
        """
        cut = pc.ascii_split_whitespace(texts.cast(pa.large_string()).fill_null(""))
        numbered = cut.flatten().dictionary_encode()
        number = numbered.indices.to_numpy(zero_copy_only=False)
        pool, size = self.word_ids(numbered.dictionary)
        each = size[number]
        ids = gathered(pool, (np.cumsum(size) - size)[number], each)
        offsets = cut.offsets.to_numpy()
        return ids, np.concatenate([[0], np.cumsum(each)])[offsets - offsets[0]]

    def encode(self, texts: list[str]) -> list[bytes]:
        ids, at = self.encode_column(pa.array(texts, pa.large_string()))
        return [ids[a:b].tobytes() for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


@lru_cache(maxsize=1)
def word_ids(path: str | None = None, kept: int = KEPT_WORDS) -> WordIds:
    """This process's encoder: a worker keeps it from task to task."""
    return WordIds(path, kept)
