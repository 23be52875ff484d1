"""The ids of many words at once, for a lower-casing BPE vocabulary with word ends.

All words of a batch are merged in step: an array holds their symbols, a hash table gives the rank of each
neighbouring pair, and every round merges the best (then leftmost) pair of every word that has one.  That is
the merge order of the tokenizer library, which stays the reference: words outside plain Latin, special
tokens and very long words go to it, and tests compare the two."""

from __future__ import annotations

import json
import os

import numpy as np
import regex

#: fixed values: the pre-tokenizer's pattern, as the vocabulary file states it
PATTERN = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
_PLAIN = regex.compile(r"[\x21-\x7e¡-įı-ɏ]+")
_LONGEST = 48
#: words merged in step; bounds the memory of a round
_ROWS = 12_000
_NONE = np.int32(2**31 - 1)
_BITS = 18


def byte_symbols() -> list[str]:
    """The printable stand-in of each byte: itself where printable, else the next free code point from 256 on."""
    out, free = [], 256
    for b in range(256):
        printable = 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255
        out.append(chr(b if printable else free))
        free += not printable
    return out


class BulkBpe:
    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        vocab, suffix, symbols = model["vocab"], model["end_of_word_suffix"], byte_symbols()
        self.inner = np.array([vocab[s] for s in symbols], np.int32)
        self.last = np.array([vocab[s + suffix] for s in symbols], np.int32)
        self.keys, self.rank = np.full(1 << _BITS, -1, np.int64), np.full(1 << _BITS, _NONE)
        self.made = np.zeros(len(model["merges"]), np.int32)
        self.probes = 1
        for r, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            key, probe = vocab[a] << 17 | vocab[b], 1
            slot = int(self._slot(np.array([key], np.int64))[0])
            while self.keys[slot] >= 0:
                slot, probe = (slot + 1) & ((1 << _BITS) - 1), probe + 1
            self.keys[slot], self.rank[slot], self.made[r] = key, r, vocab[a + b]
            self.probes = max(self.probes, probe)

    @staticmethod
    def _slot(key: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - _BITS)).astype(np.int64)

    def _find(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair of symbols; pairs with -1 (no symbol) have none."""
        key = left.astype(np.int64) << 17 | right
        slot = self._slot(key)
        have = self.keys[slot]
        out = np.where((have == key) & (right >= 0), self.rank[slot], _NONE)
        todo = np.flatnonzero((have >= 0) & (have != key) & (right >= 0))
        for step in range(1, self.probes):
            if not len(todo):
                break
            s = (slot[todo] + step) & ((1 << _BITS) - 1)
            have = self.keys[s]
            hit = have == key[todo]
            out[todo[hit]] = self.rank[s[hit]]
            todo = todo[(have >= 0) & ~hit]
        return out

    def _merge(self, symbols: np.ndarray) -> np.ndarray:
        """Rows of symbols of one length -> the same after all merges, -1 behind the end."""
        n, length = symbols.shape
        if length < 2 or not n:
            return symbols
        active, columns = np.arange(n), np.arange(length)
        s = symbols.copy()
        rank = self._find(s[:, :-1].ravel(), s[:, 1:].ravel()).reshape(n, length - 1)
        while True:
            at = rank.argmin(axis=1)
            best = rank[np.arange(len(s)), at]
            go = best != _NONE
            if not go.all():
                symbols[active[~go]] = s[~go]
                s, rank, active, at, best = s[go], rank[go], active[go], at[go], best[go]
            if not len(active):
                return symbols
            rows = np.arange(len(s))
            shift = columns[None, :] + (columns[None, :] > at[:, None])
            s = np.take_along_axis(np.concatenate([s, np.full((len(s), 1), -1, s.dtype)], axis=1), shift, axis=1)
            s[rows, at] = self.made[best]
            shift = columns[None, :-1] + (columns[None, :-1] >= at[:, None])
            rank = np.take_along_axis(np.concatenate([rank, np.full((len(s), 1), _NONE)], axis=1), shift, axis=1)
            # only the pairs on both sides of the merged one are new
            inner = np.minimum(at, length - 2)
            rank[rows, inner] = self._find(s[rows, inner], s[rows, inner + 1])
            before = rows[at > 0]
            rank[before, at[before] - 1] = self._find(s[before, at[before] - 1], s[before, at[before]])

    def _pretokens(self, tokens: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids in turn, ids per pretoken) of byte strings, by length so that rows need no padding."""
        sizes = np.fromiter(map(len, tokens), np.int64, len(tokens))
        counts = np.zeros(len(tokens), np.int64)
        parts, order = [], []
        for length in np.unique(sizes).tolist():
            rows = np.flatnonzero(sizes == length)
            for a in range(0, len(rows), _ROWS):
                some = rows[a : a + _ROWS]
                raw = np.frombuffer(b"".join([tokens[i] for i in some.tolist()]), np.uint8).reshape(-1, length)
                symbols = self.inner[raw]
                symbols[:, -1] = self.last[raw[:, -1]]
                symbols = self._merge(symbols)
                counts[some] = (symbols >= 0).sum(axis=1)
                parts.append(symbols[symbols >= 0])
                order.append(some)
        if not parts:
            return np.zeros(0, np.uint32), counts
        flat, by = np.concatenate(parts).astype(np.uint32), np.concatenate(order)
        begins = np.empty(len(tokens), np.int64)
        begins[by] = np.cumsum(counts[by]) - counts[by]
        return flat[_spans(begins, counts)], counts

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids in turn, number of ids of each word) of words without white space."""
        number: dict[bytes, int] = {}
        at, per_word, odd = [], np.zeros(len(words), np.int64), []
        for i, w in enumerate(words):
            if len(w) > _LONGEST:
                odd.append(i)
                continue
            if w.isascii() and w.isalpha():
                pieces = [w.lower()]
            elif _PLAIN.fullmatch(w) and "<|" not in w:
                pieces = PATTERN.findall(w.lower())
            else:
                odd.append(i)
                continue
            at += [number.setdefault(p.encode(), len(number)) for p in pieces]
            per_word[i] = len(pieces)
        ids, sizes = self._pretokens(list(number))
        index = np.array(at, np.int64)
        begins = np.cumsum(sizes) - sizes
        flat = ids[_spans(begins[index], sizes[index])] if len(index) else ids[:0]
        ends = np.cumsum(per_word)
        marks = np.concatenate([[0], np.cumsum(sizes[index])]) if len(index) else np.zeros(1, np.int64)
        counts = marks[ends] - marks[ends - per_word]
        if not odd:
            return flat, counts
        begins = np.cumsum(counts) - counts
        each = [np.array(e.ids, np.uint32) for e in self.tokenizer.encode_batch_fast([words[i] for i in odd], add_special_tokens=False)]
        begins[odd] = len(flat) + np.cumsum([0, *map(len, each)])[:-1]
        counts[odd] = [len(e) for e in each]
        flat = np.concatenate([flat, *each])
        return flat[_spans(begins, counts)], counts


def _spans(begins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Indices of runs, one after the other."""
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(ends) else 0
    return np.repeat(begins - (ends - sizes), sizes) + np.arange(total)
