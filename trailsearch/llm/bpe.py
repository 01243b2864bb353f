"""Byte-level BPE on a public vocabulary file: pre-tokens, exact merging, whole-token proof, decoding.

The vocabulary is a parameter (name of a file of the installed public tokenizers) and is loaded once per Python
worker; it is never copied, trained or broadcast. Everything here is checked against the tokenizers library.
"""

from __future__ import annotations

import functools
import heapq
import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import regex

VOCABULARY = "byte_bpe_50k.json"

#: The byte-level pre-token pattern, as the vocabulary's library applies it.
PRE_TOKEN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"

#: A blank between two characters that are no blanks: no pre-token crosses the place before it.
BETWEEN = re.compile(r"(?<=\S) (?=\S)")
#: Below this character both tables agree.
LATE = re.compile("[\u0530-\U0010ffff]")
BLANKS = re.compile(r"\s | \s")
#: Pre-tokens longer than this many bytes are merged by heap.
LONG = 96


NONE, SLOTS = 1 << 30, 1 << 19


def slot(pair: np.ndarray) -> np.ndarray:
    return ((pair.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(45)).astype(np.int64)


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in the vocabulary file."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    extra = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(extra)) for b in range(256)]


class ByteBPE:
    def __init__(self, name: str = VOCABULARY):
        from trailsearch import _tokenizer_assets

        with open(_tokenizer_assets.path(name), encoding="utf-8") as f:
            spec = json.load(f)
        letters = byte_letters()
        of = {c: b for b, c in enumerate(letters)}
        raw = {token: bytes(of[c] for c in token) for token in spec["model"]["vocab"]}
        self.ids = {raw[t]: i for t, i in spec["model"]["vocab"].items()}
        self.letter = [self.ids[bytes([b])] for b in range(256)]
        self.ranks, self.merged = {}, []  # (left id, right id) in one number -> rank; rank -> id
        for rank, pair in enumerate(spec["model"]["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.ranks[self.ids[raw[a]] << 20 | self.ids[raw[b]]] = rank
            self.merged.append(self.ids[raw[a] + raw[b]])
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.split_special = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.bytes_of = {i: b for b, i in self.ids.items()} | {i: t.encode() for t, i in self.special.items()}
        self.slots = None
        self.found = regex.compile(PRE_TOKEN).findall

    def pre_tokens(self, text: str) -> list[str]:
        """Texts with letters newer than this Python's tables go through the library, whose tables decide."""
        if not text.isascii() and LATE.search(text) and any(unicodedata.category(c) == "Cn" for c in text):
            from tokenizers.pre_tokenizers import ByteLevel

            return [text[a:b] for _, (a, b) in ByteLevel(add_prefix_space=False, use_regex=True).pre_tokenize_str(text)]
        return self.found(text)

    def merge(self, word: bytes) -> list[int]:
        """Ids of one pre-token: always the pair of lowest rank first, the leftmost at ties."""
        ids = [self.letter[b] for b in word]
        if len(ids) > LONG:
            return self._merge_long(ids)
        rank_of, none = self.ranks.get, len(self.ranks)
        ranks = [rank_of(a << 20 | b, none) for a, b in zip(ids, ids[1:])]  # noqa: B905
        while ranks and (least := min(ranks)) < none:
            i = ranks.index(least)
            ids[i : i + 2] = [self.merged[least]]
            del ranks[i]
            if i:
                ranks[i - 1] = rank_of(ids[i - 1] << 20 | ids[i], none)
            if i < len(ranks):
                ranks[i] = rank_of(ids[i] << 20 | ids[i + 1], none)
        return ids

    def _merge_long(self, ids: list[int]) -> list[int]:
        """The same with a heap of pairs over a linked list: n log n for very long pre-tokens."""
        n, ranks = len(ids), self.ranks
        after, before, gone = list(range(1, n + 1)), list(range(-1, n - 1)), [False] * n
        heap = [(ranks[p], i) for i in range(n - 1) if (p := ids[i] << 20 | ids[i + 1]) in ranks]
        heapq.heapify(heap)
        while heap:
            rank, i = heapq.heappop(heap)
            if gone[i] or (j := after[i]) >= n or ranks.get(ids[i] << 20 | ids[j]) != rank:
                continue
            ids[i], gone[j], after[i] = self.merged[rank], True, after[j]
            if after[i] < n:
                before[after[i]] = i
                if (p := ids[i] << 20 | ids[after[i]]) in ranks:
                    heapq.heappush(heap, (ranks[p], i))
            if before[i] >= 0 and (p := ids[before[i]] << 20 | ids[i]) in ranks:
                heapq.heappush(heap, (ranks[p], before[i]))
        return [x for x, done in zip(ids, gone, strict=True) if not done]

    def _table(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Ranks of pairs for arrays: open addressing (pair, rank) at a tenth of its load, and all pairs of bytes."""
        if self.slots is None:
            pairs, ranks = np.fromiter(self.ranks, np.int64), np.fromiter(self.ranks.values(), np.int32)
            keys, values = np.full(SLOTS, -1, np.int64), np.full(SLOTS, NONE, np.int32)
            at, left = slot(pairs), np.arange(len(pairs))
            while len(left):
                free = keys[at[left]] < 0
                keys[at[left[free]]] = pairs[left[free]]
                values[at[left[free]]] = ranks[left[free]]
                left = left[keys[at[left]] != pairs[left]]
                at[left] = (at[left] + 1) & (SLOTS - 1)
            self.slots = keys, values, np.array(self.merged, np.int32)
        return self.slots

    def ranks_of(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        keys, values, _ = self._table()
        pair = a.astype(np.int64) << 20 | b
        pair[(a < 0) | (b < 0)] = -2
        at = slot(pair)
        found = keys[at]
        out = np.where(found == pair, values[at], NONE)
        open_ = np.flatnonzero((found != pair) & (found >= 0) & (pair >= 0))
        while len(open_):
            at[open_] = (at[open_] + 1) & (SLOTS - 1)
            found = keys[at[open_]]
            hit = found == pair[open_]
            out[open_[hit]] = values[at[open_[hit]]]
            open_ = open_[~hit & (found >= 0)]
        return out

    def merge_many(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """`merge` for many words at once: (all ids in a row, ids per word). All words take each step together."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        data = np.frombuffer(b"".join(words), np.uint8)
        begin = np.cumsum(sizes) - sizes
        letter = np.array(self.letter, np.int32)
        counts = np.zeros(len(words), np.int64)
        done: list[tuple[np.ndarray, np.ndarray]] = []  # (words, rows of ids padded by -1)
        least = 0
        for most in (8, 12, 16, 24, 40):
            pick = np.flatnonzero((sizes > least) & (sizes <= most))
            least = most
            for part in np.array_split(pick, max(1, len(pick) // 50_000)):
                if len(part):
                    column = np.arange(most)
                    inside = column < sizes[part, None]
                    ids = np.where(inside, letter[data[np.minimum(begin[part, None] + column, len(data) - 1)]], -1)
                    done.append((part, self._steps(ids)))
        for i in np.flatnonzero(sizes > least).tolist():
            done.append((np.array([i]), np.array([self.merge(words[i])], np.int32)))
        for part, ids in done:
            counts[part] = (ids >= 0).sum(1)
        at = np.cumsum(counts) - counts
        out = np.zeros(int(counts.sum()), np.int32)
        for part, ids in done:
            row, column = np.nonzero(ids >= 0)
            out[at[part][row] + column] = ids[row, column]
        return out, counts

    def _steps(self, ids: np.ndarray) -> np.ndarray:
        merged = self._table()[2]
        n, width = ids.shape
        ranks = np.full((n, width), NONE, np.int32)
        ranks[:, :-1] = self.ranks_of(ids[:, :-1].ravel(), ids[:, 1:].ravel()).reshape(n, width - 1)
        live, column = np.arange(n), np.arange(width)
        out = ids
        while len(live):
            at = ranks.argmin(1)
            rank = ranks[np.arange(len(live)), at]
            go = rank < NONE
            if not go.all():
                out[live[~go]] = ids[~go]
                live, ids, ranks, at, rank = live[go], ids[go], ranks[go], at[go], rank[go]
                if not len(live):
                    break
            row = np.arange(len(live))
            behind = column[None, :-1] > at[:, None]
            ids = np.concatenate((np.where(behind, ids[:, 1:], ids[:, :-1]), np.full((len(live), 1), -1, np.int32)), 1)
            ranks = np.concatenate((np.where(behind, ranks[:, 1:], ranks[:, :-1]), np.full((len(live), 1), NONE, np.int32)), 1)
            ids[row, at] = merged[rank]
            after = np.where(at + 1 < width, ids[row, np.minimum(at + 1, width - 1)], -1)
            ranks[row, at] = self.ranks_of(ids[row, at], after)
            left = np.flatnonzero(at > 0)
            ranks[left, at[left] - 1] = self.ranks_of(ids[left, at[left] - 1], ids[left, at[left]])
        return out

    def whole(self) -> dict[str, int]:
        """The vocabulary strings that, alone, are one pre-token and merge into their own single id (the proof)."""
        out = {}
        for raw, i in self.ids.items():
            try:
                text = raw.decode()
            except UnicodeDecodeError:
                continue
            if self.pre_tokens(text) == [text] and self.merge(raw) == [i]:
                out[text] = i
        return out

    def pieces(self, text: str) -> list[str]:
        """Cuts a text where no pre-token crosses; each piece but the first begins behind a dropped blank."""
        return BETWEEN.split(text) if BLANKS.search(text) else text.split(" ")

    def runs(self, text: str) -> list[str]:
        """The stretches between special strings, with these in between at odd places."""
        return self.split_special.split(text) if self.split_special else [text]

    def decode(self, ids) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")


@functools.lru_cache(2)
def vocabulary(name: str = VOCABULARY) -> ByteBPE:
    return ByteBPE(name)


@functools.lru_cache(2)
def whole_tokens(name: str = VOCABULARY) -> dict[str, int]:
    return vocabulary(name).whole()


def groups(texts: list[str], limit: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Ranges of whole texts of about `limit` characters."""
    first, size = 0, 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= limit:
            yield first, i + 1
            first, size = i + 1, 0
    if first < len(texts):
        yield first, len(texts)


#: Pieces that a task remembers from one group of texts to the next; beyond that it starts anew.
REMEMBERED = 160_000


def each_text(texts: list[str], bpe: ByteBPE, many, special, memory: dict) -> Iterator[list]:
    """For each text the list of what `many` gives for its pieces; each group of texts looks its new pieces up at once.

    many(list of pieces) -> list of values; special(string) -> value; memory: piece behind a blank -> value, bounded.
    """
    for a, b in groups(texts):
        split, heads, tails = [], set(), set()
        for text in texts[a:b]:
            runs = bpe.runs(text) if "<|" in text else [text]
            cut = [run if k % 2 else bpe.pieces(run) if run else [] for k, run in enumerate(runs)]
            for x in cut[::2]:
                heads.update(x[:1])
                tails.update(x)  # a first piece may be needed in the middle too
            split.append(cut)
        first = list(heads - {""})
        first = dict(zip(first, many(first), strict=True))
        if len(memory) > REMEMBERED:
            memory.clear()
        later = list(tails.difference(memory))
        memory.update(zip(later, many([" " + x for x in later]), strict=True))
        del later, tails
        get = memory.__getitem__
        for cut in split:
            if len(cut) == 1 and cut[0]:
                out = list(map(get, cut[0]))
                out[:1] = [first[cut[0][0]]] if cut[0][0] else []
            else:
                out = []
                for k, x in enumerate(cut):
                    if k % 2:
                        out.append(special(x))
                    elif x:
                        out += [first[x[0]]] if x[0] else []  # nothing stands before a leading blank
                        out.extend(map(get, x[1:]))
            yield out


def pre_tokens_of(pieces: list[str], bpe: ByteBPE) -> tuple[list[str], np.ndarray | None]:
    """All pre-tokens of the pieces in a row, and how many each piece has (None: one each)."""
    out, counts, find = [], [], bpe.pre_tokens
    for p in pieces:
        if p[1:].isalpha() and p[0] == " " and not LATE.search(p):
            out.append(p)
            counts.append(1)
        else:
            found = find(p)
            out += found
            counts.append(len(found))
    return out, None if len(out) == len(pieces) else np.array(counts)
