"""A run-length compressed Burrows-Wheeler index of many short strings, and matching statistics against it.

The index keeps, for each run of equal letters in the transform, where it starts, how many such letters came before, and the text positions of its first
and last row. A pattern is read from its right end: while the row's run has the next letter, one step follows the
mapping; else the walk jumps to the end of the run above or the start of the run below with that letter, whichever matches longer, and takes its sampled position.
Patterns walk side by side, one step of numpy for all.
"""

from __future__ import annotations

import numpy as np


def lay(strings: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Strings in a row, each with a 0 behind (letters are bytes + 1); and where each begins."""
    lens = np.array([len(s) for s in strings], np.int64)
    flat = np.frombuffer(b"\0".join(strings) + b"\0", np.uint8).astype(np.int16) + 1
    ends = np.cumsum(lens + 1) - 1
    flat[ends] = 0
    return flat, np.concatenate([[0], ends[:-1] + 1])


def dense(key: np.ndarray) -> np.ndarray:
    order = np.argsort(key)
    s = key[order]
    rank = np.empty(len(key), np.int64)
    rank[order] = np.cumsum(np.concatenate([[0], s[1:] != s[:-1]]))
    return rank


class Ranks:
    """Ranks of all suffixes by their first 8, 16, 32, ... letters; what follows a string's end doesn't count."""

    def __init__(self, text: np.ndarray):
        n = len(text)
        ends = np.flatnonzero(text == 0)
        self.room = ends[np.searchsorted(ends, np.arange(n))] - np.arange(n)  # letters before the end
        key = np.zeros(n, np.uint64)
        for i in range(6):
            shifted = np.zeros(n, np.uint64)
            shifted[: n - i] = text[i:]
            key = (key << np.uint64(9)) | np.where(self.room > i, shifted, 0).astype(np.uint64)
        self.n, self.size, self.rank = n, 6, dense(key)

    def pair(self, offset: int) -> np.ndarray:
        """Key of the first `size + (offset of the second half)` letters."""
        second = np.zeros(self.n, np.int64)
        second[: self.n - offset] = self.rank[offset:] + 1
        return self.rank * (self.n + 1) + np.where(self.room >= offset, second, 0)

    def grow(self, most: int) -> None:
        """Doubles while twice the size is `most` at most."""
        while 2 * self.size <= most:
            self.rank, self.size = dense(self.pair(self.size)), 2 * self.size

    def classes(self, length: int) -> np.ndarray:
        """Equal for positions whose next `length` letters are equal (size must be half of it at least)."""
        return self.pair(length - self.size)


def first_seen(text: np.ndarray, length: int) -> tuple[np.ndarray, Ranks]:
    """For each position: does its string of `length` letters begin at an earlier one too? Positions with less room: no."""
    ranks = Ranks(text)
    ranks.grow(length)
    ok = np.flatnonzero(ranks.room >= length)
    out = np.zeros(len(text), bool)
    if len(ok):
        first, back = np.unique(ranks.classes(length)[ok], return_index=True, return_inverse=True)[1:]
        out[ok] = first[back] != np.arange(len(ok))
    return out, ranks


class RunIndex:
    def __init__(self, text: np.ndarray, ranks: Ranks):
        n = len(text)
        while ranks.size < int(ranks.room.max(initial=0)) + 1:
            ranks.rank, ranks.size = dense(ranks.pair(ranks.size)), 2 * ranks.size
        # suffixes alike up to their ends follow each other as they stand, as if ends were letters in order
        rows = np.argsort(ranks.rank * (n + 1) + np.arange(n))
        before = text[rows - 1]
        starts = np.flatnonzero(np.concatenate([[True], before[1:] != before[:-1]]))
        sizes = np.diff(np.append(starts, n))
        heads = before[starts].astype(np.int64)
        self.text, self.n = text, n
        order = np.argsort(heads, kind="stable")
        self.head, self.start, self.size = heads[order], starts[order], sizes[order]
        total = np.cumsum(self.size) - self.size
        counts = np.bincount(text, minlength=258)
        self.base = np.cumsum(counts) - counts
        # letters of this kind before the run
        self.seen = total - self.base[self.head]
        self.key = self.head * (n + 1) + self.start
        self.first, self.last = rows[self.start], rows[self.start + self.size - 1]

    def extension(self, at: np.ndarray, patterns: np.ndarray, col: int, which: np.ndarray) -> np.ndarray:
        """Letters that text from `at` and patterns from column `col` have in common; a pattern's padding (-1) ends it."""
        width = patterns.shape[1] - col
        if not width:
            return np.zeros(len(at), np.int64)
        idx = np.minimum(at[:, None] + np.arange(width), self.n - 1)
        differ = (self.text[idx] != patterns[which, col:]) | (self.text[idx] == 0)
        return np.where(differ.any(axis=1), differ.argmax(axis=1), width)

    def statistics(self, patterns: np.ndarray) -> np.ndarray:
        """For each place of each pattern how many letters from there on occur in the text. patterns: letters, flush right, padded with -1 at the left."""
        m, width = patterns.shape
        row, size = np.zeros(m, np.int64), np.zeros(m, np.int64)
        out = np.zeros((m, width), np.int16)
        for col in range(width - 1, -1, -1):
            live = np.flatnonzero(patterns[:, col] > 0)
            if not len(live):
                break
            ch, q = patterns[live, col].astype(np.int64), row[live]
            i = np.searchsorted(self.key, ch * (self.n + 1) + q, side="right") - 1
            at = np.maximum(i, 0)
            up = (i >= 0) & (self.head[at] == ch)
            # a row stands for a match only if something matched so far
            inside = up & (q < self.start[at] + self.size[at]) & (size[live] > 0)
            nxt = np.minimum(i + 1, len(self.head) - 1)
            down = (i + 1 < len(self.head)) & (self.head[nxt] == ch)
            new_size = np.where(inside, size[live] + 1, 0)
            new_row = np.where(inside, self.base[ch] + self.seen[at] + q - self.start[at], 0)
            jump = np.flatnonzero(~inside & (up | down))
            if len(jump):
                a, b = at[jump], nxt[jump]
                la = np.where(up[jump], self.extension(self.last[a], patterns, col + 1, live[jump]), -1)
                lb = np.where(down[jump], self.extension(self.first[b], patterns, col + 1, live[jump]), -1)
                take = la >= lb
                run = np.where(take, a, b)
                new_size[jump] = np.maximum(la, lb) + 1
                new_row[jump] = self.base[ch[jump]] + self.seen[run] + np.where(take, self.size[a] - 1, 0)
            row[live], size[live] = new_row, new_size
            out[live, col] = new_size
        return out

    def has(self, strings: list[bytes], length: int) -> list[np.ndarray]:
        """For each place of each string with room for it: does its string of `length` letters occur in the text?"""
        lens = np.array([len(s) for s in strings])
        width = int(lens.max())
        patterns = np.full((len(strings), width), -1, np.int16)
        patterns[np.arange(width) >= (width - lens)[:, None]] = np.frombuffer(b"".join(strings), np.uint8).astype(np.int16) + 1
        enough = self.statistics(patterns) >= length
        return [row[width - n : width - length + 1] for row, n in zip(enough, lens.tolist(), strict=True)]
