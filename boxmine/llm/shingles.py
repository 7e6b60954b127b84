"""Hashes of the words of many texts at once, of their shingles, and of their whole sequences of words, in numpy."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np

#: Bytes of a word that are hashed by table; longer words are hashed whole by blake2b.
_LONGEST = 64
#: Texts are hashed together in pieces of so many bytes (some 30 bytes of memory each); a longer text is a piece of its own.
PIECE_BYTES = 1_000_000
_RANDOM = np.random.default_rng(5)
_BITS = _RANDOM.integers(0, 2**64, (_LONGEST, 256), np.uint64).ravel()
_PLACE = _RANDOM.integers(0, 2**64, 16, np.uint64) | np.uint64(1)
_CODES = np.arange(256)
_LOWER = np.where((_CODES >= 65) & (_CODES <= 90), _CODES + 32, _CODES).astype(np.uint8)
_SPACE = (_CODES == 32) | ((_CODES >= 9) & (_CODES <= 13))


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def word_hashes(data: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(hash of every word of all texts in turn, without regard to ASCII case; where each text's words begin, and their end)."""
    whole = _LOWER[np.frombuffer(b"\n".join(data) + b"\n", np.uint8)]
    full = ~_SPACE[whole]
    begins = full.copy()
    begins[1:] &= ~full[:-1]
    offsets = np.cumsum([len(d) + 1 for d in data])
    cuts = np.concatenate([[0], np.searchsorted(np.flatnonzero(begins), offsets)])
    b = whole[full]
    starts = np.flatnonzero(begins[full])
    if not len(starts):
        return np.zeros(0, np.uint64), cuts
    lens = np.diff(np.append(starts, len(b)))
    place = np.arange(len(b), dtype=np.int32) - np.repeat(starts.astype(np.int32), lens)
    h = np.add.reduceat(_BITS[(np.minimum(place, _LONGEST - 1) << 8) | b], starts)
    for i in np.flatnonzero(lens > _LONGEST):
        h[i] = int.from_bytes(hashlib.blake2b(b[starts[i] : starts[i] + lens[i]].tobytes(), digest_size=8).digest(), "little")
    return h, cuts


def sequence_hash(words: np.ndarray) -> int:
    """Of a text's whole sequence of words; 0 for none."""
    return int(np.add.reduce(mixed(words + np.arange(1, len(words) + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)))) if len(words) else 0


def shingle_hashes(words: np.ndarray, size: int) -> np.ndarray:
    """Of all stretches of `size` words in turn; fewer words count as one, no words as none."""
    if not len(words):
        return words
    n = max(1, len(words) - size + 1)
    total = np.full(n, min(len(words), size), np.uint64)
    for i in range(min(size, len(words))):
        total += words[i : i + n] * _PLACE[i]
    return mixed(total)


def shingle_set(words: np.ndarray, size: int) -> np.ndarray:
    return np.unique(shingle_hashes(words, size))


def texts_of_words(column, most: int = PIECE_BYTES) -> Iterator[tuple[int, np.ndarray]]:
    """(row, word hashes) for every text of an Arrow column; null has none."""
    held: list[bytes] = []
    first, size = 0, 0

    def flush():
        h, cuts = word_hashes(held)
        for i in range(len(held)):
            yield first + i, h[cuts[i] : cuts[i + 1]]

    for row, t in enumerate(column):
        data = t.as_py()
        data = b"" if data is None else data.encode("utf-8", "surrogatepass")
        if held and size + len(data) > most:
            yield from flush()
            held, first, size = [], row, 0
        held.append(data)
        size += len(data)
    if held:
        yield from flush()
