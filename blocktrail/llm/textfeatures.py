"""Counts and hashed n-gram features of one whole text, shared by the quality operators."""

from __future__ import annotations

from zlib import crc32

import numpy as np

CHARS, WORDS, SHAPES = 2048, 2048, 10
SIZE = CHARS + WORDS + SHAPES
_SYMBOLS = np.array([x in b"#*$%&|<>" for x in range(256)])
_BLANK = np.array([x in b" \t\n\x0b\x0c\r" for x in range(256)])
_INNER = np.array([x & 0xC0 == 0x80 for x in range(256)])
_UPPER = np.array([65 <= x <= 90 for x in range(256)])
_LETTER = np.array([65 <= x <= 90 or 97 <= x <= 122 or x >= 128 for x in range(256)])
_DIGIT = np.array([48 <= x <= 57 for x in range(256)])
#: Odd multipliers of the rolling hashes.
_M1, _M2, _M3 = 2654435761, 40503, 2246822519


def word_ids(words: list[bytes]) -> tuple[np.ndarray, dict[bytes, int]]:
    index: dict[bytes, int] = {}
    get = index.setdefault
    return np.fromiter((get(w, len(index)) for w in words), dtype=np.int64, count=len(words)), index


def repeated_words(ids: np.ndarray, distinct: int, width: int = 3) -> int:
    """How many word places lie in windows of that width that the text holds at least twice."""
    n = len(ids) - width + 1
    if n < 2:
        return 0
    codes, base = ids[:n], max(distinct, 1)
    for k in range(1, width):
        codes = codes * base + ids[k : k + n]
        if k + 1 < width and base ** (k + 2) >= 1 << 62:
            codes = np.unique(codes, return_inverse=True)[1]  # few enough again for the next word
            if len(ids) * base >= 1 << 62:
                raise OverflowError("text of over 2 billion words")
    _, where, times = np.unique(codes, return_inverse=True, return_counts=True)
    twice, covered = times[where] > 1, np.zeros(len(ids), dtype=bool)
    for k in range(width):
        covered[k : k + n] |= twice
    return int(covered.sum())


def counts(text: bytes) -> tuple[dict[str, int], np.ndarray, dict[bytes, int], np.ndarray]:
    """The base counts of the contract, with the word ids, the vocabulary and the byte histogram behind them."""
    words = text.split()
    ids, index = word_ids(words)
    histogram = np.bincount(np.frombuffer(text, dtype=np.uint8), minlength=256)
    seen: set[bytes] = set()
    again = 0
    for line in text.split(b"\n"):
        if line and not line.isspace():
            again += line in seen
            seen.add(line)
    made = {
        "n_words": len(words),
        "word_chars": int(histogram[~_INNER & ~_BLANK].sum()),
        "n_symbols": int(histogram[_SYMBOLS].sum()),
        "n_dup_lines": again,
        "n_repeat_words": repeated_words(ids, len(index)),
    }
    return made, ids, index, histogram


def _unit(x: np.ndarray) -> np.ndarray:
    x = np.sqrt(x)
    norm = np.sqrt((x * x).sum())
    return x / norm if norm else x


def features(text: bytes, known: tuple | None = None) -> np.ndarray:
    """Square-rooted, normalised counts of hashed byte trigrams and of hashed words and word pairs, and a few shares."""
    made, ids, index, histogram = known or counts(text)
    raw = np.frombuffer(text, dtype=np.uint8).astype(np.uint32)
    out = np.zeros(SIZE, dtype=np.float32)
    if len(raw) >= 3:
        grams = (raw[:-2] * np.uint32(_M1) + raw[1:-1] * np.uint32(_M2) + raw[2:] * np.uint32(_M3)) >> np.uint32(21)
        out[:CHARS] = _unit(np.bincount(grams, minlength=CHARS).astype(np.float64))
    n = len(ids)
    if n:
        hashed = np.fromiter((crc32(w) for w in index), dtype=np.uint32, count=len(index))[ids]
        both = np.concatenate([hashed, hashed[:-1] * np.uint32(_M1) + hashed[1:]]) * np.uint32(_M3) >> np.uint32(21)
        out[CHARS : CHARS + WORDS] = _unit(np.bincount(both, minlength=WORDS).astype(np.float64))
        letters = max(1, int(histogram[_LETTER].sum()))
        lines = max(1, int(histogram[10]) + 1)
        out[CHARS + WORDS :] = (
            1,
            made["n_symbols"] / max(1, made["word_chars"]),
            min(1, made["n_symbols"] / n),
            made["n_repeat_words"] / n,
            made["n_dup_lines"] / lines,
            len(index) / n,
            int(histogram[_UPPER].sum()) / letters,
            min(1, made["word_chars"] / n / 20),
            int(histogram[_DIGIT].sum()) / max(1, made["word_chars"]),
            min(1, histogram[33] / n),
        )
    return out
