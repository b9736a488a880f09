"""Base statistics of whole texts, shared by the quality operators."""

from __future__ import annotations

import numpy as np

#: fixed values: white space that separates words (what bytes.split() takes), and symbol characters
SPACES, SYMBOLS = " \t\n\r\x0b\x0c", "#*$%&|<>"
#: Words of a repeated window.
WINDOW = 3


def repeated_words(ids: np.ndarray, kinds: int, window: int = WINDOW) -> int:
    """Words that lie in a window found twice or more; ids: small integers for the words, below kinds."""
    n = len(ids)
    if n <= window:
        return 0
    key = ids[: n - window + 1]
    for i in range(1, window):
        if kinds and int(key.max()) + 1 > (1 << 62) // kinds:
            key = np.unique(key, return_inverse=True)[1]
        key = key * kinds + ids[i : n - window + 1 + i]
    _, at, times = np.unique(key, return_inverse=True, return_counts=True)
    begins = np.flatnonzero(times[at] > 1)
    if not len(begins):
        return 0
    covered = np.zeros(n, dtype=bool)
    for i in range(window):
        covered[begins + i] = True
    return int(covered.sum())


def base_stats(text: str | None) -> tuple[int, int, int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, then n_lines (with a word) and n_kinds (different words)."""
    text = text or ""
    words = text.encode().split()
    word_chars = len(text) - sum(map(text.count, SPACES))
    lines = [x for x in text.split("\n") if x.strip(SPACES)]
    kinds: dict[bytes, int] = {}
    ids = np.fromiter((kinds.setdefault(w, len(kinds)) for w in words), dtype=np.int64, count=len(words))
    return len(words), word_chars, sum(map(text.count, SYMBOLS)), len(lines) - len(set(lines)), repeated_words(ids, len(kinds)), len(lines), len(kinds)
