"""Statistics of one text, computed on its UTF-8 bytes with numpy; used by the two quality operators."""

from __future__ import annotations

import numpy as np

from fairseed.llm.common import LOCAL_KEY, shingle_hashes, word_bounds, word_hashes

#: The symbol characters that the quality rules count.
SYMBOLS = b"#*$%&|<>"
_SYMBOL = np.isin(np.arange(256), np.frombuffer(SYMBOLS, np.uint8))
_UPPER = np.arange(65, 91)
_DIGIT = np.arange(48, 58)
_PUNCT = np.frombuffer(b".,;:!?\"'()-", np.uint8)
_SPACE = np.array([9, 10, 11, 12, 13, 32])

RULES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
NAMES = (
    "log_words", "word_length", "symbols", "dup_lines", "repeat_words", "upper", "digits", "punctuation", "stops", "exclamations",
    "pipes", "non_ascii", "distinct_words", "line_length", "longest_word", "short_words", "byte_entropy", "word_spread", "last_line",
)


def statistics(data: bytes) -> tuple[list[int], list[float]]:
    """(the five counts of RULES, the features of NAMES). An empty text gives zeros."""
    if not data:
        return [0] * len(RULES), [0.0] * len(NAMES)
    raw = np.frombuffer(data, np.uint8)
    start, end = word_bounds(data)
    n = len(start)
    if n == 0:
        return [0] * len(RULES), [0.0] * len(NAMES)
    hist = np.bincount(raw, minlength=256)
    points = len(data) - int(hist[0x80:0xC0].sum())
    word_chars = points - int(hist[_SPACE].sum())
    symbols = int(hist[_SYMBOL].sum())
    lines = data.split(b"\n")
    seen: set[bytes] = set()
    dup = full = 0
    for x in lines:
        if x and not x.isspace():
            full += 1
            if x in seen:
                dup += 1
            else:
                seen.add(x)
    length = end - start
    words = word_hashes(data, LOCAL_KEY, (start, end))
    repeat = 0
    if n >= 4:
        _, which, count = np.unique(shingle_hashes(words, 3), return_inverse=True, return_counts=True)
        twice = np.flatnonzero(count[which] > 1)
        if len(twice):
            mark = np.zeros(n + 3, np.int32)
            np.add.at(mark, twice, 1)
            np.add.at(mark, twice + 3, -1)
            repeat = int((mark[:n].cumsum() > 0).sum())
    share = hist[hist > 0] / len(data)
    counts = [n, word_chars, symbols, dup, repeat]
    features = [
        np.log1p(n), word_chars / n, symbols / n, dup / max(1, full), repeat / n, hist[_UPPER].sum() / word_chars, hist[_DIGIT].sum() / word_chars, hist[_PUNCT].sum() / n,
        hist[46] / n, hist[33] / n, hist[124] / n, (points - int(hist[:128].sum())) / word_chars, len(np.unique(words)) / n, np.log1p(n / max(1, full)), np.log1p(length.max()),
        (length <= 3).mean(), -(share * np.log2(share)).sum(), length.std(), len(lines[-1]) / len(data),
    ]
    return counts, [float(x) for x in features]
