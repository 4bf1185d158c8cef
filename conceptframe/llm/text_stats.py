"""Counts over whole texts, shared by the quality rules and the quality classifier."""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa

from conceptframe.llm.common import WORD

_SYMBOL = "#*$%&|<>"
_SPACE = " \t\n\r\x0b\x0c"
_LETTERS = re.compile(r"[^\W\d_]")
_DIGITS = re.compile(r"[0-9]")
_UPPER = re.compile(r"[A-Z]")
RULE_COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines")
_A, _B, _C = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9))


def repeated_words(words: list[str]) -> int:
    """Positions covered by three-word windows that occur at least twice."""
    n = len(words)
    if n < 4:
        return 0
    h = np.fromiter(map(hash, words), np.int64, n).view(np.uint64)
    windows = (h[:-2] * _A) ^ (h[1:-1] * _B + (h[2:] * _C << np.uint64(7) | h[2:] * _C >> np.uint64(57)))
    order = np.sort(windows)
    twice = order[:-1] == order[1:]
    if not twice.any():
        return 0
    again = np.isin(windows, order[:-1][twice])
    covered = np.zeros(n, bool)
    for k in range(3):
        covered[k : n - 2 + k] |= again
    return int(covered.sum())


def rule_counts(text: str | None) -> tuple[int, ...]:
    """RULE_COUNTS of a text; all 0 for null."""
    if not text:
        return (0,) * 6
    words = WORD.findall(text)
    lines = [x for x in text.split("\n") if x.strip(_SPACE)]
    return (len(words), sum(map(len, words)), sum(map(text.count, _SYMBOL)), len(lines) - len(set(lines)), repeated_words(words), len(lines))


FEATURES = (
    "log_words", "mean_word", "log_lines", "symbol_share", "dup_lines", "repeat_share", "distinct_share",
    "letter_share", "digit_share", "upper_share", "stops_per_word", "commas_per_word", "long_word_share",
)


def features(text: str | None) -> list[float]:
    """FEATURES of a text, transformed towards normal shapes: logs of counts, roots of shares."""
    text = text or ""
    n_words, word_chars, n_symbols, n_dup, n_repeat, n_lines = rule_counts(text)
    words = WORD.findall(text)
    n, chars = max(1, n_words), max(1, word_chars)
    count = lambda pattern: len(pattern.findall(text))
    ascii_upper = count(_UPPER)
    digits = count(_DIGITS)
    letters = count(_LETTERS)
    return [
        np.log1p(n_words), np.log1p(word_chars / n), np.log1p(n_lines), np.sqrt(n_symbols / chars), np.sqrt(n_dup / max(1, n_lines)),
        np.sqrt(n_repeat / n), len(set(words)) / n, letters / chars, np.sqrt(digits / chars), np.sqrt(ascii_upper / chars),
        np.sqrt(text.count(".") / n), np.sqrt(text.count(",") / n), np.sqrt(sum(len(w) > 20 for w in words) / n),
    ]


def count_batches(batches):
    """mapInArrow body: keeps all columns but the first (the text), adds RULE_COUNTS."""
    for batch in batches:
        rows = [rule_counts(t.as_py()) for t in batch.column(0)]
        columns = [pa.array(c, pa.int64()) for c in zip(*rows)] if rows else [pa.array([], pa.int64())] * 6
        yield pa.RecordBatch.from_arrays(batch.columns[1:] + columns, batch.schema.names[1:] + list(RULE_COUNTS))
