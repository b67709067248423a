"""Quality rules by repetition coverage: how much of a text lies inside repeated n-grams and repeated lines."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from .common import per_document
from .kernels import Words, covered

#: Percent of a text's word characters that may lie in n-grams found twice or more, by n, as published
#: for web corpora; likewise of its characters in lines equal to an earlier line, and of its lines.
GRAM_PERCENT = {5: 15, 6: 14, 7: 13, 8: 12, 9: 11, 10: 10}
LINE_CHARS_PERCENT, LINES_PERCENT = 20, 30
SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, "
    "n_lines long, dup_line_chars long, " + ", ".join(f"dup_chars_{n} long" for n in GRAM_PERCENT)
)
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True


def _between(flags: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    sums = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return sums[cuts[1:]] - sums[cuts[:-1]]


def _repeated(words: Words, n: int, sums: np.ndarray) -> np.ndarray:
    """Which words lie in n-grams that their text holds twice or more (the first included)."""
    at, h = words.grams(n, sums=sums)
    if not len(at):
        return np.zeros(len(words.hashes), bool)
    key = h ^ (words.doc[at].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    order = np.argsort(key)
    key = key[order]
    same = np.zeros(len(key) + 1, bool)
    same[1:-1] = key[1:] == key[:-1]
    return covered(len(words.hashes), at[order[same[1:] | same[:-1]]], n)


def repetition(cols: dict[str, list]) -> dict[str, list]:
    texts = cols["text"]
    w = Words(texts)
    cuts = w.text_start
    lead = (w.buf & 0xC0) != 0x80
    word_chars = _between(lead & ~w.space, cuts)
    n_symbols = _between(_SYMBOL[w.buf], cuts)
    lead_sums = np.concatenate([[0], np.cumsum(lead, dtype=np.int64)])
    chars = lead_sums[w.ends] - lead_sums[w.starts]
    sums = w.prefix_sums()
    n_repeat = _between(_repeated(w, 3, sums), w.first)
    inside = {n: _between(np.where(_repeated(w, n, sums), chars, 0), w.first) for n in GRAM_PERCENT}
    lines, dup_lines, dup_chars = (np.zeros(len(texts), np.int64) for _ in range(3))
    for d, text in enumerate(texts):
        seen: set[str] = set()
        for line in text.split("\n"):
            if not line.strip(" \t\n\v\f\r"):
                continue
            lines[d] += 1
            if line in seen:
                dup_lines[d] += 1
                dup_chars[d] += len(line)
            seen.add(line)
    failed = (w.n_words < 50) | (100 * n_repeat > 50 * w.n_words)
    bad = (100 * dup_chars > LINE_CHARS_PERCENT * np.array([len(t) for t in texts])) | (100 * dup_lines > LINES_PERCENT * lines)
    for n, most in GRAM_PERCENT.items():
        bad |= 100 * inside[n] > most * word_chars
    return {
        "doc_id": cols["doc_id"], "n_words": w.n_words, "word_chars": word_chars, "n_symbols": n_symbols, "n_dup_lines": dup_lines, "n_repeat_words": n_repeat,
        "base_failed": failed, "kept": ~failed & ~bad, "n_lines": lines, "dup_line_chars": dup_chars, **{f"dup_chars_{n}": v for n, v in inside.items()},
    }


def quality_rules(docs: DataFrame) -> DataFrame:
    """One row per document with its repetition measures and the verdict ``kept``.

    A text that passes the base rule is rejected only for its repetition: characters inside n-grams of any of
    the lengths that occur twice or more, or inside lines equal to an earlier line, beyond their percentage.
    Symbols are counted but decide nothing. Null or empty text: no words, hence base_failed and not kept. A null doc_id stays null; repeated rows are
    judged one by one; other columns of ``docs`` are ignored. Memory: one slice of texts, however long the table.
    """
    return per_document(docs.select("doc_id", "text"), repetition, SCHEMA)
