"""Quality rules as a short-circuit cascade.

The base counts of a text (words, their characters, symbols, repeated lines, words in repeated three-word windows) are
taken for every row in vectorised passes over the bytes. A text that fails the base test goes no further. The other
rules form a cascade: on a sample of at most about `most_sampled` rows each rule's cost (seconds a text) and the share of
texts that it rejects are measured, rules are put in order of rejection per cost, and each rule then judges just the
texts that all earlier ones passed. The order changes the time taken, never the verdict.

Defined cases: a null text has no words and fails the base test; so does every text under 50 words. An empty table gives
no rows. Other columns are ignored, whatever their names; repeated rows give repeated results; very long texts are read whole;
the sample may be empty (rules keep their order).
"""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import doc_text, lean, mix64, span_hashes, table, text_bytes, text_slices, unit_hash, word_bounds

LEAST_WORDS = 50
#: Words from which variety is judged window by window.
LONG = 5000
SYMBOLS = b"#*$%&|<>"


class Texts:
    """A slice of texts with the marks that rules share; each is worked out when first asked for."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets, self.n = data, offsets, len(offsets) - 1
        self.begins, self.ends, self.rows = word_bounds(data, offsets)
        self.n_words = np.bincount(self.rows, minlength=self.n)
        self.hashes = span_hashes(data, self.begins, self.ends)
        self.lines: tuple[np.ndarray, np.ndarray] | None = None

    def per_text(self, mask: np.ndarray) -> np.ndarray:
        total = np.zeros(len(mask) + 1, np.int64)
        np.cumsum(mask, out=total[1:])
        return total[self.offsets[1:]] - total[self.offsets[:-1]]

    def base(self) -> dict[str, np.ndarray]:
        data = self.data
        code_points = (data & 0xC0) != 0x80
        space = (data == 32) | ((data >= 9) & (data <= 13))
        table_ = np.zeros(256, bool)
        table_[list(SYMBOLS)] = True
        return {"n_words": self.n_words, "word_chars": self.per_text(code_points & ~space), "n_symbols": self.per_text(table_[data]), "n_dup_lines": self.repeated_lines(), "n_repeat_words": self.repeated_windows()}

    def worded_lines(self) -> tuple[np.ndarray, np.ndarray]:
        """The text and the hash of each line with a word."""
        if self.lines is None:
            self.lines = self._lines()
        return self.lines

    def _lines(self) -> tuple[np.ndarray, np.ndarray]:
        breaks = np.flatnonzero(self.data == 10)
        begins = np.unique(np.r_[self.offsets[:-1], breaks + 1])
        begins = begins[begins < len(self.data)] if len(self.data) else begins[:0]
        if not len(begins):
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        row = np.searchsorted(self.offsets, begins, side="right") - 1
        ends = np.minimum(self.offsets[row + 1], np.append(breaks, len(self.data))[np.searchsorted(breaks, begins)])
        worded = np.searchsorted(self.begins, ends) > np.searchsorted(self.begins, begins)
        return row[worded], span_hashes(self.data, begins[worded], ends[worded])

    def repeated_lines(self) -> np.ndarray:
        """Lines with a word that equal an earlier line of their text."""
        row, key = self.worded_lines()
        return np.bincount(row[~first_of_kind(row, key)], minlength=self.n)

    def repeated_windows(self) -> np.ndarray:
        """Words that lie in a three-word window which its text holds twice or more."""
        n = len(self.rows)
        if n < 3:
            return np.zeros(self.n, np.int64)
        h = self.hashes
        key = mix64((h[:-2] * np.uint64(0x9FB21C651E98DF25) + h[1:-1]) * np.uint64(0xD6E8FEB86659FD93) + h[2:])
        whole = self.rows[:-2] == self.rows[2:]
        at = np.flatnonzero(whole)
        row = self.rows[at]
        twice = at[in_a_pair(row, key[at])]
        covered = np.zeros(n, bool)
        for k in range(3):
            covered[twice + k] = True
        return np.bincount(self.rows[covered], minlength=self.n)


def _grouped(row: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by (row, key), and whether each sorted entry equals the one before."""
    both = mix64(key ^ mix64(row.astype(np.uint64) + np.uint64(1)))
    order = np.argsort(both, kind="stable")
    same = np.zeros(len(order), bool)
    same[1:] = both[order][1:] == both[order][:-1]
    return order, same


def first_of_kind(row: np.ndarray, key: np.ndarray) -> np.ndarray:
    order, same = _grouped(row, key)
    out = np.empty(len(order), bool)
    out[order] = ~same
    return out


def in_a_pair(row: np.ndarray, key: np.ndarray) -> np.ndarray:
    order, same = _grouped(row, key)
    pair = same.copy()
    pair[:-1] |= same[1:]
    out = np.empty(len(order), bool)
    out[order] = pair
    return out


Rule = Callable[[Texts, dict[str, np.ndarray]], np.ndarray]


def too_many_symbols(t: Texts, base: dict[str, np.ndarray]) -> np.ndarray:
    """Over one symbol in five words: markup, tables, noise."""
    return 5 * base["n_symbols"] > base["n_words"]


def mostly_repeated_lines(t: Texts, base: dict[str, np.ndarray]) -> np.ndarray:
    """Over seven of ten lines with a word repeat an earlier one."""
    return 10 * base["n_dup_lines"] > 7 * np.bincount(t.worded_lines()[0], minlength=t.n)


def odd_word_length(t: Texts, base: dict[str, np.ndarray]) -> np.ndarray:
    """Words of under 2 or over 25 characters on average."""
    return (base["word_chars"] < 2 * base["n_words"]) | (base["word_chars"] > 25 * base["n_words"])


def few_lettered_words(t: Texts, base: dict[str, np.ndarray]) -> np.ndarray:
    """Under three of five words have a letter (any byte beyond ASCII counts as one)."""
    letter = ((t.data | 32) >= 97) & ((t.data | 32) <= 122) | (t.data >= 128)
    total = np.zeros(len(letter) + 1, np.int64)
    np.cumsum(letter, out=total[1:])
    lettered = np.bincount(t.rows[total[t.ends] > total[t.begins]], minlength=t.n)
    return 5 * lettered < 3 * base["n_words"]


def little_variety(t: Texts, base: dict[str, np.ndarray]) -> np.ndarray:
    """Distinct words are under one in thirty: lists of the same few words.

    The share falls with length in any prose, so a text of LONG words or more goes by equal windows of about 1,000 words:
    it is rejected if over half of them have fewer distinct words than the rule asks of a text of LONG words.
    """
    n_words = t.n_words
    distinct = np.bincount(t.rows[first_of_kind(t.rows, t.hashes)], minlength=t.n)
    long_ = n_words >= LONG
    if not long_.any():
        return 30 * distinct < n_words
    firsts = np.cumsum(n_words) - n_words
    windows = np.where(long_, n_words // 1000, 0)
    starts = np.cumsum(windows) - windows
    at = np.flatnonzero(long_[t.rows])
    row = t.rows[at]
    window = starts[row] + (at - firsts[row]) * windows[row] // n_words[row]
    fresh = np.bincount(window[first_of_kind(window, t.hashes[at])], minlength=int(windows.sum()))
    poor = np.bincount(np.repeat(np.arange(t.n), windows), 30 * fresh < LONG, minlength=t.n)
    return np.where(long_, 2 * poor > windows, 30 * distinct < n_words)


RULES: dict[str, Rule] = {r.__name__: r for r in (little_variety, few_lettered_words, mostly_repeated_lines, odd_word_length, too_many_symbols)}


def part_of(t: Texts, base: dict[str, np.ndarray], rows: np.ndarray) -> tuple[Texts, dict[str, np.ndarray]]:
    """The texts of some rows alone."""
    sizes = np.diff(t.offsets)[rows]
    offsets = np.r_[0, np.cumsum(sizes)]
    take = np.arange(int(offsets[-1])) + np.repeat(t.offsets[:-1][rows] - offsets[:-1], sizes)
    return Texts(t.data[take], offsets), {k: v[rows] for k, v in base.items()}


def measure(docs: DataFrame, rules: dict[str, Rule], most_sampled: int = 500) -> list[tuple[str, float, float]]:
    """(rule, seconds a text, share rejected) over a sample by a hash of doc_id, best rejection per cost first."""
    n = docs.count()
    names = list(rules)

    def run(batches):
        for b in text_slices(batches):
            t = Texts(*text_bytes(b.column("text")))
            base = t.base()
            found = []
            for name in names:
                began = time.perf_counter()
                rejected = int(rules[name](t, base).sum())
                found.append((name, time.perf_counter() - began, rejected, b.num_rows))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*found)], ["rule", "seconds", "rejected", "texts"])

    sample = doc_text(docs).where(unit_hash(F.col("doc_id"), F.lit("rules")) < most_sampled / max(1, n))
    got = sample.mapInArrow(lean(run), "rule string, seconds double, rejected long, texts long").groupBy("rule").agg(F.sum("seconds"), F.sum("rejected"), F.sum("texts")).collect()
    seen = {r[0]: (r[1] / r[3], r[2] / r[3]) for r in got}
    order = sorted(names, key=lambda x: -(seen[x][1] / max(seen[x][0], 1e-9)) if x in seen else 0)
    return [(x, *seen.get(x, (0.0, 0.0))) for x in order]


def judge_quality(docs: DataFrame, rules: dict[str, Rule] = RULES, order: list[str] | None = None) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, failed_rule."""
    order = order or [x[0] for x in measure(docs, rules)]

    def run(batches):
        for b in text_slices(batches):
            t = Texts(*text_bytes(b.column("text")))
            base = t.base()
            failed = (base["n_words"] < LEAST_WORDS) | (100 * base["n_repeat_words"] > 50 * base["n_words"])
            kept = ~failed
            why = np.where(failed, "base", None).astype(object)
            for name in order:
                rows = np.flatnonzero(kept)
                if not len(rows):
                    break
                some = (t, base) if len(rows) == t.n else part_of(t, base, rows)
                bad = rows[rules[name](*some)]
                kept[bad] = False
                why[bad] = name
            cols = [pa.array(base[k].astype(np.int64)) for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *cols, pa.array(failed), pa.array(kept), pa.array(why, pa.string())], ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "failed_rule"])

    return doc_text(docs).mapInArrow(lean(run), "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, failed_rule string")


def op6_quality_rules(spark, sf_dir: str) -> DataFrame:
    return judge_quality(table(spark, sf_dir, "documents")).drop("failed_rule")
