"""Document statistics by numpy over the bytes of many texts at once."""

from __future__ import annotations

import numpy as np

from hostgraph.llm.common import BYTE_VALUE, IS_SPACE, Rolling, byte_class, mix, per_row, word_spans

#: The contract's symbols.
SYMBOLS = b"#*$%&|<>"
IS_SYMBOL = byte_class(*((b, b) for b in SYMBOLS))
IS_UPPER, IS_LOWER, IS_DIGIT = byte_class((65, 90)), byte_class((97, 122)), byte_class((48, 57))
IS_POINT = byte_class((0x00, 0x7F), (0xC0, 0xFF))
IS_STOP = byte_class(*((b, b) for b in b".!?"))
IS_MARK = byte_class((0x21, 0x2F), (0x3A, 0x40), (0x5B, 0x60), (0x7B, 0x7E))
NEW_LINE = 0x0A
FEATURES = ("log_bytes", "log_words", "mean_word", "std_word", "symbols", "marks", "upper", "digits", "beyond_ascii", "spaces", "stops", "bangs", "distinct_words", "repeated_windows", "duplicate_lines", "line_words", "short_words", "longest_word", "capital_words", "marked_words", "common_pair")


class Words:
    """The words and lines of several texts: their bytes, row offsets, spans and fingerprints."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets, self.rows = data, offsets, len(offsets) - 1
        self.rolling = Rolling(BYTE_VALUE[data])
        self.starts, self.ends, self.bounds = word_spans(~IS_SPACE[data], offsets)
        self.key = mix(self.rolling.of(self.starts, self.ends) + (self.ends - self.starts).astype(np.uint64))
        self.count = np.diff(self.bounds)
        self.row = np.repeat(np.arange(self.rows), self.count)

    def sums(self, table: np.ndarray) -> np.ndarray:
        """How many bytes of each text a table marks."""
        return per_row(table[self.data], self.offsets)

    def duplicate_lines(self) -> np.ndarray:
        """Lines with a word that equal an earlier line of their text."""
        new = self.data == NEW_LINE
        edge = np.zeros(len(self.data) + 1, bool)
        edge[self.offsets] = True
        start = np.flatnonzero(np.concatenate([[False], new]) | edge)
        start = start[start < len(self.data)]
        if not len(start):
            return np.zeros(self.rows, np.int64)
        stop = np.minimum(np.append(start[1:], len(self.data)), len(self.data))
        row = np.searchsorted(self.offsets, start, "right") - 1
        stop = stop - (new[stop - 1] & (stop > start))
        worded = np.searchsorted(self.starts, stop) > np.searchsorted(self.starts, start)
        start, stop, row = start[worded], stop[worded], row[worded]
        key = mix(self.rolling.of(start, stop) + (stop - start).astype(np.uint64))
        return np.bincount(row, minlength=self.rows) - np.bincount(row[first_of(row, key)], minlength=self.rows)

    def repeated_windows(self, width: int) -> np.ndarray:
        """Words in windows of ``width`` words that their text holds twice or more, the first included."""
        n = len(self.key) - width + 1
        if n <= 0:
            return np.zeros(self.rows, np.int64)
        key = self.key[:n].copy()
        for k in range(1, width):
            key = mix(key * np.uint64(0x9E3779B97F4A7C15) + self.key[k : n + k])
        inside = np.flatnonzero(self.row[:n] == self.row[width - 1 :])
        key = mix(key[inside] ^ mix(self.row[inside].astype(np.uint64)))
        order = np.argsort(key, kind="stable")
        same = key[order][1:] == key[order][:-1]
        twice = np.zeros(len(key), bool)
        twice[order[1:][same]] = True
        twice[order[:-1][same]] = True
        cover = np.zeros(len(self.key) + 1, np.int64)
        at = inside[twice]
        np.add.at(cover, at, 1)
        np.add.at(cover, at + width, -1)
        return per_row((np.cumsum(cover)[:-1] > 0).astype(np.int64), self.bounds)

    def distinct(self) -> np.ndarray:
        """Distinct words of each text."""
        return np.bincount(self.row[first_of(self.row, self.key)], minlength=self.rows)

    def features(self) -> np.ndarray:
        """One row of FEATURES a text; a text without bytes has zeros."""
        size = np.diff(self.offsets).astype(float)
        words = self.count.astype(float)
        share = lambda x, of: np.divide(x, of, out=np.zeros(self.rows), where=of > 0)
        length = (self.ends - self.starts).astype(float)
        mean = share(per_row(length, self.bounds), words)
        square = share(per_row(length * length, self.bounds), words)
        longest = np.zeros(self.rows)
        np.maximum.at(longest, self.row, length)
        last = self.data[self.ends - 1] if len(self.ends) else self.data[:0]
        first = self.data[self.starts] if len(self.starts) else self.data[:0]
        second = self.data[np.minimum(self.starts + 1, len(self.data) - 1)] if len(self.starts) else self.data[:0]
        alone = (length == 1) & IS_MARK[first]
        lines = 1 + per_row((self.data == NEW_LINE).astype(np.int64), self.offsets)
        pair = self.key[1:] == self.key[:-1] if len(self.key) > 1 else np.zeros(0, bool)
        paired = np.append(pair & (self.row[1:] == self.row[:-1]) if len(pair) else pair, np.zeros(min(1, len(self.key)), bool))
        columns = (
            np.log1p(size), np.log1p(words), mean, np.sqrt(np.maximum(square - mean * mean, 0)),
            share(self.sums(IS_SYMBOL), size), share(self.sums(IS_MARK), size), share(self.sums(IS_UPPER), self.sums(IS_LOWER) + self.sums(IS_UPPER) + 1.0),
            share(self.sums(IS_DIGIT), size), share(self.sums(byte_class((0x80, 0xFF))), size), share(self.sums(IS_SPACE), size), share(self.sums(IS_STOP), words),
            share(self.sums(byte_class((33, 33))), words), share(self.distinct(), words), share(self.repeated_windows(5), words), share(self.duplicate_lines(), lines.astype(float)),
            words / lines, share(per_row((length <= 2).astype(np.int64), self.bounds), words), longest, share(per_row((IS_UPPER[first] & IS_UPPER[second]).astype(np.int64), self.bounds), words),
            share(per_row((IS_MARK[last] | alone).astype(np.int64), self.bounds), words), share(per_row(paired.astype(np.int64), self.bounds), words),
        )
        return np.column_stack(columns)


def first_of(row: np.ndarray, key: np.ndarray) -> np.ndarray:
    """One index for each distinct (row, key)."""
    return np.unique(mix(key ^ mix(row.astype(np.uint64) + np.uint64(1))), return_index=True)[1]
