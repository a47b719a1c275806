"""Hashes of words and of runs of five words, for many texts at once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

WIDTH = 5
#: Spaces and the control characters from tab to carriage return part words. A fixed table.
PARTS = np.zeros(256, bool)
PARTS[[0x20, *range(0x09, 0x0E)]] = True


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit (multiply and shift, in rounds)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(31)
    x *= np.uint64(0x7FB5D329728EA185)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x81DADEF4BC2DD44D)
    x ^= x >> np.uint64(33)
    return x


def odd(n: int, start: int = 0) -> np.ndarray:
    """Odd pseudo-random multipliers, the same in every process."""
    return mixed(np.arange(start, start + n, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x1F)) | np.uint64(1)


LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
#: A random number for each byte, A-Z like a-z.
BYTE = mixed(LOWER.astype(np.uint64) + np.uint64(0x51))
POWERS = odd(4096)
SEATS = odd(WIDTH, 1 << 20)


def word_hashes(data: np.ndarray, starts_of_texts: np.ndarray, parts: np.ndarray = PARTS) -> tuple[np.ndarray, np.ndarray]:
    """The hash of each word, and how many words begin before each text (and in all).

    ``data`` holds the texts' bytes one after another; no word crosses texts;
    ``parts`` tells the bytes between words.
    """
    global POWERS
    n = len(data)
    gap = parts[data]
    first = ~gap
    first[1:] &= gap[:-1]
    edges = starts_of_texts[(starts_of_texts < n)]
    first[edges] |= ~gap[edges]
    at = np.flatnonzero(first)
    counts = np.searchsorted(at, starts_of_texts)
    if not len(at):
        return np.empty(0, np.uint64), counts
    # a text's leading gap belongs to the word before, where it adds nothing
    length = np.diff(at, append=n)
    if int(length.max()) > len(POWERS):
        POWERS = odd(1 << int(length.max()).bit_length())
    inside = np.arange(at[0], n) - np.repeat(at, length)
    value = BYTE[data[at[0] :]] * POWERS[inside]
    value[gap[at[0] :]] = 0
    return mixed(np.add.reduceat(value, at - at[0])), counts


def text_bytes(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """A string column's bytes and where each text starts (with the end)."""
    if texts.null_count:
        texts = texts.fill_null("")
    raw = pa.concat_arrays([texts]).cast(pa.large_string())
    _, offsets, data = raw.buffers()
    ends = np.frombuffer(offsets, np.int64)[raw.offset : raw.offset + len(raw) + 1]
    all_bytes = np.frombuffer(data, np.uint8) if data is not None and data.size else np.empty(0, np.uint8)
    return all_bytes[ends[0] : ends[-1]], ends - ends[0]


def shingle_sets(texts: pa.Array) -> list[np.ndarray]:
    """Each text's distinct shingle hashes, ascending.

    A text of fewer than five words is one shingle, a text without words none.
    """
    data, ends = text_bytes(texts)
    words, counts = word_hashes(data, ends)
    out: list[np.ndarray] = []
    if len(words) >= WIDTH:
        total = words[: len(words) - WIDTH + 1] * SEATS[0]
        for k in range(1, WIDTH):
            total += words[k : len(words) - WIDTH + 1 + k] * SEATS[k]
        runs = mixed(total)
    for a, b in zip(counts[:-1].tolist(), counts[1:].tolist(), strict=True):
        if b - a >= WIDTH:
            out.append(np.unique(runs[a : b - WIDTH + 1]))
        elif b > a:
            out.append(mixed(np.array([(words[a:b] * SEATS[: b - a]).sum(dtype=np.uint64) + np.uint64(b - a)], np.uint64)))
        else:
            out.append(np.empty(0, np.uint64))
    return out
