"""Byte-pair encoding by speculation and verification, and decoding.

A word is first cut greedily, each time at the longest vocabulary entry. All
neighbouring pairs of all proposed words are then checked at once: a pair is
compatible if merging the bytes of both tokens from scratch gives the pair
again. A sequence whose neighbours are all compatible is the one that merging
gives, so only words with an incompatible pair are merged step by step.

Words are the pieces of the vocabulary's pre-tokenizer; strings of added tokens
inside a text become those tokens, as the tokenizers library does by default.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import re
import unicodedata
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pathshape import _tokenizer_assets
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers.pre_tokenizers import ByteLevel

from .shingles import mixed, odd

#: The byte-level pre-tokenizer's pattern, white space as Unicode's property has it. A fixed value.
WORDS = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+")
#: The same words, found faster, for texts that hold none of UNUSUAL.
PLAIN_WORDS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?\d+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
#: Characters for which the two patterns may differ: all but common letters, digits and punctuation.
UNUSUAL = re.compile("[^\t-\r -~¡-©«-±À-ȳЀ-ҁҊ-ԯ‐-‧‰-⁞]")

#: Words that a worker keeps, and tokens of all of them, before it forgets them; fixed, so that its memory stays bounded.
KEPT_WORDS, KEPT_TOKENS = 600_000, 4_000_000
#: Words looked up at once, and characters of a text that are cut into words at once.
LOOKED_UP, STRETCH = 1 << 17, 1 << 20
#: A place between two words, whatever stands around it: the space goes with the second one.
SEAM = re.compile("[a-z] [a-z]")
LETTER, DIGIT, SPACE, OTHER, BETWEEN, STRANGE = range(6)


def words(text: str) -> list[str]:
    """The pre-tokenizer's pieces of a text, in order.

    Characters that Unicode 3.2 didn't have are letters, digits or neither
    according to a library's version, so their texts are cut by the library.
    """
    if not UNUSUAL.search(text):
        return PLAIN_WORDS.findall(text)
    if any(unicodedata.ucd_3_2_0.category(c) == "Cn" for c in set(text)):
        return [text[a:b] for _, (a, b) in ByteLevel(add_prefix_space=False).pre_tokenize_str(text)]
    return WORDS.findall(text)


def byte_alphabet() -> dict[str, int]:
    """The byte that each printable stand-in of a byte-level vocabulary means."""
    shown = [*range(ord("!"), ord("~") + 1), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}


class Vocabulary:
    """A byte-level BPE file: its tokens' bytes, merges and the tables of the pair check."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        back, model = byte_alphabet(), spec["model"]
        as_bytes = lambda s: bytes(back[c] for c in s)
        self.ids = {as_bytes(s): i for s, i in model["vocab"].items()}
        self.added = {x["content"]: x["id"] for x in spec["added_tokens"]}
        size = 1 + max([*model["vocab"].values(), *self.added.values()])
        self.bytes_of = [b""] * size
        for b, i in self.ids.items():
            self.bytes_of[i] = b
        for s, i in self.added.items():
            self.bytes_of[i] = s.encode()
        #: All tokens' bytes, one after another, and where each stands.
        self.pool = np.frombuffer(b"".join(self.bytes_of), np.uint8)
        self.pool_size = np.fromiter(map(len, self.bytes_of), np.int64, size)
        self.pool_at = np.cumsum(self.pool_size) - self.pool_size
        self.cut_added = regex.compile("(" + "|".join(map(regex.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        #: (left id, right id) -> (rank, merged id)
        self.merges: dict[tuple[int, int], tuple[int, int]] = {}
        self.left, self.right, self.born = np.arange(size), np.arange(size), np.full(size, -1)
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            a, b = self.ids[as_bytes(a)], self.ids[as_bytes(b)]
            whole = self.ids[self.bytes_of[a] + self.bytes_of[b]]
            self.merges.setdefault((a, b), (rank, whole))
            if self.born[whole] < 0:
                self.left[whole], self.right[whole], self.born[whole] = a, b, rank
        keys = np.array([a << 32 | b for a, b in self.merges], np.int64)
        order = np.argsort(keys)
        self.merge_keys, self.merge_ranks = keys[order], np.array([r for r, _ in self.merges.values()], np.int64)[order]
        #: Entries that merging their own bytes doesn't give back are never proposed.
        self.proposable = {b: i for b, i in self.ids.items() if len(b) == 1 or self.born[i] >= 0 and self.merged(b) == [i]}
        self.longest = max(map(len, self.proposable), default=1)
        lengths: dict[bytes, int] = {}
        for b in self.proposable:
            lengths[b[:2]] = max(lengths.get(b[:2], 1), len(b))
        self.reach = lengths
        self.checked: dict[int, bool] = {}

    def merged(self, word: bytes) -> list[int]:
        """Exact merging, always of the pair of the lowest rank, leftmost first."""
        ids = [self.ids[word[i : i + 1]] for i in range(len(word))]
        after = [*range(1, len(ids)), -1]
        before = [*range(-1, len(ids) - 1)]
        heap = [(m[0], i, ids[i], ids[i + 1]) for i in range(len(ids) - 1) if (m := self.merges.get((ids[i], ids[i + 1])))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            j = after[i]
            if ids[i] != a or j < 0 or ids[j] != b:
                continue
            ids[i], ids[j] = self.merges[a, b][1], -1
            after[i] = after[j]
            if after[j] >= 0:
                before[after[j]] = i
            for k in (before[i], i):
                if k >= 0 and after[k] >= 0 and (m := self.merges.get((ids[k], ids[after[k]]))):
                    heapq.heappush(heap, (m[0], k, ids[k], ids[after[k]]))
        return [i for i in ids if i >= 0]

    def proposed(self, word: bytes) -> list[int]:
        """Greedy longest matches from the left."""
        out, i, n, known = [], 0, len(word), self.proposable
        while i < n:
            for j in range(min(n, i + self.reach.get(word[i : i + 2], 1)), i, -1):
                if (k := known.get(word[i:j])) is not None:
                    out.append(k)
                    break
            i = j
        return out

    def compatible(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether merging the joined bytes of each pair gives the pair again.

        Both tokens are taken apart at their seam, the younger one first. If two
        parts facing each other could have merged before the younger of their
        owners was made, merging would have crossed the seam.
        """
        ok = np.ones(len(a), bool)
        at = np.arange(len(a))
        x, y = a.astype(np.int64), b.astype(np.int64)
        # a part may merge over the seam before this moment
        until_x, until_y = np.full(len(a), 1 << 40), np.full(len(a), 1 << 40)
        while len(at):
            key = x << 32 | y
            spot = np.minimum(np.searchsorted(self.merge_keys, key), len(self.merge_keys) - 1)
            hit = self.merge_keys[spot] == key
            rank = np.where(hit, self.merge_ranks[spot], 1 << 41)
            # at one rank, the leftmost pair goes first: x's own merge is to the left, y's to the right
            crossed = (rank < until_x) & (rank <= until_y)
            ok[at[crossed]] = False
            born_x, born_y = self.born[x], self.born[y]
            go = ~crossed & ((born_x >= 0) | (born_y >= 0))
            at, x, y, until_x, until_y, born_x, born_y = (v[go] for v in (at, x, y, until_x, until_y, born_x, born_y))
            # of equal ranks the right one was made later, for merging goes from the left
            open_x = born_x > born_y
            until_x, until_y = np.where(open_x, born_x, until_x), np.where(open_x, until_y, born_y)
            x, y = np.where(open_x, self.right[x], x), np.where(open_x, y, self.left[y])
        return ok

    def encoded(self, many: list[bytes]) -> list[list[int]]:
        """The ids of each word: proposals, one check of all pairs, exact merging where it fails."""
        out = [self.proposed(w) for w in many]
        size = np.fromiter(map(len, out), np.int64, len(out))
        flat = np.fromiter((i for ids in out for i in ids), np.int64, int(size.sum()))
        owner = np.repeat(np.arange(len(out)), size)
        inner = np.flatnonzero(owner[1:] == owner[:-1]) if len(flat) else np.empty(0, np.int64)
        keys, back = np.unique(flat[inner] << 32 | flat[inner + 1], return_inverse=True)
        good = self.compatible(keys >> 32, keys & 0xFFFFFFFF)
        for k in np.unique(owner[inner[~good[back]]]).tolist():
            out[k] = self.merged(many[k])
        return out


@lru_cache(maxsize=4)
def vocabulary(path: str) -> Vocabulary:
    """One copy of a vocabulary in each worker."""
    return Vocabulary(path)


@lru_cache(maxsize=1)
def kinds() -> tuple[np.ndarray, np.ndarray]:
    """The kind of each usual character, and a random number for each; the last entry stands for all others."""
    top = 0x2060
    kind = np.full(top + 1, STRANGE, np.uint8)
    for c in map(chr, range(top)):
        if not UNUSUAL.match(c):
            kind[ord(c)] = LETTER if c.isalpha() else DIGIT if c.isdigit() else SPACE if c.isspace() else OTHER
    kind[0] = BETWEEN
    return kind, mixed(np.arange(top + 1, dtype=np.uint64) + np.uint64(0xB9E))


def word_starts(points: np.ndarray, kind: np.ndarray) -> np.ndarray:
    """Whether a word of the pre-tokenizer's pattern begins at each character of usual texts, with BETWEEN around them."""
    start = np.ones(len(points), bool)
    start[1:] = kind[1:] != kind[:-1]
    start |= kind == BETWEEN
    # the last white space before something else stands alone, or leads it if it is a space
    last = np.zeros(len(points), bool)
    last[:-1] = (kind[:-1] == SPACE) & (kind[1:] < BETWEEN) & (kind[1:] != SPACE)
    start |= last
    start[1:] &= ~(last[:-1] & (points[:-1] == 32))
    quote = np.flatnonzero((points[:-1] == 39) & start[:-1] & (kind[1:] == LETTER)) if len(points) else []
    if len(quote):
        one, two = points[quote + 1], np.append(points, 0)[quote + 2]
        short = np.isin(one, [ord(c) for c in "stmd"])
        long = np.zeros(len(quote), bool)
        for x, y in ("re", "ve", "ll"):
            long |= (one == ord(x)) & (two == ord(y))
        start[quote[short | long] + 1] = False
        after = np.concatenate([quote[short] + 2, quote[long] + 3])
        start[after[after < len(points)]] = True
    return start


class WordTable:
    """Token ids of words by the words' 64-bit hashes, in arrays of fixed size, many words at once."""

    def __init__(self, words: int = KEPT_WORDS, tokens: int = KEPT_TOKENS):
        self.mask = np.uint64((1 << (2 * words - 1).bit_length()) - 1)
        self.most = words, tokens
        self.clear()

    def clear(self) -> None:
        size = int(self.mask) + 1
        self.keys, self.at, self.size = np.zeros(size, np.uint64), np.zeros(size, np.int32), np.zeros(size, np.int32)
        self.ids = np.zeros(1 << 16, np.uint32)
        self.words = self.tokens = 0

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key, or -1."""
        slot = (keys & self.mask).astype(np.int64)
        held = self.keys[slot]
        out = np.where(held == keys, slot, -1)
        open_ = np.flatnonzero((held != keys) & (held != 0))
        while len(open_):
            slot[open_] = slot[open_] + 1 & int(self.mask)
            held = self.keys[slot[open_]]
            hit = held == keys[open_]
            out[open_[hit]] = slot[open_[hit]]
            open_ = open_[~hit & (held != 0)]
        return out

    def add(self, keys: np.ndarray, ids: list[bytes]) -> None:
        """Keep new distinct keys; those kept before go if there is no room."""
        size = np.fromiter((len(x) // 4 for x in ids), np.int64, len(ids))
        if self.words + len(keys) > self.most[0] or self.tokens + size.sum() > self.most[1]:
            self.clear()
        flat = np.frombuffer(b"".join(ids), np.uint32)
        need = self.tokens + len(flat)
        if need > len(self.ids):
            self.ids = np.concatenate([self.ids[: self.tokens], np.zeros(max(need, 2 * len(self.ids)) - self.tokens, np.uint32)])
        self.ids[self.tokens : need] = flat
        begin = self.tokens + np.cumsum(size) - size
        self.words, self.tokens = self.words + len(keys), need
        left, slot = np.arange(len(keys)), (keys & self.mask).astype(np.int64)
        while len(left):
            free = np.flatnonzero(self.keys[slot[left]] == 0)
            _, first = np.unique(slot[left[free]], return_index=True)
            put = left[free[first]]
            self.keys[slot[put]], self.at[slot[put]], self.size[slot[put]] = keys[put], begin[put], size[put]
            left = np.setdiff1d(left, put, assume_unique=True)
            slot[left] = slot[left] + 1 & int(self.mask)


def ragged(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The places of many runs, one run after another."""
    ends = np.cumsum(sizes)
    return np.arange(int(ends[-1]) if len(ends) else 0) + np.repeat(starts - ends + sizes, sizes)


class Encoder:
    """Encodes whole texts; words that it has met are looked up, many at once.

    Words are known by a 64-bit hash while a worker keeps them. Texts with
    characters of UNUSUAL or added tokens take a plain path, word by word.
    """

    def __init__(self, path: str):
        self.vocab = vocabulary(path)
        self.table = WordTable()
        self.known: dict[str, bytes] = {}
        self.kept = 0

    def learned(self, fresh: list[str]) -> list[bytes]:
        """The ids of words that weren't met."""
        return [array("I", ids).tobytes() for ids in self.vocab.encoded([w.encode() for w in fresh])]

    def parts(self, text: str) -> list[str]:
        """A text cut at added tokens, which stand at odd places."""
        return self.vocab.cut_added.split(text) if self.vocab.cut_added is not None else [text]

    def plain(self, cut: list[str]) -> bytes:
        """The ids of a list of words, from a dictionary."""
        fresh = list(set(cut) - self.known.keys())
        if fresh:
            if self.kept > 4 * KEPT_TOKENS:
                self.known.clear()
                self.kept, fresh = 0, list(set(cut))
            ids = self.learned(fresh)
            self.known.update(zip(fresh, ids, strict=True))
            self.kept += sum(map(len, fresh)) + sum(map(len, ids)) + 100 * len(fresh)
        return b"".join(map(self.known.__getitem__, cut))

    def slow(self, text: str) -> bytes:
        return b"".join(self.plain(words(p)) if j % 2 == 0 else self.vocab.added[p].to_bytes(4, "little") for j, p in enumerate(self.parts(text)))

    def fast(self, texts: list[str]) -> list[bytes] | None:
        """The ids of usual texts without zero characters; None if one isn't usual."""
        kind_of, number = kinds()
        joined = "\0".join(texts)
        points = np.frombuffer(joined.encode("utf-32-le"), "<u4")
        kind = kind_of[np.minimum(points, len(kind_of) - 1)]
        if (kind == STRANGE).any() or np.count_nonzero(kind == BETWEEN) != max(0, len(texts) - 1):
            return None
        begin = np.flatnonzero(word_starts(points, kind))
        if not len(begin):
            return [b""] * len(texts)
        length = np.diff(begin, append=len(points))
        keys = mixed(np.add.reduceat(number[points] * powers_to(int(length.max()))[ragged(np.zeros(len(begin), np.int64), length)], begin))
        keys[keys == 0] = 1
        between = kind[begin] == BETWEEN
        text_of = np.cumsum(between)[~between]
        begin, length, keys = begin[~between], length[~between], keys[~between]
        ids, sizes = [], []
        for a in range(0, len(keys), LOOKED_UP):
            some = keys[a : a + LOOKED_UP]
            slot = self.table.find(some)
            while len(lost := np.flatnonzero(slot < 0)):
                fresh, first = np.unique(some[lost], return_index=True)
                spot = a + lost[first]
                self.table.add(fresh, self.learned([joined[x : x + n] for x, n in zip(begin[spot].tolist(), length[spot].tolist(), strict=True)]))
                slot = self.table.find(some)
            sizes.append(self.table.size[slot])
            ids.append(self.table.ids[ragged(self.table.at[slot], sizes[-1])])
        if not ids:
            return [b""] * len(texts)
        raw = np.concatenate(ids).tobytes()
        ends = np.concatenate([[0], np.cumsum(np.bincount(text_of, np.concatenate(sizes), len(texts)).astype(np.int64))]) * 4
        return [raw[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]

    def __call__(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text."""
        held = {k for k, t in enumerate(texts) if any(x in t for x in self.vocab.added)}
        cut = [[] if k in held else stretches(t) for k, t in enumerate(texts)]
        flat = [p for parts in cut for p in parts]
        groups = [flat] if sum(map(len, flat)) <= 2 * STRETCH else [[p] for p in flat]
        made: list[bytes] = []
        for group in groups:
            ids = self.fast(group)
            if ids is None:
                usual = [not UNUSUAL.search(p) for p in group]
                quick = iter(self.fast([p for p, u in zip(group, usual, strict=True) if u]) or ())
                ids = [next(quick) if u else self.plain(words(p)) for p, u in zip(group, usual, strict=True)]
            made += ids
        each = iter(made)
        return [self.slow(t) if k in held else b"".join([next(each) for _ in parts]) for k, (t, parts) in enumerate(zip(texts, cut, strict=True))]


def powers_to(n: int) -> np.ndarray:
    """Odd multipliers of the first ``n`` characters of a word, at least."""
    return multipliers(max(4096, 1 << (n - 1).bit_length()))


multipliers = lru_cache(maxsize=2)(odd)


def stretches(text: str) -> list[str]:
    """A long text in parts that end between words."""
    out, at = [], 0
    while len(text) - at > STRETCH and (m := SEAM.search(text, at + STRETCH)):
        out.append(text[at : m.start() + 1])
        at = m.start() + 1
    return [*out, text[at:]] if out else [text]


def decoded(vocab: Vocabulary, ids: bytes) -> str:
    """The text of little-endian ids; bytes that are no UTF-8 become replacement characters."""
    return decoded_bytes(vocab, ids).decode("utf-8", "replace")


def decoded_bytes(vocab: Vocabulary, ids: bytes) -> bytes:
    """The bytes of little-endian ids, put together a stretch at a time."""
    many = np.frombuffer(ids, "<u4")
    return b"".join(vocab.pool[ragged(vocab.pool_at[x], vocab.pool_size[x])].tobytes() for a in range(0, len(many), STRETCH) if len(x := many[a : a + STRETCH]))


def default_vocabulary() -> str:
    return _tokenizer_assets.path("byte_bpe_50k.json")


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    """One encoder in each worker: words learned in one task serve the next."""
    return Encoder(path)


def sized_slices(batch: pa.RecordBatch, column: int, limit: int) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with about ``limit`` bytes of text, or one longer text."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
    start = 0
    while start < len(ends):
        stop = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + limit, side="right")))
        yield batch.slice(start, stop - start)
        start = stop


def text_slices(batch: pa.RecordBatch, column: int, limit: int = 1_000_000) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Such parts and their texts; a null text is empty."""
    for part in sized_slices(batch, column, limit):
        yield part, [t or "" for t in part.column(column).to_pylist()]


def encode_decode(docs: DataFrame, vocab_path: str | None = None, *, id_col: str = "doc_id", text_col: str = "text", keep: str = "digest") -> DataFrame:
    """Encode each text, decode the ids again.

    ``keep='digest'`` gives ``doc_id, n_tokens, ids_sha256, decoded_sha256``;
    ``keep='ids'`` gives ``doc_id, ids array<int>, decoded string``. A null text
    counts as empty (no ids, empty text); a null id is kept; repeated rows give
    repeated results; other columns are ignored; an empty table gives no rows.
    There is no shuffle: each row is encoded where it is read.
    """
    path = vocab_path or default_vocabulary()
    id_type = dict(docs.dtypes)[id_col]
    out = f"doc_id {id_type}, " + ("n_tokens long, ids_sha256 string, decoded_sha256 string" if keep == "digest" else "ids array<int>, decoded string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path)
        for batch in batches:
            for part, texts in text_slices(batch, 1):
                keys, ids = part.column(0), encode(texts)
                whole = decoded_bytes(encode.vocab, b"".join(ids))
                ends = np.cumsum([0, *(int(encode.vocab.pool_size[np.frombuffer(x, "<u4")].sum()) for x in ids)]).tolist()
                back = (whole[a:b].decode("utf-8", "replace") for a, b in zip(ends, ends[1:], strict=False))
                if keep == "digest":
                    rest = [pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()), pa.array([hashlib.sha256(t.encode()).hexdigest() for t in back], pa.string())]
                    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                else:
                    rest = [pa.array([np.frombuffer(x, "<i4") for x in ids], pa.list_(pa.int32())), pa.array(list(back), pa.string())]
                    names = ["doc_id", "ids", "decoded"]
                yield pa.RecordBatch.from_arrays([keys, *rest], names)

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, out)
