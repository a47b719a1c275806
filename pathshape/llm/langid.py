"""Language identification by bit-sliced Bloom filters over letter trigrams.

Each slot of the filter holds one bit for every language. A trigram's k slots,
combined by AND, give all languages that contain it at once. A text's distinct
trigrams are looked up, each language's hits are counted and freed of the hits
that its share of set bits would give by chance; the largest count decides.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bpe import sized_slices
from .shared import dropped, settled, work_folder

#: Odd multipliers of the filter's hash functions. Fixed values.
MIX = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93)
#: Characters of a text, and bytes of many texts, that are looked at together.
STRETCH = SLICE = 1 << 20
#: Characters of labelled text, all languages together, that a filter is learned from; it cannot have more trigrams.
SAMPLE = 1 << 24
#: A language contains a trigram unless its documents have it this many times less often than another language's.
RARER = 16


@lru_cache(maxsize=1)
def letters() -> np.ndarray:
    """Whether each code point is a letter."""
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def trigrams(text: str) -> np.ndarray:
    """The distinct letter trigrams of a lower-cased text, runs of other characters as one boundary.

    A long text is taken in stretches that overlap by two characters.
    """
    padded = " " + text.lower() + "  "
    many = []
    for at in range(0, max(1, len(padded) - 2), STRETCH):
        points = np.frombuffer(padded[at : at + STRETCH + 2].encode("utf-32-le", "surrogatepass"), "<u4")
        points = np.where(letters()[points], points, 0).astype(np.uint64)
        a, b, c = points[:-2], points[1:-1], points[2:]
        many.append(np.unique((a << np.uint64(42) | b << np.uint64(21) | c)[b != 0]))
    return many[0] if len(many) == 1 else np.unique(np.concatenate(many))


@dataclass(frozen=True)
class LanguageFilter:
    """One table of slots for all languages, a bit for each, in numbers no wider than needed; more than 64 take more words."""

    languages: tuple[str, ...]
    slots: np.ndarray
    hashes: int

    @classmethod
    def fitted(cls, grams: dict[str, np.ndarray], bits_per_gram: int = 16, hashes: int = 3) -> LanguageFilter:
        names = tuple(sorted(grams))
        most = max([len(g) for g in grams.values()], default=1)
        size = 1 << max(10, int(most * bits_per_gram - 1).bit_length())
        word = next(w for w in (np.uint8, np.uint16, np.uint32, np.uint64) if len(names) <= 8 * w().itemsize or w is np.uint64)
        slots = np.zeros((size, -(-max(1, len(names)) // 64)), word)
        out = cls(names, slots, hashes)
        for k, name in enumerate(names):
            for at in out.places(grams[name]):
                slots[at, k // 64] |= word(1 << k % 64)
        return out

    def places(self, codes: np.ndarray) -> Iterator[np.ndarray]:
        shift = np.uint64(65 - len(self.slots).bit_length())
        for m in MIX[: self.hashes]:
            x = codes * np.uint64(m)
            x ^= x >> np.uint64(29)
            yield (x * np.uint64(MIX[3]) >> shift).astype(np.int64)

    def masks(self, codes: np.ndarray) -> np.ndarray:
        """For each trigram the languages that contain it, as words of bits."""
        first, *rest = self.places(codes)
        out = self.slots[first]
        for at in rest:
            out &= self.slots[at]
        return out

    @staticmethod
    def bit(words: np.ndarray, k: int) -> np.ndarray:
        """Whether each row of words has language k."""
        return words[:, k // 64] >> words.dtype.type(k % 64) & words.dtype.type(1)

    def chance(self) -> np.ndarray:
        """Each language's rate of false positives."""
        fill = [float(np.mean(self.bit(self.slots, k))) for k in range(len(self.languages))]
        return np.array(fill) ** self.hashes

    def scores(self, many: list[np.ndarray]) -> np.ndarray:
        """The corrected share of each text's trigrams in each language."""
        size = np.fromiter(map(len, many), np.int64, len(many))
        out = np.zeros((len(many), len(self.languages)))
        full = np.flatnonzero(size)
        if not len(full) or not self.languages:
            return out
        masks = self.masks(np.concatenate([many[i] for i in full]))
        starts = np.concatenate([[0], np.cumsum(size[full])[:-1]])
        for k, f in enumerate(self.chance()):
            hits = np.add.reduceat(self.bit(masks, k), starts, dtype=np.int64)
            out[full, k] = np.maximum(0, hits / size[full] - f) / (1 - f)
        return out


def held_out(doc_id: Column) -> Column:
    """Whether a document's checksum leaves 2 when divided by 4; a null id's doesn't."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def learn_filter(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = SAMPLE, rarer: int = RARER) -> LanguageFilter:
    """The languages of every trigram of the labelled rows.

    All rows are counted first. If they hold more than ``sample`` characters,
    every language gets an equal part of that bound and is read at the rate that
    fills it, whole documents drawn by a hash of id and text; below it all rows
    teach. No trigram is left out: one belongs to the language whose documents
    have it most often, and to each other language unless ``rarer`` times as few
    of its documents have it. Tasks send their own sums, so hot languages don't
    meet in one task. Rows without language or text teach nothing; without such
    rows the filter has no languages.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list[np.ndarray]] = {}
        sums: dict[str, tuple[np.ndarray, np.ndarray]] = {}
        seen: dict[str, int] = {}
        size: dict[str, int] = {}

        def fold(name: str) -> None:
            grams, counts = np.unique(np.concatenate(held.pop(name)), return_counts=True)
            if name in sums:
                grams, back = np.unique(np.concatenate([sums[name][0], grams]), return_inverse=True)
                counts = np.bincount(back, np.concatenate([sums[name][1], counts])).astype(np.int64)
            sums[name] = grams, counts
            size[name] = 0

        for batch in batches:
            for part in sized_slices(batch, 0, SLICE):
                for text, name in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    g = trigrams(text)
                    held.setdefault(name, []).append(g)
                    seen[name] = seen.get(name, 0) + 1
                    size[name] = size.get(name, 0) + len(g)
                    if size[name] > 1_000_000:
                        fold(name)
        for name in list(held):
            fold(name)
        for name, (grams, counts) in sums.items():
            codes, n = np.concatenate([[-1], grams.view(np.int64)]), np.concatenate([[seen[name]], counts])
            for at in range(0, len(codes), 1 << 18):
                some = codes[at : at + (1 << 18)]
                yield pa.RecordBatch.from_arrays([pa.array([name] * len(some), pa.string()), pa.array(some), pa.array(n[at : at + (1 << 18)])], ["lang", "gram", "n"])

    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).where("text IS NOT NULL AND lang IS NOT NULL")
    chars = {r["lang"]: r["chars"] for r in rows.groupBy("lang").agg(F.sum(F.length("text")).alias("chars")).collect()}
    if not chars:
        return LanguageFilter.fitted({})
    rates = {k: min(1.0, sample / len(chars) / max(1, c)) for k, c in chars.items()}
    if min(rates.values()) < 1:
        rate = F.create_map(*(F.lit(x) for pair in rates.items() for x in pair))[F.col("lang")]
        rows = rows.where(F.pmod(F.xxhash64("id", "text"), F.lit(1 << 30)) < rate * (1 << 30))
    counts = rows.select("text", "lang").mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    at = work_folder(docs.sparkSession, "trigrams")
    counts = settled(counts, at)
    taught = {r["lang"]: r["n"] for r in counts.where("gram = -1").collect()}
    share = F.col("n") / F.create_map(*(F.lit(x) for pair in taught.items() for x in pair))[F.col("lang")]
    of_gram = counts.where("gram <> -1").groupBy("gram").agg(F.collect_list(F.struct("lang", share.alias("share"))).alias("by"))
    most = F.array_max(F.transform("by", lambda x: x["share"]))
    kept = of_gram.select("gram", F.explode(F.filter("by", lambda x: x["share"] * rarer >= most)).alias("own")).select(F.col("own.lang").alias("lang"), "gram").toArrow()
    dropped(docs.sparkSession, at)
    names, grams = kept.column("lang").combine_chunks().dictionary_encode(), kept.column("gram").to_numpy().astype(np.uint64)
    which = names.indices.to_numpy()
    return LanguageFilter.fitted({name: grams[which == k] for k, name in enumerate(names.dictionary.to_pylist())})


def identify(docs: DataFrame, model: LanguageFilter, *, id_col: str = "doc_id", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """``doc_id, held_out, lang_pred, score`` and the columns of ``carry`` of every row, whole text, no shuffle.

    A null text, or one without letters, is ``und`` with score 0, as is every
    text where nothing was learned. Of equal languages the first by name is
    told. The score is the winner's part of all languages' corrected shares.
    Very long texts are looked at whole, a stretch at a time.
    Repeated rows give repeated results; other columns are ignored.
    """
    id_type = dict(docs.dtypes)[id_col]
    shared = docs.sparkSession.sparkContext.broadcast((model.languages, model.slots, model.hashes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = LanguageFilter(*shared.value)
        for batch in batches:
            for part in sized_slices(batch, 2, SLICE):
                grams = [trigrams(t) if t else np.empty(0, np.uint64) for t in part.column(2).to_pylist()]
                scores = own.scores(grams)
                total = scores.sum(1)
                best = scores.argmax(1) if own.languages else np.zeros(len(grams), np.int64)
                known = [len(g) > 0 and bool(own.languages) for g in grams]
                names = [own.languages[b] if k else "und" for b, k in zip(best.tolist(), known, strict=True)]
                share = [float(scores[i, b] / total[i]) if k and total[i] > 0 else 0.0 for i, (b, k) in enumerate(zip(best.tolist(), known, strict=True))]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(names, pa.string()), pa.array(share, pa.float64()), *part.columns[3:]], ["doc_id", "held_out", "lang_pred", "score", *told])

    types = dict(docs.dtypes)
    told = [f"carried_{k}" for k in range(len(carry))]
    rows = docs.select(F.col(id_col).alias("doc_id"), held_out(F.col(id_col)).alias("held_out"), F.col(text_col).alias("text"), *(F.col(c).alias(t) for c, t in zip(carry, told, strict=True)))
    out = rows.mapInArrow(run, f"doc_id {id_type}, held_out boolean, lang_pred string, score double" + "".join(f", {t} {types[c]}" for c, t in zip(carry, told, strict=True)))
    return out.select("doc_id", "held_out", "lang_pred", "score", *(F.col(t).alias(c) for c, t in zip(carry, told, strict=True)))


def learn_and_identify(docs: DataFrame) -> DataFrame:
    """Learn from the documents that aren't held out, tell the language of all."""
    model = learn_filter(docs.where(~held_out(F.col("doc_id")) & F.col("doc_id").isNotNull()))
    return identify(docs, model)
