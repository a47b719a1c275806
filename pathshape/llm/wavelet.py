"""Token ids in wavelet matrices, one file for each shard.

A shard holds whole documents in ascending id order: a table of their ids and
token counts, then one plane of bits for each bit of an id, highest first.
Below each plane the tokens are ordered by its bit, zeros first, ties as they
stood. Counts of ones before every 512th bit give rank and select, and so a
token at a place, how often a token occurs and where, without unpacking.

File: 8 bytes magic, a little-endian 64-bit header length, a JSON header (the
lengths of all parts in order, and which are compressed), then the parts. A part
that Zstandard makes clearly shorter is stored so: the high planes, for frequent
tokens have low ids, and the counts and tables.
"""

from __future__ import annotations

import json
import os
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import Encoder, byte_alphabet, default_vocabulary, text_slices
from .shared import opened, settled, work_folder

MAGIC = b"WVMXSH02"
#: A part is compressed if this share of it is enough.
SHORTER = 0.95
#: Bits between two stored counts.
STEP = 512
#: Tokens after which a shard is closed; a longer document makes a longer shard.
SHARD_TOKENS = 2_000_000


def built(tokens: np.ndarray, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray, int]]:
    """Packed bits, counts of ones before every STEP bits, and the number of zeros, plane by plane."""
    now = tokens
    for k in range(bits - 1, -1, -1):
        ones = (now & now.dtype.type(1 << k)).astype(bool)
        packed = np.packbits(ones, bitorder="little")
        padded = np.zeros(-(-len(packed) // (STEP // 8)) * (STEP // 8), np.uint8)
        padded[: len(packed)] = packed
        each = np.bitwise_count(padded.view("<u8")).reshape(-1, STEP // 64).sum(1, dtype=np.uint32)
        before = np.zeros(len(each) + 1, "<u4")
        np.cumsum(each, out=before[1:])
        zeros = len(now) - int(before[-1])
        yield packed, before, zeros
        below = np.empty_like(now)
        np.compress(~ones, now, out=below[:zeros])
        np.compress(ones, now, out=below[zeros:])
        now = below


def packed_shard(tokens: np.ndarray, doc_ids: list[int | None], lengths: list[int]) -> bytes:
    """The bytes of a shard file."""
    top = int(tokens.max(initial=0))
    bits = max(1, top.bit_length())
    small = tokens.astype(np.uint16 if bits <= 16 else np.uint32)
    parts = [np.array([0 if i is None else i for i in doc_ids], "<i8").tobytes(), np.packbits(np.array([i is None for i in doc_ids], bool), bitorder="little").tobytes(), np.array(lengths, "<i8").tobytes()]
    zeros = []
    for packed, before, z in built(small, bits):
        parts += [packed.tobytes(), before.tobytes()]
        zeros.append(z)
    pack = zstandard.ZstdCompressor(level=1).compress
    shorter = [pack(x) for x in parts]
    which = [len(x) < SHORTER * len(y) for x, y in zip(shorter, parts, strict=True)]
    parts = [x if w else y for x, y, w in zip(shorter, parts, which, strict=True)]
    head = json.dumps({"tokens": len(tokens), "docs": len(doc_ids), "bits": bits, "zeros": zeros, "parts": [len(x) for x in parts], "packed": which}).encode()
    return b"".join([MAGIC, len(head).to_bytes(8, "little"), head, *parts])


class Shard:
    """A shard file's documents and tokens."""

    def __init__(self, raw: bytes | memoryview):
        raw = memoryview(raw)
        if raw[:8] != MAGIC:
            raise ValueError("not a token shard")
        at = 16 + int.from_bytes(raw[8:16], "little")
        head = json.loads(bytes(raw[16:at]))
        self.n, self.docs, self.bits, self.zeros = head["tokens"], head["docs"], head["bits"], head["zeros"]
        parts = []
        unpack = zstandard.ZstdDecompressor().decompress
        for size, packed in zip(head["parts"], head["packed"], strict=True):
            parts.append(unpack(raw[at : at + size]) if packed else raw[at : at + size])
            at += size
        gone = np.unpackbits(np.frombuffer(parts[1], np.uint8), count=self.docs, bitorder="little") if self.docs else np.empty(0, np.uint8)
        self.doc_ids = [None if x else i for i, x in zip(np.frombuffer(parts[0], "<i8").tolist(), gone.tolist(), strict=True)]
        self.lengths = np.frombuffer(parts[2], "<i8")
        self.planes = [np.frombuffer(parts[3 + 2 * k], np.uint8) for k in range(self.bits)]
        self.counts = [np.frombuffer(parts[4 + 2 * k], "<u4") for k in range(self.bits)]

    def ones_before(self, k: int, at: np.ndarray) -> np.ndarray:
        """Ones in plane k before each place."""
        block = at // STEP
        out = self.counts[k][block].astype(np.int64)
        plane = self.planes[k]
        lane = np.arange(STEP // 8)
        spot = block[:, None] * (STEP // 8) + lane
        left = np.clip(at[:, None] - spot * 8, 0, 8)
        byte = plane[np.minimum(spot, len(plane) - 1)] if len(plane) else np.zeros_like(spot, np.uint8)
        return out + np.bitwise_count(byte & ((1 << left) - 1).astype(np.uint8)).sum(1, dtype=np.int64)

    def bit(self, k: int, at: np.ndarray) -> np.ndarray:
        return self.planes[k][at >> 3] >> (at & 7).astype(np.uint8) & 1

    def access(self, at: np.ndarray | list[int]) -> np.ndarray:
        """The tokens at places."""
        at = np.asarray(at, np.int64)
        out = np.zeros(len(at), np.int64)
        for k in range(self.bits):
            b, ones = self.bit(k, at), self.ones_before(k, at)
            out = out << 1 | b.astype(np.int64)
            at = np.where(b, self.zeros[k] + ones, at - ones)
        return out

    def span(self, token: int, start: int = 0, stop: int | None = None) -> tuple[int, int]:
        """Where the occurrences of a token between two places stand below the last plane."""
        ends = np.array([start, self.n if stop is None else stop], np.int64)
        if token < 0 or token >> self.bits:
            return 0, 0
        for k in range(self.bits):
            ones = self.ones_before(k, ends)
            ends = self.zeros[k] + ones if token >> (self.bits - 1 - k) & 1 else ends - ones
        return int(ends[0]), int(ends[1])

    def count(self, token: int, start: int = 0, stop: int | None = None) -> int:
        a, b = self.span(token, start, stop)
        return b - a

    def select_bit(self, k: int, value: int, nth: np.ndarray) -> np.ndarray:
        """The place of each nth (from 0) bit of that value in plane k."""
        ones = self.counts[k].astype(np.int64)
        before = ones if value else np.minimum(np.arange(len(ones)) * STEP, self.n) - ones
        block = np.searchsorted(before, nth, side="right") - 1
        need = nth - before[block]
        spot = np.minimum(block[:, None] * (STEP // 8) + np.arange(STEP // 8), len(self.planes[k]) - 1)
        bits = np.unpackbits(self.planes[k][spot], axis=1, bitorder="little") == value
        return block * STEP + np.argmax(np.cumsum(bits, axis=1) > need[:, None], axis=1)

    def places(self, token: int, start: int = 0, stop: int | None = None) -> np.ndarray:
        """All places of a token, ascending."""
        a, b = self.span(token, start, stop)
        at = np.arange(a, b)
        for k in range(self.bits - 1, -1, -1):
            if token >> (self.bits - 1 - k) & 1:
                at = self.select_bit(k, 1, at - self.zeros[k])
            else:
                at = self.select_bit(k, 0, at)
        return at

    def all(self) -> np.ndarray:
        """Every token in order, from the lowest plane upwards."""
        kind = np.uint16 if self.bits <= 16 else np.uint32
        out = np.zeros(self.n, kind)
        for k in range(self.bits - 1, -1, -1):
            ones = np.unpackbits(self.planes[k], count=self.n, bitorder="little").view(bool)
            above = np.empty_like(out)
            above[ones] = out[self.zeros[k] :] | kind(1 << (self.bits - 1 - k))
            above[~ones] = out[: self.zeros[k]]
            out = above
        return out


class LibraryEncoder(Encoder):
    """Words come from the pre-tokenizer's pattern, their ids from the tokenizers library's model, one call for each word that is new to a worker."""

    def __init__(self, path: str):
        super().__init__(path)
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        shown = {b: c for c, b in byte_alphabet().items()}
        self.shown, self.ascii_shown = shown, str.maketrans({chr(b): shown[b] for b in range(128)})

    def learned(self, fresh: list[str]) -> list[bytes]:
        tokenize, shown, ascii_shown = self.library.model.tokenize, self.shown, self.ascii_shown
        # the model reads bytes as the printable characters that stand for them
        return [array("I", [t.id for t in tokenize(w.translate(ascii_shown) if w.isascii() else "".join([shown[b] for b in w.encode()]))]).tobytes() for w in fresh]


@lru_cache(maxsize=2)
def library_encoder(path: str) -> LibraryEncoder:
    """One encoder in each worker."""
    return LibraryEncoder(path)


def write_shards(docs: DataFrame, uri: str, vocab_path: str | None = None, *, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text", shard_tokens: int = SHARD_TOKENS) -> DataFrame:
    """Encode all texts, in id order, into shard files below ``uri``.

    Gives the manifest: ``part, seq, file, n_docs, n_tokens, start`` (tokens in
    all files before). Rows are dealt by ranges of the id (and a hash of the
    text, so that one id on many rows does not meet in one task); a task writes
    under a name of its own attempt, and only files of finished tasks get into
    the manifest. A null text counts as empty (only the end id); a null id comes
    first; equal ids stand in the order of that hash; an empty table gives an
    empty manifest.
    """
    path = vocab_path or default_vocabulary()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, fs_path = library_encoder(path), opened(uri)
        task = TaskContext.get()
        end = end_id.to_bytes(4, "little")
        ids: list[bytes] = []
        keys: list[int | None] = []
        held = seq = 0

        def close() -> pa.RecordBatch:
            nonlocal ids, keys, held, seq
            name = f"shard-{task.partitionId():06d}-{seq:04d}-{task.taskAttemptId()}.wm"
            tokens = np.frombuffer(b"".join(ids), "<u4")
            fs_path[0].create_dir(fs_path[1], recursive=True)
            with fs_path[0].open_output_stream(f"{fs_path[1]}/{name}") as f:
                f.write(packed_shard(tokens, keys, [len(x) // 4 for x in ids]))
            row = pa.RecordBatch.from_pydict({"part": pa.array([task.partitionId()], pa.int32()), "seq": pa.array([seq], pa.int32()), "file": [f"{uri}/{name}"], "n_docs": pa.array([len(keys)], pa.int64()), "n_tokens": pa.array([len(tokens)], pa.int64())})
            ids, keys, held, seq = [], [], 0, seq + 1
            return row

        for batch in batches:
            for part, texts in text_slices(batch, 1):
                for i, x in zip(part.column(0).to_pylist(), encode(texts), strict=True):
                    ids.append(x + end)
                    keys.append(i)
                    held += len(x) // 4 + 1
                    if held >= shard_tokens:
                        yield close()
        if keys:
            yield close()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    order = [F.col("doc_id").asc_nulls_first(), F.xxhash64("text")]
    dealt = rows.repartitionByRange(*order).sortWithinPartitions(*order)
    manifest = settled(dealt.mapInArrow(run, "part int, seq int, file string, n_docs long, n_tokens long"), f"{uri}/manifest")
    # a running sum over the parts, one row each, then one inside every part
    ahead = lambda w: F.coalesce(F.sum("n_tokens").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0).cast("long"))
    parts = manifest.groupBy("part").agg(F.sum("n_tokens").alias("n_tokens")).select("part", ahead(Window.orderBy("part")).alias("begin"))
    inside = manifest.withColumn("inside", ahead(Window.partitionBy("part").orderBy("seq")))
    return inside.join(F.broadcast(parts), "part").select("part", "seq", "file", "n_docs", "n_tokens", (F.col("begin") + F.col("inside")).alias("start"))


def read_shards(manifest: DataFrame) -> DataFrame:
    """Unpack the shards: ``doc_id, start, n_tokens, ids_crc32``, each file in a task's own turn."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                where, name = opened(file)
                with where.open_input_stream(name) as f:
                    shard = Shard(f.read())
                raw = memoryview(shard.all().astype("<u4").tobytes())
                ends = np.cumsum(shard.lengths)
                begins = ends - shard.lengths
                crcs = [zlib.crc32(raw[4 * a : 4 * b]) for a, b in zip(begins.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(shard.doc_ids, pa.int64()), pa.array(begins + start, pa.int64()), pa.array(shard.lengths), pa.array(crcs, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    files = manifest.select("file", "start")
    tasks = min(max(1, files.count()), 16 * int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return files.repartition(tasks, "file").mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_places(manifest: DataFrame, token: int) -> DataFrame:
    """All occurrences of a token over all shards, as ``file, place`` (place counted over the corpus)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, start in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                where, name = opened(file)
                with where.open_input_stream(name) as f:
                    at = Shard(f.read()).places(token) + start
                yield pa.RecordBatch.from_arrays([pa.array([file] * len(at), pa.string()), pa.array(at, pa.int64())], ["file", "place"])

    return manifest.select("file", "start").mapInArrow(run, "file string, place long")


def wavelet_round_trip(docs: DataFrame, vocab_path: str | None = None, uri: str | None = None) -> DataFrame:
    """Write all documents' ids to shards, read them back: one row for each document."""
    return read_shards(write_shards(docs, uri or work_folder(docs.sparkSession, "wavelet"), vocab_path))
