"""What the corpus operators share: tables, scratch tables and array hashing of texts."""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.staging import Staging, opened, release, shared_dir  # noqa: F401

#: Target bytes of text that one step of array work holds.
CHUNK_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, read by Spark from whichever store holds it."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def crc_mod(doc_id: str | Column, modulus: int) -> Column:
    """crc32 of the id as text, modulo `modulus`; null for a null id."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.pmod(F.crc32(c.cast("string").cast("binary")), F.lit(modulus))


def crc_mod_py(doc_id: int | None, modulus: int) -> int | None:
    """The same in Python."""
    return None if doc_id is None else zlib.crc32(str(doc_id).encode()) % modulus


# --------------------------------------------------------------------------- scratch tables
class Scratch(Staging):
    """Tables written to the shared folder to cut lineage, compressed well."""

    def keep(self, df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
        """Write `df`, and return the written rows."""
        return self.put(df, name, codec)


@contextmanager
def collecting(spark: SparkSession) -> Iterator[list[Staging]]:
    """A list that holds, at the end, the scratch tables opened inside."""
    mine, found = opened(spark), []
    before = len(mine)
    yield found
    found += mine[before:]


# --------------------------------------------------------------------------- Arrow batches
def arrow_rows(columns: dict[str, object], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, f.type, from_pandas=False) for f, x in zip(schema, (columns[f.name] for f in schema), strict=True)], schema=schema)


def slices(batches: Iterator[pa.RecordBatch], most: int = CHUNK_BYTES, text: str = "text") -> Iterator[pa.RecordBatch]:
    """Cut batches so that each holds about `most` bytes of text (a longer text stands alone)."""
    for b in batches:
        if not b.num_rows:
            continue
        size = text_lengths(b.column(text))
        ends = np.cumsum(size)
        at = 0
        while at < b.num_rows:
            base = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, base + most, side="right")))
            yield b.slice(at, to - at)
            at = to


def text_lengths(a: pa.Array) -> np.ndarray:
    """UTF-8 bytes of each text; 0 for null."""
    import pyarrow.compute as pc

    return pc.fill_null(pc.binary_length(a), 0).to_numpy(zero_copy_only=False).astype(np.int64)


def text_bytes(a: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of an array of texts, and the n + 1 offsets of its rows; null counts as empty."""
    size = text_lengths(a)
    offsets = np.zeros(len(a) + 1, np.int64)
    np.cumsum(size, out=offsets[1:])
    joined = b"".join(x.as_py() for x in a.cast(pa.large_binary()) if x.is_valid) if a.null_count else None
    if joined is None:
        large = pa.types.is_large_string(a.type) or pa.types.is_large_binary(a.type)
        raw = np.frombuffer(a.buffers()[1], np.int64 if large else np.int32)[a.offset : a.offset + len(a) + 1]
        data = np.frombuffer(a.buffers()[2], np.uint8)[raw[0] : raw[-1]] if len(a) and a.buffers()[2] is not None else np.zeros(0, np.uint8)
        return data, offsets
    return np.frombuffer(joined, np.uint8), offsets


# --------------------------------------------------------------------------- words
#: The bytes that separate words, and the ASCII capitals.
SPACES = bytes([0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D])
IS_WORD = np.ones(256, bool)
IS_WORD[list(SPACES)] = False
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers whose output bits all depend on all input bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def multipliers(n: int, seed: int) -> np.ndarray:
    """n odd 64-bit integers, the same everywhere."""
    return mix64(np.arange(1, n + 1, dtype=np.uint64) * _BASE + np.uint64(seed)) | np.uint64(1)


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words of rows laid end to end, and the n + 1 offsets of each row's words."""
    word = IS_WORD[data]
    first, last = word.copy(), word.copy()
    first[1:] &= ~word[:-1]
    last[:-1] &= ~word[1:]
    inner = offsets[:-1][np.diff(offsets) > 0]
    first[inner] = word[inner]
    tails = offsets[1:][np.diff(offsets) > 0] - 1
    last[tails] = word[tails]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word's bytes, computed over bounded runs of words."""
    out = np.empty(len(starts), np.uint64)
    at = 0
    while at < len(starts):
        to = max(at + 1, int(np.searchsorted(ends, starts[at] + CHUNK_BYTES, side="right")))
        lo, hi = starts[at], ends[to - 1]
        s, n = starts[at:to] - lo, (ends - starts)[at:to] if at == 0 and to == len(starts) else ends[at:to] - starts[at:to]
        place = np.arange(hi - lo)
        place -= np.repeat(s, np.diff(np.append(s, hi - lo)))
        powers = np.multiply.accumulate(np.full(int(place.max()) + 2, _BASE, np.uint64))
        piece = data[lo:hi]
        term = (piece.astype(np.uint64) + np.uint64(1)) * powers[place] * IS_WORD[piece]
        out[at:to] = mix64(np.add.reduceat(term, s) ^ (n.astype(np.uint64) << np.uint64(48)))
        at = to
    return out


def gram_hashes(words: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Hashes of all runs of n words of an array of word hashes (runs may cross rows; the caller drops those)."""
    m = len(words) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    c = multipliers(n, seed)
    total = words[:m] * c[0]
    for k in range(1, n):
        total += words[k : k + m] * c[k]
    return mix64(total)
