"""Best-fit packing of token sequences, planned on counts of lengths.

Lengths are at most the capacity, so a plan over their counts has a bounded size however many pieces there are. Long
lengths open sequences by best fit. The gaps that they leave are looked up in an index of the single, pair and triple
sums of the short lengths; combinations that fill a gap exactly are consumed while counts cover them; what no
combination completes is filled by best fit. Which lengths count as short is a fraction of the capacity: plans cost
milliseconds, so one is made for each of a few fractions, and the one with fewest sequences is taken. The plan gives
each length a table of places, and a piece finds its own by its rank among the pieces of its length: a prefix sum over
tasks plus its rank within its task.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, arrow_rows, slices, table

CAPACITY = 1024
#: The id that ends a document, and the printable Latin characters on which all tokenizers' splits agree.
END_ID = 2
_PLAIN = re.compile(r"[\t\n\r -~\xa1-\xac\xae-ɏ]*\Z")


# --------------------------------------------------------------------------- planning on counts
#: Short lengths, which fill gaps in exact combinations, are at most the capacity over one of these.
SHORT = (16, 9, 8, 6, 4, 3, 2)

Entry = tuple[tuple[int, ...], int]


class SumIndex:
    """Singles, pairs and triples of the lengths in stock by their sum, under the counts that remain.

    Stock only shrinks, so an entry that counts no longer cover never comes back: a cursor for each sum passes the
    spent pairs at its head once.
    """

    def __init__(self, counts: dict[int, int], capacity: int):
        self.n = [0] * (capacity + 1)
        for length, k in counts.items():
            self.n[length] = k
        have = np.array(sorted(x for x, k in counts.items() if k), np.int64)
        larger, smaller = (x.ravel() for x in np.meshgrid(have, have, indexing="ij"))
        good = (larger >= smaller) & (larger + smaller <= capacity)
        larger, total = larger[good], (larger + smaller)[good]
        order = np.lexsort((-larger, total))
        edge = np.searchsorted(total[order], np.arange(capacity + 2))
        #: by sum: the larger lengths of its pairs, largest first
        self.pairs = [larger[order[a:b]].tolist() for a, b in zip(edge[:-1], edge[1:], strict=True)]
        self.cursor = [0] * (capacity + 1)
        even = [p[-1] if p else capacity + 1 for p in self.pairs]  # of the most balanced pair
        #: by sum: the largest lengths of its triples, largest first
        self.triples = [[x for x in have[::-1].tolist() if x < s and even[s - x] <= x] for s in range(capacity + 1)]

    def _covered(self, *lengths: int) -> bool:
        return all(self.n[x] >= lengths.count(x) for x in lengths)

    def single(self, total: int) -> tuple[int, ...] | None:
        return (total,) if self.n[total] else None

    def pair(self, total: int) -> tuple[int, ...] | None:
        found = self.pairs[total]
        while self.cursor[total] < len(found):
            x = found[self.cursor[total]]
            if self._covered(x, total - x):
                return x, total - x
            self.cursor[total] += 1
        return None

    def triple(self, total: int) -> tuple[int, ...] | None:
        for x in self.triples[total]:
            if self.n[x]:
                for y in self.pairs[total - x]:
                    if y <= x and self._covered(x, y, total - x - y):
                        return x, y, total - x - y
        return None

    def exact(self, total: int) -> tuple[int, ...] | None:
        """A combination in stock with this sum, the fewest lengths first."""
        return self.single(total) or self.pair(total) or self.triple(total)

    def take(self, lengths: tuple[int, ...], most: int) -> int:
        """Take a combination as often as the counts allow, at most `most` times."""
        need = Counter(lengths)
        k = min(most, *(self.n[x] // c for x, c in need.items()))
        for x, c in need.items():
            self.n[x] -= k * c
        return k


class Gaps:
    """Sequences under way by the room that they have left, alike ones as one entry, and those that are full."""

    def __init__(self, capacity: int):
        self.capacity, self.full = capacity, []
        self.open: dict[int, list[Entry]] = {}

    def put(self, have: tuple[int, ...], k: int) -> None:
        gap = self.capacity - sum(have)
        (self.open.setdefault(gap, []) if gap else self.full).append((have, k))

    def best_fit(self, length: int, left: int) -> None:
        """Put `left` pieces of one length into the smallest gaps that hold them, then into new sequences."""
        while left:
            gap = min((g for g in self.open if g >= length), default=None)
            if gap is None:
                fit = self.capacity // length
                if left >= fit:
                    self.put((length,) * fit, left // fit)
                if left % fit:
                    self.put((length,) * (left % fit), 1)
                return
            have, k = self.open[gap].pop()
            if k > left:
                self.open[gap].append((have, k - left))
            elif not self.open[gap]:
                del self.open[gap]
            self.put((*have, length), min(k, left))
            left -= min(k, left)

    def entries(self) -> list[Entry]:
        return self.full + [e for some in self.open.values() for e in some]


def plan_with(counts: dict[int, int], capacity: int, short: int) -> list[Entry]:
    """One plan: lengths over `short` by best fit, exact combinations of the others into the gaps, then best fit."""
    first = Gaps(capacity)
    for x in sorted(counts, reverse=True):
        if x > short and counts[x]:
            first.best_fit(x, counts[x])
    stock, rest = SumIndex({x: k for x, k in counts.items() if x <= short}, capacity), Gaps(capacity)
    rest.full = first.full
    for gap in sorted(first.open):
        for have, k in first.open[gap]:
            while k and (more := stock.exact(gap)):
                took = stock.take(more, k)
                rest.put((*have, *more), took)
                k -= took
            if k:
                rest.put(have, k)
    for x in range(short, 0, -1):
        if stock.n[x]:
            rest.best_fit(x, stock.n[x])
    return rest.entries()


def plan_packing(counts: dict[int, int], capacity: int = CAPACITY) -> list[Entry]:
    """Sequences as (lengths, how many alike), in a number of entries bounded by the number of distinct lengths.

    Every step completes alike sequences together or uses up some length, so the work doesn't grow with the counts.
    """
    if any(not 0 < x <= capacity for x in counts):
        raise ValueError("lengths from 1 to the capacity are wanted")
    plans = [plan_with(counts, capacity, max(1, capacity // part)) for part in SHORT]
    return min(plans, key=lambda plan: sum(k for _, k in plan))


def places(plan: list[Entry]) -> np.ndarray:
    """Rows (length, first rank, first sequence, offset), ordered: where the pieces of each length go by rank."""
    rows, used, sequence = [], Counter(), 0
    for lengths, k in plan:
        offset = 0
        for x in lengths:
            rows.append((x, used[x], sequence, offset))
            used[x] += k
            offset += x
        sequence += k
    return np.array(sorted(rows), np.int64).reshape(-1, 4)


# --------------------------------------------------------------------------- pieces
def cut(length: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document; only its first piece may be shorter than the capacity."""
    if length <= capacity:
        return [(0, length)]
    head = length % capacity or capacity
    return [(0, head), *((s, capacity) for s in range(head, length, capacity))]


def byte_encoder(path: str, ranks_path: str | None = None) -> Callable[[str], np.ndarray]:
    """Ids of a text as the tokenizers library gives them with the byte-level vocabulary at `path`.

    If a rank file with the same vocabulary is given, texts of printable Latin characters without special tokens are
    encoded from it: the split pattern, merges and ids are the same there, and it is faster.
    """
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(path)
    whole.no_truncation()
    whole.no_padding()

    def exact(text: str) -> np.ndarray:
        return np.array(whole.encode(text, add_special_tokens=False).ids, np.uint32)

    if ranks_path is None:
        return exact
    import base64

    from latticecube import _tokenizer_assets
    import tiktoken

    with open(ranks_path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    special = [t.content for t in whole.get_added_tokens_decoder().values()]
    return lambda text: np.array(fast.encode_ordinary(text), np.uint32) if _PLAIN.match(text) and not any(t in text for t in special) else exact(text)


_PIECES = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("__task", pa.int64()), ("__rank", pa.int64())])
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, __task long, __rank long"


def _encoder_of_worker(vocabulary: str, ranks: str | None) -> Callable[[str], np.ndarray]:
    """One encoder for each Python worker, kept between its tasks."""
    kept = _encoder_of_worker.__dict__
    if kept.get("of") != (vocabulary, ranks):
        kept["of"], kept["encoder"] = (vocabulary, ranks), byte_encoder(vocabulary, ranks)
    return kept["encoder"]


def tokenized_pieces(docs: DataFrame, vocabulary: str, ranks: str | None, capacity: int, end_id: int | None) -> DataFrame:
    """Pieces of all documents with their rank among the pieces of that length in their task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task = TaskContext.get().partitionId()
        encode, seen = _encoder_of_worker(vocabulary, ranks), Counter()
        tail = np.array([] if end_id is None else [end_id], "<u4")
        for b in slices(batches, 1 << 20):
            rows = []
            for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
                ids = np.concatenate([encode(text or ""), tail]).astype("<u4", copy=False)
                for i, (s, n) in enumerate(cut(len(ids), capacity)):
                    rows.append((doc, i, s, n, zlib.crc32(ids[s : s + n].tobytes()), task, seen[n]))
                    seen[n] += 1
            yield arrow_rows(dict(zip(_PIECES.names, map(list, zip(*rows, strict=True)), strict=True)), _PIECES)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, PIECES)


def pack(docs: DataFrame, vocabulary: str, ranks: str | None = None, capacity: int = CAPACITY, end_id: int | None = END_ID) -> DataFrame:
    """Pack all documents into sequences of at most `capacity` tokens.

    Null texts count as empty (their end id alone); ids may be null or repeated, each row is packed by itself; an empty
    table gives no rows. Returns doc_id, piece, start, length, ids_crc32, sequence_id, offset.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "packing")
    pieces = scratch.keep(tokenized_pieces(docs, vocabulary, ranks, capacity, end_id), "pieces")
    per_task = pieces.groupBy("__task", "length").agg(F.max("__rank").alias("__top"))
    before = per_task.select("__task", "length", F.coalesce(F.sum(F.col("__top") + 1).over(Window.partitionBy("length").orderBy("__task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    # at most `capacity` rows reach the driver
    counts = {r["length"]: r["n"] for r in per_task.groupBy("length").agg(F.sum(F.col("__top") + 1).alias("n")).collect() if r["length"] > 0}
    where = places(plan_packing(counts, capacity))
    bounds = np.searchsorted(where[:, 0], np.arange(capacity + 2))
    schema = pa.schema([*list(_PIECES)[:5], ("sequence_id", pa.int64()), ("offset", pa.int64())])

    def seat(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = where[:, 0] << 44 | where[:, 1]
        for b in batches:
            if b.num_rows:
                length, rank = b.column("length").to_numpy(), b.column("__rank").to_numpy() + b.column("__before").to_numpy()
                at = np.searchsorted(key, length << 44 | rank, side="right") - 1 if len(bounds) else rank
                yield arrow_rows({**{n: b.column(n) for n in PIECE_COLUMNS}, "sequence_id": where[at, 2] + rank - where[at, 1], "offset": where[at, 3]}, schema)

    joined = pieces.join(before, ["__task", "length"]).select(*PIECE_COLUMNS, "__rank", "__before")
    return joined.mapInArrow(seat, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


PIECE_COLUMNS = ("doc_id", "piece", "start", "length", "ids_crc32")


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from latticecube import _tokenizer_assets

    return pack(table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
