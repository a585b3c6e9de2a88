"""Removal of repeated passages by super-k-mers of words.

A window is k consecutive words of a document. Its minimiser is the least hash among its runs of m words; consecutive
windows with one minimiser form a super-k-mer, which travels as one packed string to its minimiser's bucket, where
sorting finds windows that also start in a document with a smaller id. Equal windows have equal minimisers, so

* super-k-mers whose minimiser occurs in one document only stay at home: they cannot hold a repeated window;
* a segment of the input sends a string once however many of its documents hold it, with their smallest id;
* strings of a very frequent minimiser are cut into their windows, which go to buckets of their own hashes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from .common import Scratch, gram_hashes, slices, table, text_bytes, word_hashes, word_spans

DONE, OPEN, STRING = 0, 1, 2
_OWN = pa.schema([("__kind", pa.int32()), ("__segment", pa.int64()), ("__local", pa.int32()), ("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), ("__route", pa.int64()), ("__packed", pa.binary()), ("__marks", pa.binary()), ("__strings", pa.list_(pa.int32())), ("__starts", pa.list_(pa.int32())), ("__out", pa.string())])
_OWN_SQL = "__kind int, __segment long, __local int, doc_id long, n_words long, n_removed long, kept_sha256 string, __route long, __packed binary, __marks binary, __strings array<int>, __starts array<int>, __out string"
SEED = 101


def sliding_min(a: np.ndarray, width: int) -> np.ndarray:
    """Least of each `width` consecutive elements."""
    if len(a) < width:
        return a[:0]
    have = 1
    while 2 * have <= width:
        a = np.minimum(a[:-have], a[have:])
        have *= 2
    rest = width - have
    return np.minimum(a[: len(a) - rest], a[rest:]) if rest else a


def super_kmers(hashes: np.ndarray, bounds: np.ndarray, k: int, m: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, first window within the row, number of windows, minimiser) of each super-k-mer of rows of word hashes."""
    least = sliding_min(gram_hashes(hashes, m, SEED), k - m + 1)
    windows = np.maximum(np.diff(bounds) - k + 1, 0)
    row = np.repeat(np.arange(len(windows)), windows)
    before = np.cumsum(windows) - windows
    inner = np.arange(len(row)) - before[row]
    at = bounds[:-1][row] + inner
    value = least[at].view(np.int64)
    new = np.ones(len(row), bool)
    new[1:] = (value[1:] != value[:-1]) | (row[1:] != row[:-1])
    first = np.flatnonzero(new)
    return row[first], inner[first], np.diff(np.append(first, len(row))), value[first]


def keep_words(words: list[bytes], flagged: np.ndarray, k: int) -> tuple[list[bytes], int]:
    """Words that no flagged window covers, and how many went."""
    if not flagged.any():
        return words, 0
    change = np.zeros(len(words) + 1, np.int32)
    change[: len(flagged)] += flagged
    change[k : k + len(flagged)] -= flagged
    covered = np.cumsum(change[:-1]) > 0
    return [w for w, c in zip(words, covered.tolist(), strict=True) if not c], int(covered.sum())


def _minimisers(docs: DataFrame, k: int, m: int) -> DataFrame:
    """Distinct (minimiser, doc_id) of each document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            data, offsets = text_bytes(b.column("text"))
            starts, ends, bounds = word_spans(data, offsets)
            row, _, _, value = super_kmers(word_hashes(data, starts, ends), bounds, k, m)
            pairs = np.unique(np.stack([row, value], 1), axis=0) if len(row) else np.zeros((0, 2), np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(pairs[:, 1]), b.column("doc_id").take(pa.array(pairs[:, 0]))], ["__min", "__doc"])

    return docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "__min long, __doc long")


def _bucketed(rows: DataFrame, k: int, parts: int) -> DataFrame:
    """Marks (bit per window: it starts in a smaller document, too) of the strings that have any, by bucket."""

    def solve(group: list[tuple[int, int, int, bytes]]) -> list[tuple[int, int, bytes]]:
        strings: dict[bytes, int] = {}
        for _, _, doc, packed in group:
            if doc < strings.get(packed, 1 << 63):
                strings[packed] = doc
        if len(strings) == 1 and all(doc == strings[packed] for _, _, doc, packed in group):
            return []
        cut: list[tuple[bytes, int]] = []
        spans: dict[bytes, tuple[int, int]] = {}
        for packed, doc in strings.items():
            ends = np.append(np.flatnonzero(np.frombuffer(packed, np.uint8) == 32), len(packed)).tolist()
            first = [0, *[e + 1 for e in ends[: len(ends) - k]]]
            spans[packed] = (len(cut), len(first))
            cut += [(packed[a:e], doc) for a, e in zip(first, ends[k - 1 :], strict=True)]
        least = np.empty(len(cut), np.int64)
        order = sorted(range(len(cut)), key=cut.__getitem__)
        last, value = None, 0
        for i in order:  # within equal windows the smallest document comes first
            if cut[i][0] != last:
                last, value = cut[i]
            least[i] = value
        out = []
        for segment, local, doc, packed in group:
            at, n = spans[packed]
            marks = least[at : at + n] < doc
            if marks.any():
                out.append((segment, local, np.packbits(marks).tobytes()))
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        route, group, out = None, [], []
        for b in batches:
            for r, *rest in zip(*[b.column(i).to_pylist() for i in range(5)], strict=True):
                if r != route:
                    if len(group) > 1:
                        out += solve(group)
                    route, group = r, []
                group.append(tuple(rest))
            if len(out) > 10_000:
                yield marked(out)
                out = []
        if len(group) > 1:
            out += solve(group)
        yield marked(out)

    def marked(out: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([x[0] for x in out], pa.int64()), pa.array([x[1] for x in out], pa.int32()), pa.array([x[2] for x in out], pa.binary())], ["__segment", "__local", "__marks"])

    # one shuffle: rows of a route are brought together and lie side by side
    dealt = rows.select("__route", "__segment", "__local", F.col("doc_id"), "__packed").repartition(parts, "__route").sortWithinPartitions("__route")
    return dealt.mapInArrow(run, "__segment long, __local int, __marks binary")


def repeated_passages(docs: DataFrame, k: int = 50, m: int = 8, carry: list[str] | None = None, texts: bool = False, segment_bytes: int = 16 << 20, frequent: int = 512) -> DataFrame:
    """Remove each word covered by a window of k words that also starts in a document with a smaller doc_id.

    Windows are judged on the input. Null texts have no words; a document without an id neither loses words nor makes
    others lose any; rows that repeat an id don't count against each other. Returns doc_id, n_words, n_removed,
    kept_sha256, with `texts` also kept_text (null where nothing was removed), and the columns of `carry`.
    """
    spark, carry = docs.sparkSession, carry or []
    scratch = Scratch(spark, "passages")
    pairs = scratch.keep(_minimisers(docs, k, m), "minimisers", "snappy")
    shared = scratch.keep(pairs.groupBy("__min").agg(F.min("__doc").alias("__lo"), F.max("__doc").alias("__hi"), F.count(F.lit(1)).alias("__n")).where("__lo < __hi").select("__min", (F.col("__n") > frequent).alias("__often")), "shared", "snappy")
    wanted = pairs.join(shared, "__min").groupBy("__doc").agg(F.collect_list(F.when(~F.col("__often"), F.col("__min"))).alias("__some"), F.collect_list(F.when(F.col("__often"), F.col("__min"))).alias("__many"))
    chosen = docs.select(F.col("doc_id").cast("long").alias("__id"), F.col("text").alias("__text"), *[F.col(f"`{c}`").alias(f"__c{i}") for i, c in enumerate(carry)])
    asked = chosen.join(wanted, chosen["__id"] == wanted["__doc"], "left").drop("__doc")
    kept_schema = to_arrow_schema(chosen.select(*[f"__c{i}" for i in range(len(carry))]).schema)
    schema = pa.schema([*_OWN, *kept_schema])

    def rows(n: int, columns: dict[str, object], kept: list[pa.Array] | None) -> pa.RecordBatch:
        own = [pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(n, f.type) for f in _OWN]
        return pa.RecordBatch.from_arrays([*own, *(kept or [pa.nulls(n, f.type) for f in kept_schema])], schema=schema)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        segment = TaskContext.get().partitionId() << 24
        strings: dict[tuple[int, bytes], list[int]] = {}  # (route, packed): number, smallest id
        waiting: list[tuple[pa.RecordBatch, list]] = []
        held = 0

        def flush() -> Iterator[pa.RecordBatch]:
            for b, found in waiting:
                names = b.schema.names
                kind, removed, sha, out, marks, numbers, starts = [], [], [], [], [], [], []
                for doc, (words, runs) in zip(b.column("__id").to_pylist(), found, strict=True):
                    flagged = np.zeros(max(0, len(words) - k + 1), bool)
                    undecided = []
                    for key, at, n in runs:
                        number, least = strings[key]
                        if least < doc:
                            flagged[at : at + n] = True
                        else:
                            undecided.append((number, at))
                    kind.append(OPEN if undecided else DONE)
                    numbers.append([u[0] for u in undecided])
                    starts.append([u[1] for u in undecided])
                    if undecided:
                        removed.append(None)
                        sha.append(None)
                        out.append(b" ".join(words))
                        marks.append(np.packbits(flagged).tobytes())
                    else:
                        left, gone = keep_words(words, flagged, k)
                        joined = b" ".join(left)
                        removed.append(gone)
                        sha.append(hashlib.sha256(joined).hexdigest())
                        out.append(joined if gone and texts else None)
                        marks.append(None)
                yield rows(b.num_rows, {"__kind": kind, "__segment": [segment] * len(kind), "doc_id": b.column("__id"), "n_words": [len(f[0]) for f in found], "n_removed": removed, "kept_sha256": sha, "__marks": marks, "__strings": numbers, "__starts": starts, "__out": [None if o is None else o.decode() for o in out]}, [b.column(names.index(f.name)) for f in kept_schema])
            names = list(strings.items())
            for i in range(0, len(names), 8192):
                part = names[i : i + 8192]
                yield rows(len(part), {"__kind": [STRING] * len(part), "__segment": [segment] * len(part), "__local": [x[1][0] for x in part], "doc_id": [x[1][1] for x in part], "__route": [x[0][0] for x in part], "__packed": [x[0][1] for x in part]}, None)

        for b in slices(batches, text="__text"):
            data, offsets = text_bytes(b.column("__text"))
            starts, ends, bounds = word_spans(data, offsets)
            some, many = b.column("__some").to_pylist(), b.column("__many").to_pylist()
            ids = b.column("__id").to_pylist()
            found: list[tuple[list[bytes], list]] = [((t or "").encode().split(), []) for t in b.column("__text").to_pylist()]
            asking = np.array([bool(s or x) for s, x in zip(some, many, strict=True)])
            if asking.any():
                row, first, count, value = super_kmers(word_hashes(data, starts, ends), bounds, k, m)
                at = -1
                for i in np.flatnonzero(asking[row]).tolist():
                    if row[i] != at:
                        at = int(row[i])
                        words, runs = found[at]
                        usual, often, doc = set(some[at] or ()), set(many[at] or ()), ids[at]
                    v, f, n = int(value[i]), int(first[i]), int(count[i])
                    if v in usual:
                        keys = [((v, b" ".join(words[f : f + n + k - 1])), f, n)]
                    elif v in often:
                        single = [b" ".join(words[j : j + k]) for j in range(f, f + n)]
                        keys = [((int.from_bytes(hashlib.blake2b(s, digest_size=8).digest(), "little", signed=True), s), f + j, 1) for j, s in enumerate(single)]
                    else:
                        continue
                    for key, a, c in keys:
                        known = strings.get(key)
                        if known is None:
                            strings[key] = [len(strings), doc]
                        elif doc < known[1]:
                            known[1] = doc
                        held += len(key[1]) if known is None else 0
                        runs.append((key, a, c))
            waiting.append((b, found))
            held += len(data)
            if held >= segment_bytes:
                yield from flush()
                segment, held = segment + 1, 0
                strings.clear()
                waiting.clear()
        yield from flush()

    carried = ", ".join(f"__c{i} {docs.schema[c].dataType.simpleString()}" for i, c in enumerate(carry))
    every = scratch.keep(asked.mapInArrow(cut, _OWN_SQL + (", " + carried if carried else "")), "cut")
    scratch.drop("minimisers")
    marks = _bucketed(every.where(F.col("__kind") == STRING), k, scratch.partitions("cut"))
    result = ["doc_id", "n_words", "n_removed", "kept_sha256", "__out", *[f"__c{i}" for i in range(len(carry))]]
    done = every.where(F.col("__kind") == DONE).select(*result)
    open_ = every.where(F.col("__kind") == OPEN).select("__segment", "doc_id", "n_words", "__marks", "__strings", "__starts", "__out", *[f"__c{i}" for i in range(len(carry))])

    def close(left: pa.Table, right: pa.Table) -> pa.Table:
        bits = dict(zip(right.column("__local").to_pylist(), right.column("__marks").to_pylist(), strict=True))
        removed, sha, out = [], [], []
        for text, marks_, numbers, firsts in zip(*[left.column(c).to_pylist() for c in ("__out", "__marks", "__strings", "__starts")], strict=True):
            words = text.encode().split(b" ") if text else []
            n = max(0, len(words) - k + 1)
            flagged = np.unpackbits(np.frombuffer(marks_, np.uint8), count=n).astype(bool)
            for number, at in zip(numbers, firsts, strict=True):
                if number in bits:
                    more = np.unpackbits(np.frombuffer(bits[number], np.uint8)).astype(bool)[: n - at]
                    flagged[at : at + len(more)] |= more
            kept, gone = keep_words(words, flagged, k)
            joined = b" ".join(kept)
            removed.append(gone)
            sha.append(hashlib.sha256(joined).hexdigest())
            out.append(joined.decode() if gone and texts else None)
        columns = {"doc_id": left.column("doc_id"), "n_words": left.column("n_words"), "n_removed": pa.array(removed, pa.int64()), "kept_sha256": pa.array(sha, pa.string()), "__out": pa.array(out, pa.string())}
        return pa.table({**columns, **{f.name: left.column(f.name) for f in kept_schema}})

    closed_sql = "doc_id long, n_words long, n_removed long, kept_sha256 string, __out string" + (", " + carried if carried else "")
    closed = open_.groupBy("__segment").cogroup(marks.groupBy("__segment")).applyInArrow(close, closed_sql)
    both = done.unionByName(closed)
    return both.select("doc_id", "n_words", "n_removed", "kept_sha256", *([F.col("__out").alias("kept_text")] if texts else []), *[F.col(f"__c{i}").alias(f"__carried_{i}") for i in range(len(carry))])


def drop_repeated_passages(docs: DataFrame) -> DataFrame:
    """Documents with repeated passages taken out of their texts (and n_chars, if there, counted anew).

    A text that loses words becomes its other words joined by single spaces; all others stay as they are.
    """
    found = repeated_passages(docs, carry=docs.columns, texts=True)
    gone = F.col("n_removed") > 0
    out = []
    for i, c in enumerate(docs.columns):
        own = F.col(f"__carried_{i}")
        if c == "text":
            own = F.when(gone, F.col("kept_text")).otherwise(own)
        elif c == "n_chars":
            own = F.when(gone, F.char_length("kept_text").cast(docs.schema[c].dataType)).otherwise(own)
        out.append(own.alias(c))
    return found.select(*out)


def op10_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_passages(table(spark, sf_dir, "documents"))


#: All windows of all documents, grouped by their digests.
ORACLE = """
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
win AS (
  SELECT doc_id, unnest(range(1, len(w) - 48)) AS place, unnest(list_transform(range(1, len(w) - 48), lambda i: md5(array_to_string(w[i:i + 49], ' ')))) AS g FROM w WHERE len(w) >= 50
), hit AS (SELECT doc_id, place FROM (SELECT doc_id, place, min(doc_id) OVER (PARTITION BY g) AS least FROM win) WHERE least < doc_id),
gone AS (SELECT DISTINCT doc_id, unnest(range(place, place + 50)) AS place FROM hit),
word AS (SELECT doc_id, unnest(range(1, len(w) + 1)) AS place, unnest(w) AS word FROM w),
kept AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY place) AS t FROM word ANTI JOIN gone USING (doc_id, place) GROUP BY doc_id)
SELECT w.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256
FROM w LEFT JOIN kept USING (doc_id)
"""
