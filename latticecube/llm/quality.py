"""A quality classifier: ridge regression on random Fourier features of document statistics, calibrated isotonically.

The features approximate a Gaussian kernel; tasks sum their own normal equations, and one small system is solved on the
driver. Raw scores are calibrated by pooling adjacent violators over a fixed number of score bins, whose label sums
are counted over all training rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, LongType, StructField, StructType

from .common import Scratch, arrow_rows, crc_mod, gram_hashes, slices, table, text_bytes, word_hashes, word_spans

#: Statistics of a text, in the order of `statistics`.
NAMES = ("log_bytes", "log_words", "word_mean", "word_sd", "upper", "digit", "punct", "bar", "bang", "symbol", "high", "newline", "repeated", "top_word", "repeat3", "caps_word", "bare_word", "short_word", "line_words", "marked_word")
CALIBRATION_BINS = 512


def statistics(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """One row of numbers for each text of a batch laid end to end; zeros for an empty one."""
    n = len(offsets) - 1
    out = np.zeros((n, len(NAMES)))
    starts, ends, bounds = word_spans(data, offsets)
    hashes = word_hashes(data, starts, ends)
    lengths = (ends - starts).astype(np.float64)
    head, tail = data[starts], data[ends - 1]
    caps = (head >= 65) & (head <= 90)
    letter = (tail >= 97) & (tail <= 122) | (tail >= 65) & (tail <= 90) | (tail >= 128)
    odd = np.isin(tail, np.frombuffer(b"!#$%&*|~^@=+<>", np.uint8))
    grams = gram_hashes(hashes, 3, 17)
    for i in range(n):
        size, w = int(offsets[i + 1] - offsets[i]), slice(bounds[i], bounds[i + 1])
        words = int(bounds[i + 1] - bounds[i])
        if not size or not words:
            continue
        h = np.bincount(data[offsets[i] : offsets[i + 1]], minlength=256) / (size + 12)  # damped, so that a few bytes prove little
        _, often = np.unique(hashes[w], return_counts=True)
        g = grams[bounds[i] : bounds[i + 1] - 2] if words > 2 else hashes[w]
        punct = h[33:48].sum() + h[58:65].sum() + h[91:97].sum() + h[123:127].sum()
        out[i] = (
            np.log1p(size), np.log1p(words), lengths[w].mean(), lengths[w].std(), h[65:91].sum(), h[48:58].sum(), punct, h[124], h[33], h[[35, 36, 37, 38, 42, 64, 94, 126]].sum(), h[128:].sum(), h[10],
            (words - len(often)) / (words + 3), (often.max() - 1) / (words + 3), 1 - len(np.unique(g)) / len(g), caps[w].sum() / (words + 3), (~letter[w]).sum() / (words + 3), (lengths[w] <= 3).sum() / (words + 3), np.log1p(words / (1 + h[10] * size)), odd[w].sum() / (words + 3),
        )
    return out


@dataclass(frozen=True)
class Model:
    """Everything that a score needs; its size depends on the number of features only."""

    mean: np.ndarray
    scale: np.ndarray
    directions: np.ndarray
    phases: np.ndarray
    weights: np.ndarray
    edges: np.ndarray
    levels: np.ndarray

    def features(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -6, 6)
        f = np.cos(z @ self.directions + self.phases) * np.sqrt(2 / len(self.phases))
        return np.hstack([f, np.ones((len(x), 1))])

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.features(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.raw(x), self.edges, self.levels)


def pooled(values: np.ndarray, weights: np.ndarray) -> np.ndarray:
    """The non-decreasing sequence nearest to `values` in weighted squares."""
    blocks: list[list[float]] = []  # mean, weight, length
    for v, w in zip(values, weights, strict=True):
        blocks.append([v, w, 1])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            b, a = blocks.pop(), blocks.pop()
            total = a[1] + b[1]
            blocks.append([(a[0] * a[1] + b[0] * b[1]) / total if total else (a[0] + b[0]) / 2, total, a[2] + b[2]])
    return np.concatenate([np.full(int(k), m) for m, _, k in blocks]) if blocks else np.zeros(0)


def document_statistics(docs: DataFrame) -> DataFrame:
    """doc_id and its statistics `x`; null texts count as empty."""
    schema = pa.schema([("doc_id", pa.int64()), ("x", pa.list_(pa.float64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            x = statistics(*text_bytes(b.column("text")))
            yield arrow_rows({"doc_id": b.column("doc_id"), "x": list(x)}, schema)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, x array<double>")


def _matrix(column: pa.Array) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)


def train(rows: DataFrame, features: int = 256, ridge: float = 1e-4, width: float = 1.0, seed: int = 7) -> Model | None:
    """Fit from rows (x, y); None if there are none."""
    d = len(NAMES)
    sums = rows.agg(F.count(F.lit(1)).alias("n"), *[F.avg(F.col("x")[i]).alias(f"m{i}") for i in range(d)], *[F.stddev_pop(F.col("x")[i]).alias(f"s{i}") for i in range(d)]).first()
    if not sums["n"]:
        return None
    rng = np.random.default_rng(seed)
    scale = np.array([sums[f"s{i}"] for i in range(d)])
    first = Model(np.array([sums[f"m{i}"] for i in range(d)]), np.where(scale > 1e-9, scale, 1.0), rng.normal(0, 1 / (width * np.sqrt(d)), (d, features)), rng.uniform(0, 2 * np.pi, features), np.zeros(features + 1), np.zeros(1), np.zeros(1))
    k = features + 1

    def normal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((k, k + 1))
        for b in batches:
            if b.num_rows:
                f = first.features(_matrix(b.column("x")))
                total[:, :k] += f.T @ f
                total[:, k] += f.T @ b.column("y").to_numpy(zero_copy_only=False)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(k), pa.int32()), pa.array(list(total))], ["i", "v"])

    def added(t: pa.Table) -> pa.Table:
        return pa.table({"i": t.column("i").slice(0, 1), "v": pa.array([_matrix(t.column("v").combine_chunks()).sum(0)])})

    parts = rows.select("x", F.col("y").cast("double").alias("y")).mapInArrow(normal, "i int, v array<double>")
    whole = np.zeros((k, k + 1))
    for r in parts.groupBy("i").applyInArrow(added, "i int, v array<double>").collect():  # k rows
        whole[r["i"]] = r["v"]
    penalty = np.eye(k) * ridge * sums["n"]
    penalty[-1, -1] = 1e-9
    weights = np.linalg.solve(whole[:, :k] + penalty, whole[:, k])
    second = Model(first.mean, first.scale, first.directions, first.phases, weights, first.edges, first.levels)
    lo, hi = -0.25, 1.25

    def binned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                at = np.clip(((second.raw(_matrix(b.column("x"))) - lo) / (hi - lo) * CALIBRATION_BINS).astype(int), 0, CALIBRATION_BINS - 1)
                yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), b.column("y")], ["bin", "y"])

    found = rows.select("x", F.col("y").cast("double").alias("y")).mapInArrow(binned, "bin int, y double").groupBy("bin").agg(F.count(F.lit(1)).alias("n"), F.sum("y").alias("y")).orderBy("bin").collect()
    n, y = np.array([r["n"] for r in found], float), np.array([r["y"] for r in found])
    edges = lo + (np.array([r["bin"] for r in found]) + 0.5) * (hi - lo) / CALIBRATION_BINS
    return Model(first.mean, first.scale, first.directions, first.phases, weights, edges, pooled(y / n, n))


def labelled(stats: DataFrame, labels: DataFrame, label: str = "quality") -> DataFrame:
    """Statistics of labelled documents as rows (x, y); several labels of one id are averaged, null ones ignored."""
    y = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.avg(label).alias("y"))
    return stats.join(y, "doc_id").select("x", "y")


def score(stats: DataFrame, model: Model | None) -> DataFrame:
    """doc_id, held_out, score in 0..1 and predicted; 0.5 everywhere if nothing was learned."""
    schema = pa.schema([("doc_id", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                s = np.full(b.num_rows, 0.5) if model is None else np.clip(model.score(_matrix(b.column("x"))), 0, 1)
                yield arrow_rows({"doc_id": b.column("doc_id"), "score": s}, schema)

    out = stats.mapInArrow(run, "doc_id long, score double")
    return out.select("doc_id", (F.coalesce(crc_mod("doc_id", 3), F.lit(0)) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Scores of every document, learned from the labels of rows whose crc32(doc_id) mod 3 is not 1.

    Empty and null texts get the score of all-zero statistics; null ids and repeated rows are scored like others.
    """
    stats = Scratch(docs.sparkSession, "quality").keep(document_statistics(docs), "statistics")
    return score(stats, train(labelled(stats.where(crc_mod("doc_id", 3) != 1), labels)))


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that the classifier accepts, with all their columns, each row by its own text.

    Rows are written once with their statistics, which both training and the decision read.
    """
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("doc_id"), "text")
    row = StructField("row", whole.schema["row"].dataType)
    measured = StructType([row, StructField("doc_id", LongType()), StructField("x", ArrayType(DoubleType()))])

    def measure(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            x = statistics(*text_bytes(b.column("text")))
            yield pa.RecordBatch.from_arrays([b.column("row"), b.column("doc_id"), pa.array(list(x), pa.list_(pa.float64()))], ["row", "doc_id", "x"])

    rows = Scratch(docs.sparkSession, "quality").keep(whole.mapInArrow(measure, measured), "rows")
    model = train(labelled(rows.select("doc_id", "x").where(crc_mod("doc_id", 3) != 1), labels))

    def decide(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            good = np.ones(b.num_rows, bool) if model is None else model.score(_matrix(b.column("x"))) >= 0.5
            yield b.select(["row"]).filter(pa.array(good))

    return rows.select("row", "x").mapInArrow(decide, StructType([row])).select("row.*")


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
