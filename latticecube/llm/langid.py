"""Language identification by mixtures of languages.

Each language has a distribution over hashed byte n-grams, learned from counts over all training documents. A document
is a mixture of languages; expectation-maximisation estimates its proportions, and languages join its set one by one
for as long as the likelihood, less a penalty for each language, grows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, arrow_rows, crc_mod, crc_mod_py, slices, table, text_bytes

BINS = 1 << 13
#: Languages that a model may have: what the driver gathers and each worker holds is BINS numbers for each.
MOST_LANGUAGES = 1000
_A, _B = 1_103_515_245, 69_069


def gram_bins(data: np.ndarray, bins: int = BINS) -> np.ndarray:
    """Bins of all byte trigrams of a text, ASCII letters lower-cased."""
    if len(data) < 3:
        return np.zeros(0, np.int64)
    low = LOWER[data].astype(np.uint32)
    h = low[:-2] * np.uint32(_A & 0xFFFFFFFF) + low[1:-1] * np.uint32(_B) + low[2:] * np.uint32(2_654_435_761)
    return ((h ^ (h >> np.uint32(15))) % np.uint32(bins)).astype(np.int64)


def learn(labelled: DataFrame, bins: int = BINS) -> tuple[list[str], np.ndarray]:
    """(languages, log-probabilities of bins for each) from rows (text, lang); rows with a null in either don't count.

    Languages are ordered by their number of n-grams in training, the most frequent first. Each task sends one row of
    counts for each language that it met; their sums, languages x bins numbers, come to the driver. More than
    MOST_LANGUAGES distinct values of lang raise ValueError: such a column doesn't hold languages.
    """
    if labelled.where("text is not null and lang is not null").select("lang").distinct().limit(MOST_LANGUAGES + 1).count() > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: dict[str, np.ndarray] = {}
        for b in slices(batches):
            data, offsets = text_bytes(b.column("text"))
            for i, lang in enumerate(b.column("lang").to_pylist()):
                seen.setdefault(lang, np.zeros(bins, np.int64))
                seen[lang] += np.bincount(gram_bins(data[offsets[i] : offsets[i + 1]], bins), minlength=bins)
        for lang, n in seen.items():
            for at in range(0, bins, 1024):
                yield pa.RecordBatch.from_arrays([pa.array([lang]), pa.array([at], pa.int32()), pa.array([n[at : at + 1024].tolist()], pa.list_(pa.int64()))], ["lang", "at", "n"])

    rows = labelled.where("text is not null and lang is not null").select("text", "lang").mapInArrow(count, "lang string, at int, n array<long>")
    sums = rows.select("lang", "at", F.posexplode("n").alias("k", "n")).groupBy("lang", (F.col("at") + F.col("k")).alias("bin")).agg(F.sum("n").alias("n")).where("n > 0").collect()
    seen: dict[str, int] = {}
    for r in sums:
        seen[r["lang"]] = seen.get(r["lang"], 0) + r["n"]
    langs = sorted(seen, key=lambda x: (-seen[x], x))
    place, total = {x: i for i, x in enumerate(langs)}, np.full((len(langs), bins), 0.5)
    for r in sums:
        total[place[r["lang"]], r["bin"]] += r["n"]
    return langs, np.log(total / total.sum(1, keepdims=True))


def proportions(counts: np.ndarray, like: np.ndarray, steps: int = 25) -> tuple[np.ndarray, float]:
    """Mixture weights that expectation-maximisation reaches, and the log-likelihood. like: languages x n-grams."""
    n, k = counts.sum(), len(like)
    share = np.full(k, 1 / k)
    if k == 1:
        return share, float(counts @ np.log(like[0]))
    for _ in range(steps):
        joint = share[:, None] * like
        mixed = joint.sum(0)
        new = (joint / mixed) @ counts / n
        if np.abs(new - share).max() < 1e-4:
            share = new
            break
        share = new
    return share, float(counts @ np.log(share @ like))


def language_set(counts: np.ndarray, like: np.ndarray, penalty: float = 0.5) -> tuple[list[int], np.ndarray]:
    """Languages (indices) and weights with the best penalised likelihood, found by adding one language at a time."""
    cost = penalty * np.log(max(counts.sum(), 2.0)) + 4.0
    single = np.log(like) @ counts
    chosen = [int(single.argmax())]
    best, share = float(single.max()), np.ones(1)
    if len(like) == 1:
        return chosen, share
    everything, _ = proportions(counts, like)
    order = [int(x) for x in everything.argsort()[::-1] if int(x) != chosen[0] and everything[x] > 0.01]
    for x in order:
        s, ll = proportions(counts, like[[*chosen, x]])
        if ll - cost > best:
            chosen, share, best = [*chosen, x], s, ll - cost
    return chosen, share


_OUT = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("lang_pred", pa.string()), ("score", pa.float64()), ("lang_set", pa.string())])


def identify(docs: DataFrame, langs: list[str], logs: np.ndarray) -> DataFrame:
    """doc_id, held_out, lang_pred (of most weight), score (its weight) and lang_set (all languages with weights).

    `und` with score 0 for null texts and texts without a letter, or if nothing was learned. A text too short for any
    n-gram gets the most frequent language, as likely as any other. Null ids and repeated rows are kept.
    """
    bins = logs.shape[1] if len(langs) else BINS
    shared = docs.sparkSession.sparkContext.broadcast(np.exp(logs))  # at most MOST_LANGUAGES x bins numbers

    def one(text: str | None, data: np.ndarray, like: np.ndarray) -> tuple[str, float, str]:
        if not langs or text is None or not (any(map(str.isalpha, text[:256])) or any(map(str.isalpha, text))):
            return "und", 0.0, ""
        g = np.bincount(gram_bins(data, bins), minlength=bins)
        used = np.flatnonzero(g)
        if not len(used):  # one or two bytes
            return langs[0], 1 / len(langs), langs[0]
        who, share = language_set(g[used].astype(np.float64), like[:, used])
        top = int(share.argmax())
        return langs[who[top]], float(min(1.0, share[top])), " ".join(f"{langs[w]}:{s:.4f}" for w, s in sorted(zip(who, share, strict=True), key=lambda x: -x[1]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            data, offsets = text_bytes(b.column("text"))
            ids = b.column("doc_id").to_pylist()
            found = [one(t, data[offsets[i] : offsets[i + 1]], shared.value) for i, t in enumerate(b.column("text").to_pylist())]
            yield arrow_rows({"doc_id": ids, "held_out": [crc_mod_py(x, 3) == 1 for x in ids], "lang_pred": [f[0] for f in found], "score": [f[1] for f in found], "lang_set": [f[2] for f in found]}, _OUT)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double, lang_set string")


def op9_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return identify(docs, *learn(docs.where(crc_mod("doc_id", 3) != 1)))
