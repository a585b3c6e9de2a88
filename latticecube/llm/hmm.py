"""A hidden Markov language model over word classes, with an add-one unigram model beside it.

A word falls into one of a fixed number of classes (a hash of the word). Latent states emit classes, and a class emits
its words by their counts, so that a text's probability under the model is exact and sums to one over all texts of the
known words and one unknown word for each class: state transitions and class emissions come from Baum-Welch, whose expected counts tasks
add up over their own documents; within a class, a word's share is (c + 1) / (the class's count + its distinct words + 1).

Sequences are cut into blocks of equal length and all blocks of a batch advance together; a block's effect on any
entering state is one small scaled matrix, and products of those matrices chain the blocks, so the forward recursion
stays exact for whole texts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import LOWER, Scratch, arrow_rows, crc_mod_py, slices, table, text_bytes, word_hashes, word_spans

STATES, CLASSES, BLOCK = 4, 2048, 32
DOC, WORD = 0, 1
#: The end of a text is a token of its own class, the last one.
END = CLASSES


# --------------------------------------------------------------------------- recursions
class Hmm:
    """Initial, transition and class-emission probabilities."""

    def __init__(self, start: np.ndarray, move: np.ndarray, emit: np.ndarray):
        self.start, self.move, self.emit = start, move, emit  # (K), (K, K), (classes, K)

    @classmethod
    def seeded(cls, classes: np.ndarray, states: int = STATES, seed: int = 5) -> Hmm:
        """Emissions near the overall class shares `classes`, told apart by fixed noise; sticky states."""
        rng = np.random.default_rng(seed)
        emit = (classes / classes.sum())[:, None] * rng.exponential(1.0, (len(classes), states))
        move = np.full((states, states), 0.01 / max(1, states - 1))
        np.fill_diagonal(move, 0.99 if states > 1 else 1.0)
        return cls(np.full(states, 1 / states), move, emit / emit.sum(0))

    def _blocks(self, sequences: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        """Classes in rows of BLOCK (padded with -1), and the first row of each sequence."""
        sizes = np.array([len(s) for s in sequences])
        count = -(-sizes // BLOCK)
        first = np.cumsum(count) - count
        grid = np.full((int(count.sum()), BLOCK), -1, np.int32)
        flat = np.concatenate(sequences) if len(sequences) else np.zeros(0, np.int32)
        inner = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        grid[np.repeat(first, sizes) + inner // BLOCK, inner % BLOCK] = flat
        return grid, first

    def _emissions(self, grid: np.ndarray, t: int) -> np.ndarray:
        e = self.emit[np.maximum(grid[:, t], 0)]
        e[grid[:, t] < 0] = 1.0
        return e

    def _entering(self, grid: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """State weights entering each block (scaled to 1), each block's matrix, and each sequence's log-likelihood."""
        n, k = len(grid), len(self.start)
        effect = np.broadcast_to(np.eye(k), (n, k, k)).copy()
        scale = np.zeros(n)
        for t in range(BLOCK):
            # columns of a move are scaled by emissions, so one product serves all blocks
            after = (effect.reshape(-1, k) @ self.move).reshape(n, k, k) * self._emissions(grid, t)[:, None, :]
            ended = np.flatnonzero(grid[:, t] < 0)
            after[ended] = effect[ended]
            effect = after
            if t % 8 == 7:
                top = effect.max((1, 2))
                scale += np.log(top)
                effect /= top[:, None, None]
        # the start weights are those of a state before the first token
        enter = np.empty((n, k))
        loglik = np.zeros(len(first))
        count = np.diff(np.append(first, n))
        now = np.broadcast_to(self.start, (len(first), k)).copy()
        for j in range(int(count.max(initial=0))):
            who = np.flatnonzero(count > j)
            at = first[who] + j
            enter[at] = now[who]
            after = np.einsum("bi,bij->bj", now[who], effect[at])
            total = after.sum(1)
            loglik[who] += np.log(total) + scale[at]
            now[who] = after / total[:, None]
        return enter, effect, loglik

    def loglik(self, sequences: list[np.ndarray]) -> np.ndarray:
        """Exact natural log-probability of each class sequence (not empty)."""
        grid, first = self._blocks(sequences)
        return self._entering(grid, first)[2]

    def expected(self, sequences: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
        """Expected starts, moves and emissions over the sequences, and their log-likelihood."""
        grid, first = self._blocks(sequences)
        n, k = len(grid), len(self.start)
        enter, effect, loglik = self._entering(grid, first)
        count = np.diff(np.append(first, n))
        leave = np.empty((n, k))  # backward weights behind each block
        now = np.ones((len(first), k)) / k
        for j in range(int(count.max(initial=0)) - 1, -1, -1):
            who = np.flatnonzero(count > j)
            at = first[who] + j
            leave[at] = now[who]
            before = np.einsum("bij,bj->bi", effect[at], now[who])
            now[who] = before / before.sum(1)[:, None]
        ahead = np.empty((BLOCK + 1, n, k))
        ahead[0] = enter
        for t in range(BLOCK):
            live = (grid[:, t] >= 0)[:, None]
            a = (ahead[t] @ self.move) * self._emissions(grid, t)
            ahead[t + 1] = np.where(live, a / a.sum(1, keepdims=True), ahead[t])
        starts, moves, emits = np.zeros(k), np.zeros((k, k)), np.zeros(self.emit.shape)
        back = leave
        for t in range(BLOCK - 1, -1, -1):
            live = grid[:, t] >= 0
            e = self._emissions(grid, t)
            weighted = e * back
            total = ((ahead[t] @ self.move) * weighted).sum(1)
            part = (ahead[t] / total[:, None])[live]
            moves += part.T @ weighted[live] * self.move
            share = ((ahead[t] @ self.move) * weighted / total[:, None])[live]
            c = grid[live, t]
            for s in range(k):
                emits[:, s] += np.bincount(c, share[:, s], minlength=len(emits))
            before = weighted @ self.move.T
            back = np.where(live[:, None], before / before.sum(1, keepdims=True), back)
        opening = enter[first] * back[first]
        starts += (opening / opening.sum(1, keepdims=True)).sum(0)
        return starts, moves, emits, float(loglik.sum())


# --------------------------------------------------------------------------- corpus counts
_OWN = pa.schema([("__kind", pa.int32()), ("__segment", pa.int64()), ("doc_id", pa.int64()), ("held_out", pa.bool_()), ("__words", pa.list_(pa.int32())), ("__local", pa.int32()), ("__word", pa.binary()), ("__class", pa.int32()), ("__n", pa.int64())])
_OWN_SQL = "__kind int, __segment long, doc_id long, held_out boolean, __words array<int>, __local int, __word binary, __class int, __n long"


def _local_counts(docs: DataFrame, segment_bytes: int) -> DataFrame:
    """Documents as local word numbers, and each segment's words with their class and count in training documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        segment, held = TaskContext.get().partitionId() << 24, 0
        numbers: dict[bytes, int] = {}
        classes: list[np.ndarray] = []
        counts = np.zeros(0, np.int64)

        def rows(n: int, columns: dict[str, object]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(n, f.type) for f in _OWN], schema=_OWN)

        def flush() -> Iterator[pa.RecordBatch]:
            names = list(numbers)
            found = np.concatenate(classes) if classes else np.zeros(0, np.int32)
            for i in range(0, len(names), 100_000):
                part = names[i : i + 100_000]
                yield rows(len(part), {"__kind": [WORD] * len(part), "__segment": [segment] * len(part), "__local": np.arange(i, i + len(part)), "__word": part, "__class": found[i : i + len(part)], "__n": counts[i : i + len(part)]})

        for b in slices(batches):
            data, offsets = text_bytes(b.column("text"))
            low = LOWER[data]
            starts, ends, bounds = word_spans(low, offsets)
            hashes = word_hashes(low, starts, ends)
            _, first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
            raw = low.tobytes()
            fresh, local = [], np.empty(len(first), np.int32)
            for j, i in enumerate(first.tolist()):  # one step for each word that differs in this slice
                w = raw[starts[i] : ends[i]]
                k = numbers.get(w)
                if k is None:
                    k = numbers[w] = len(numbers)
                    fresh.append(i)
                local[j] = k
            classes.append((hashes[fresh] % np.uint64(CLASSES)).astype(np.int32))
            words = local[inverse]
            ids = b.column("doc_id").to_pylist()
            out = [crc_mod_py(x, 7) == 2 for x in ids]
            counts = np.concatenate([counts, np.zeros(len(numbers) - len(counts), np.int64)])
            trained = np.repeat(~np.array(out, bool), np.diff(bounds))
            counts += np.bincount(words[trained], minlength=len(counts))
            yield rows(len(ids), {"__kind": [DOC] * len(ids), "__segment": [segment] * len(ids), "doc_id": b.column("doc_id"), "held_out": out, "__words": pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(words, pa.int32()))})
            held += len(data)
            if held >= segment_bytes:
                yield from flush()
                segment, held, counts = segment + 1, 0, np.zeros(0, np.int64)
                numbers.clear()
                classes.clear()
        yield from flush()

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, _OWN_SQL)


_SEEN = pa.schema([("doc_id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("__logs", pa.float64()), ("__within", pa.float64()), ("__classes", pa.binary())])
_SEEN_SQL = "doc_id long, held_out boolean, n_tokens long, n_known long, __logs double, __within double, __classes binary"


def _sequences(column: pa.Array) -> list[np.ndarray]:
    return [np.append(np.frombuffer(x, np.uint16).astype(np.int32), END) for x in column.to_pylist()]


def _grouped(batches: Iterator[pa.RecordBatch], tokens: int = 400_000) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    """Batches cut to a bounded number of tokens (a longer text stands alone)."""
    for b in slices(batches, 2 * tokens, "__classes"):
        yield b, _sequences(b.column("__classes"))


def _summed(rows: DataFrame) -> dict[int, np.ndarray]:
    """Element-wise sums of vectors `v` by their number `i`."""

    def added(t: pa.Table) -> pa.Table:
        v = t.column("v").combine_chunks()
        return pa.table({"i": t.column("i").slice(0, 1), "v": pa.array([v.flatten().to_numpy().reshape(len(v), -1).sum(0)])})

    return {r["i"]: np.array(r["v"]) for r in rows.groupBy("i").applyInArrow(added, "i int, v array<double>").collect()}


def baum_welch(rows: DataFrame, model: Hmm, rounds: int, smooth: np.ndarray) -> Hmm:
    """Rounds of re-estimation over all rows (__classes); tasks send the sums of their expected counts.

    smooth: class shares that are added to each state's emissions, so that none is zero.
    """
    k, spark = len(model.start), rows.sparkSession
    for _ in range(rounds):
        shared = spark.sparkContext.broadcast(model)  # its size depends on states and classes only

        def expect(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            total = None
            for _, sequences in _grouped(batches):
                got = shared.value.expected(sequences)
                total = list(got) if total is None else [a + b for a, b in zip(total, got, strict=True)]
            if total is not None:
                vectors = [np.concatenate([total[0], total[1].ravel(), [total[3]]]), *total[2].T]
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(k + 1), pa.int32()), pa.array(vectors)], ["i", "v"])

        sums = _summed(rows.select("__classes").mapInArrow(expect, "i int, v array<double>"))
        if not sums:
            return model
        start, move = sums[0][:k] + 1.0, sums[0][k : k + k * k].reshape(k, k) + 1.0
        emit = np.stack([sums[s + 1] + smooth for s in range(k)], 1)
        model = Hmm(start / start.sum(), move / move.sum(1, keepdims=True), emit / emit.sum(0))
    return model


def score_corpus(docs: DataFrame, rounds: int = 3, states: int = STATES, segment_bytes: int = 24 << 20) -> DataFrame:
    """Score all documents with a model of those whose crc32(doc_id) mod 7 is not 2.

    Null and empty texts are one end token; null ids count as training rows; repeated rows are all counted and scored.
    Returns doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score (log10 probabilities).
    """
    scratch = Scratch(docs.sparkSession, "lm")
    every = scratch.keep(_local_counts(docs, segment_bytes), "local")
    words, texts = every.where(F.col("__kind") == WORD), every.where(F.col("__kind") == DOC)
    # a word has one row for each segment that holds it, so the commonest has one for each `segment_bytes` of input
    words = words.select("__segment", "__local", "__word", "__class", "__n").repartition(scratch.partitions("local"), "__word")
    counted = scratch.keep(words.select("__segment", "__local", "__class", F.sum("__n").over(Window.partitionBy("__word")).alias("__c"), F.row_number().over(Window.partitionBy("__word").orderBy("__segment")).alias("__nth")), "counted", "snappy")
    trained = texts.where(~F.col("held_out"))
    ends = trained.count()
    classes = counted.where("__nth = 1 and __c > 0").groupBy("__class").agg(F.sum("__c").alias("n"), F.count(F.lit(1)).alias("v")).collect()  # at most CLASSES rows
    tokens, distinct = np.zeros(CLASSES + 1), np.zeros(CLASSES + 1)
    for r in classes:
        tokens[r["__class"]], distinct[r["__class"]] = r["n"], r["v"]
    tokens[END], distinct[END] = ends, 1 if ends else 0
    total, vocabulary = int(tokens.sum()), int(distinct.sum())
    # log10 of a class's denominator; each class keeps one part for words that training has not seen
    below = np.log10(np.maximum(tokens + distinct + 1, 1))
    end_log, end_within = float(np.log10(ends + 1)), float(np.log10(ends + 1) - below[END])

    def look_up(left: pa.Table, right: pa.Table) -> pa.Table:
        n = right.num_rows
        c, of = np.zeros(n, np.int64), np.zeros(n, np.int64)
        at = right.column("__local").to_numpy()
        c[at], of[at] = right.column("__c").to_numpy(), right.column("__class").to_numpy()
        logs = np.log10(c + 1.0)
        within, known = logs - below[of], c > 0
        rows: dict[str, list] = {f.name: [] for f in _SEEN}
        for chunk in left.to_batches():
            lists = chunk.column("__words")
            offs, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
            for i in range(chunk.num_rows):
                w = flat[offs[i] : offs[i + 1]]
                rows["n_tokens"].append(len(w) + 1)
                rows["n_known"].append(int(known[w].sum()) + (ends > 0))
                rows["__logs"].append(float(logs[w].sum()) + end_log)
                rows["__within"].append(float(within[w].sum()) + end_within)
                rows["__classes"].append(of[w].astype(np.uint16).tobytes())
            rows["doc_id"] += chunk.column("doc_id").to_pylist()
            rows["held_out"] += chunk.column("held_out").to_pylist()
        return pa.table({f.name: pa.array(rows[f.name], f.type) for f in _SEEN})

    seen = scratch.keep(texts.select("__segment", "doc_id", "held_out", "__words").groupBy("__segment").cogroup(counted.select("__segment", "__local", "__class", "__c").groupBy("__segment")).applyInArrow(look_up, _SEEN_SQL), "seen")
    scratch.drop("local")
    scratch.drop("counted")
    shares = tokens + 1.0
    model = baum_welch(seen.where(~F.col("held_out")), Hmm.seeded(shares, states), rounds, shares / shares.sum())
    shared = docs.sparkSession.sparkContext.broadcast(model)
    schema = pa.schema([*list(_SEEN)[:4], ("train_tokens", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b, sequences in _grouped(batches):
            n = b.column("n_tokens").to_numpy()
            base = b.column("__logs").to_numpy() - n * np.log10(total + vocabulary + 1)
            yield arrow_rows({**{x: b.column(x) for x in ("doc_id", "held_out", "n_tokens", "n_known")}, "train_tokens": np.full(b.num_rows, total), "base_score": base, "score": shared.value.loglik(sequences) / np.log(10) + b.column("__within").to_numpy()}, schema)

    return seen.mapInArrow(finish, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def op8_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_corpus(table(spark, sf_dir, "documents"))
