"""Near-duplicates by circulant MinHash, banding and exact verification.

All coordinates of a signature come from two permutations of one universe: the first scatters a document's shingles, the
second, shifted circularly by 0, 1, 2, ..., gives a coordinate by the least image for each shift. Documents that agree
in all rows of a band are candidates, and full sets decide.

Groups are never turned into pairs:

* documents with equal sets are one node (equal 128-bit sums of their shingles' hashes and equal size);
* each node is first held against one leader, the least node that shares most of its bands; verified links contract;
* then only buckets with nodes of different components are looked at, within tasks: signatures mark the nodes with a
  candidate in another component (an estimate above the threshold less 4.5 standard errors), and full sets of those
  decide, skipping pairs that links of the bucket connect already. So no pairs are shuffled, only nodes and links;
* a bucket's largest component needs no looking into: its nodes meet the others only, so a bucket of n nodes with o
  outside of that component is dealt as about n * o / BLOCK rows, however large n is.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, Scratch, arrow_rows, gram_hashes, mix64, multipliers, slices, table, text_bytes, word_hashes, word_spans

SHINGLE, BANDS, ROWS = 5, 45, 5
THRESHOLD = (75, 100)  # intersection * 100 >= 75 * union
_FIRST, _SECOND = np.uint64(0x5851F42D4C957F2D), np.uint32(0x85EBCA6B)
#: Nodes of either side that a task compares at once, and documents that one copy of a leader's set serves. Both only
#: say how work is cut; results are the same for any value.
BLOCK, SERVED = 256, 64
#: Places in which the rows of one bucket are joined.
SALTS = 16


# --------------------------------------------------------------------------- sketches
def shingle_sets(data: np.ndarray, offsets: np.ndarray, size: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct hashes of the word shingles of texts laid end to end, A-Z lowered.

    A text with fewer words than `size` has one shingle, all its words; one without words has none.
    """
    low = LOWER[data]
    starts, ends, bounds = word_spans(low, offsets)
    words = word_hashes(low, starts, ends)
    grams = gram_hashes(words, size, 29)
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= size:
            out.append(np.unique(grams[a : b - size + 1]))
        elif b > a:
            out.append(mix64(np.array([(words[a:b] * multipliers(b - a, 31)).sum()], np.uint64) + np.uint64(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def signatures(sets: list[np.ndarray], width: int) -> np.ndarray:
    """(sets, width) coordinates; the sets must not be empty."""
    out = np.empty((len(sets), width), np.uint32)
    sizes = np.array([len(s) for s in sets])
    ends = np.cumsum(sizes)
    at = 0
    while at < len(sets):
        base = ends[at] - sizes[at]
        to = max(at + 1, int(np.searchsorted(ends, base + (1 << 15), side="right")))
        place = (mix64(np.concatenate(sets[at:to]) ^ _FIRST) >> np.uint64(32)).astype(np.uint32)
        starts = ends[at:to] - sizes[at:to] - base
        x, y = np.empty_like(place), np.empty_like(place)
        for shift in range(width):
            np.add(place, np.uint32(shift), out=x)
            np.right_shift(x, 16, out=y)
            np.bitwise_xor(x, y, out=x)
            np.multiply(x, _SECOND, out=x)
            np.right_shift(x, 13, out=y)
            np.bitwise_xor(x, y, out=x)
            np.multiply(x, np.uint32(0xC2B2AE35), out=x)
            np.right_shift(x, 16, out=y)
            np.bitwise_xor(x, y, out=x)
            out[at:to, shift] = np.minimum.reduceat(x, starts)
        at = to
    return out


def band_keys(sig: np.ndarray, rows: int) -> np.ndarray:
    """A 64-bit key for each band of `rows` coordinates; its number is part of it."""
    n, width = sig.shape
    total = (sig.reshape(n, width // rows, rows).astype(np.uint64) * multipliers(rows, 37)).sum(2)
    return mix64(total ^ multipliers(width // rows, 41)).view(np.int64)


_SKETCH = pa.schema([("doc_id", pa.int64()), ("n_shingles", pa.int64()), ("__a", pa.int64()), ("__b", pa.int64()), ("__bands", pa.list_(pa.int64())), ("__sig", pa.binary())])
_SKETCH_SQL = "doc_id long, n_shingles long, __a long, __b long, __bands array<long>, __sig binary"


def _sketches(docs: DataFrame, bands: int, rows: int, shingle: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = shingle_sets(*text_bytes(b.column("text")), shingle)
            full = [s for s in sets if len(s)]
            sig = signatures(full, bands * rows) if full else np.zeros((0, bands * rows), np.uint32)
            keys, short, at = list(band_keys(sig, rows)), sig.astype(np.uint8), 0
            columns: dict[str, list] = {f.name: [] for f in _SKETCH}
            for s in sets:
                columns["n_shingles"].append(len(s))
                columns["__a"].append(int(mix64(s ^ np.uint64(43)).sum().view(np.int64)) if len(s) else 0)
                columns["__b"].append(int(mix64(s ^ np.uint64(47)).sum().view(np.int64)) if len(s) else 0)
                columns["__bands"].append(keys[at] if len(s) else [])
                columns["__sig"].append(short[at].tobytes() if len(s) else b"")
                at += len(s) > 0
            columns["doc_id"] = b.column("doc_id")
            yield arrow_rows(columns, _SKETCH)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, _SKETCH_SQL)


# --------------------------------------------------------------------------- components
def components(edges: DataFrame, scratch: Scratch, label: str) -> DataFrame:
    """(node, root): the least node of each node's component, for nodes with an edge (u, v).

    Alternates two steps that keep connectivity: every larger neighbour, then every smaller one, is hung onto the least
    neighbour. Neighbours are never gathered: minima are aggregated and joined back.
    """
    e = scratch.keep(edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), f"{label}0", "snappy")
    step = 0
    while True:
        # done when every edge leads to a node that leads nowhere, and each node has one
        many = e.groupBy("u").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("u")
        if many.unionByName(e.select("u").join(e.select(F.col("v").alias("u")), "u", "left_semi")).isEmpty():
            return e.select(F.col("u").alias("node"), F.col("v").alias("root"))
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = scratch.keep(large, f"{label}{step}large", "snappy")
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.col("v").alias("x"), "u", "m")
        small = small.select(F.col("x").alias("u"), F.col("m").alias("v")).union(small.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        step += 1
        e = scratch.keep(small, f"{label}{step}", "snappy")


def forest_roots(parents: DataFrame, scratch: Scratch, label: str) -> DataFrame:
    """(node, root) for rows (u, v), one for each u, with v < u: every node takes its parent's parent until all are roots.

    Each round halves the depth, so a chain of d links takes log2(d) + 1 of them.
    """
    e, step = parents, 0
    while True:
        up = e.select(F.col("u").alias("v"), F.col("v").alias("__up"))
        e = scratch.keep(e.join(up, "v", "left").select("u", F.coalesce("__up", "v").alias("v"), F.col("__up").isNotNull().alias("moved")), f"{label}{step}", "snappy")
        step += 1
        if e.where("moved").isEmpty():
            return e.select(F.col("u").alias("node"), F.col("v").alias("root"))


# --------------------------------------------------------------------------- verification
def _similar(a: np.ndarray, b: np.ndarray) -> bool:
    if min(len(a), len(b)) * THRESHOLD[1] < max(len(a), len(b)) * THRESHOLD[0]:
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both * THRESHOLD[1] >= THRESHOLD[0] * (len(a) + len(b) - both)


def _verified(rows: DataFrame, parts: int) -> DataFrame:
    """Links (u, v) among rows (__group, __salt, __role, node, __set): each of role 1 with its group's of role 0."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, lead = None, []
        for b in batches:
            u, v = [], []
            for group, salt, role, node, raw in zip(*[b.column(i) for i in range(5)], strict=True):
                key, mine = (group.as_py(), salt.as_py()), np.frombuffer(raw.as_buffer(), np.uint64)
                if key != at:
                    at, lead = key, []
                if role.as_py() == 0:
                    lead.append(mine.copy())
                elif any(_similar(x, mine) for x in lead):
                    u.append(node.as_py())
                    v.append(key[0])
            yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    return rows.select("__group", "__salt", "__role", "node", "__set").repartition(parts, "__group", "__salt").sortWithinPartitions("__group", "__salt", "__role").mapInArrow(run, "u long, v long")


def _salted(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Pairs (node, leader) with a salt, and the (leader, salt) copies that they need."""
    counts = pairs.groupBy("leader").agg(F.ceil(F.count(F.lit(1)) / SERVED).cast("int").alias("__copies"))
    salted = pairs.join(counts, "leader").select("node", "leader", F.pmod(F.hash("node"), F.col("__copies")).alias("__salt"))
    return salted, counts.select("leader", F.explode(F.expr("sequence(0, __copies - 1)")).alias("__salt"))


def _sets_of(docs: DataFrame, wanted: DataFrame, shingle: int) -> DataFrame:
    """(node, leader, __salt, __set): the full sets of the documents in `wanted` (node, leader, __salt)."""
    schema = pa.schema([("node", pa.int64()), ("leader", pa.int64()), ("__salt", pa.int32()), ("__set", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = shingle_sets(*text_bytes(b.column("text")), shingle)
            yield arrow_rows({**{n: b.column(n) for n in ("node", "leader", "__salt")}, "__set": [s.tobytes() for s in sets]}, schema)

    texts = docs.select(F.col("doc_id").cast("long").alias("node"), "text")
    return texts.join(wanted, "node").select("node", "leader", "__salt", "text").mapInArrow(run, "node long, leader long, __salt int, __set binary")


# --------------------------------------------------------------------------- between components
def _sides(rows: DataFrame) -> DataFrame:
    """Rows (__key, node, root, ...) of buckets with more than one component, told from those of its largest.

    Adds `__large` (is this the bucket's largest component?), `__m` (nodes of that) and `__o` (nodes of all others).
    """
    each = rows.groupBy("__key", "root").agg(F.count(F.lit(1)).alias("__c"))
    top = each.groupBy("__key").agg(F.max_by("root", F.struct("__c", "root")).alias("__top"), F.max("__c").alias("__m"), (F.sum("__c") - F.max("__c")).alias("__o")).where("__o > 0")
    # a bucket may hold a third of all nodes: its rows meet their one row of `top` in SALTS places
    top = top.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = rows.withColumn("__salt", F.pmod(F.hash("node", F.lit(59)), F.lit(SALTS)))
    return salted.join(top, ["__key", "__salt"]).withColumn("__large", F.col("root") == F.col("__top")).drop("__top", "__salt")


def _by_bucket(rows: DataFrame, columns: tuple[str, ...], solve: Callable[[pa.Table], pa.RecordBatch], result: str) -> DataFrame:
    """Apply `solve` to the rows (those of `_sides`, with `columns`) of each bucket.

    A bucket of at most BLOCK nodes is one group. In a larger one, chunks of the nodes outside of the largest component
    meet each chunk of that component, and each other; `__side` tells the two chunks of a group (1 and 2), and is 0 if
    all of a group's nodes may meet.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, []
        for b in batches:
            if not b.num_rows:
                continue
            keys = np.stack([b.column(c).to_numpy() for c in ("__key", "__x", "__y")], 1)
            edges = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(1)) + 1).tolist(), b.num_rows]
            for lo, hi in zip(edges[:-1], edges[1:], strict=True):
                key = tuple(keys[lo].tolist())
                if key != at:
                    if held:
                        yield solve(pa.Table.from_batches(held))
                    at, held = key, []
                held.append(b.slice(lo, hi - lo))
        if held:
            yield solve(pa.Table.from_batches(held))

    chunk = "pmod(hash(node, 53), {})".format
    # groups (x, y): x a chunk of the others; y another one, or a chunk of the largest component as -1 - its number
    spread = rows.withColumns({"__ox": F.expr(f"CAST(ceil(__o / {BLOCK}) AS INT)"), "__mx": F.expr(f"CAST(ceil(__m / {BLOCK}) AS INT)")}).withColumn(
        "__to",
        F.expr(f"""CASE WHEN __m + __o <= {BLOCK} THEN array(named_struct('x', 0, 'y', 0, 'side', 0))
          WHEN __large THEN transform(sequence(0, __ox - 1), i -> named_struct('x', i, 'y', -1 - {chunk("__mx")}, 'side', 2))
          ELSE concat(transform(sequence(0, __mx - 1), i -> named_struct('x', {chunk("__ox")}, 'y', -1 - i, 'side', 1)),
            transform(sequence(0, __ox - 1), i -> named_struct('x', least({chunk("__ox")}, i), 'y', greatest({chunk("__ox")}, i), 'side', CASE WHEN {chunk("__ox")} = i THEN 0 WHEN {chunk("__ox")} < i THEN 1 ELSE 2 END))) END"""),
    )
    spread = spread.select("__key", F.explode("__to").alias("__to"), "node", *columns).select("__key", F.col("__to.x").alias("__x"), F.col("__to.y").alias("__y"), F.col("__to.side").alias("__side"), "node", *columns)
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return spread.repartition(parts, "__key", "__x", "__y").sortWithinPartitions("__key", "__x", "__y").mapInArrow(run, result)


class _Bucket:
    """The arrays of one bucket, and who may be near whom."""

    def __init__(self, t: pa.Table, width: int):
        self.node, self.root, self.size, self.side = (t.column(c).to_numpy() for c in ("node", "root", "n_shingles", "__side"))
        self.sig = np.frombuffer(b"".join(t.column("__sig").to_pylist()), np.uint8).reshape(t.num_rows, width)
        self.cut = 0.75 - 4.5 * np.sqrt(0.75 * 0.25 / width)

    def near(self, i: int, others: np.ndarray) -> np.ndarray:
        """Those of `others` (places) that fit node i in size and by their estimated similarity."""
        j = others[(np.minimum(self.size[others], self.size[i]) * THRESHOLD[1] >= np.maximum(self.size[others], self.size[i]) * THRESHOLD[0])]
        if not len(j):
            return j
        same = (self.sig[j] == self.sig[i]).mean(1)
        return j[(same - 1 / 256) / (1 - 1 / 256) >= self.cut]

    def across(self, i: int, root: np.ndarray) -> np.ndarray:
        """Places of the other chunk (or of this one, if it is alone) whose component is another one."""
        return np.flatnonzero((root != root[i]) & ((self.side == 0) | (self.side != self.side[i])))


def _with_candidates(active: DataFrame, width: int) -> DataFrame:
    """The rows whose node has, in its bucket, a candidate in another component by signature."""

    def solve(t: pa.Table) -> pa.RecordBatch:
        b = _Bucket(t, width)
        marked = np.zeros(len(b.node), bool)
        for i in range(len(b.node)):
            if not marked[i]:
                j = b.near(i, b.across(i, b.root))
                marked[j] = True
                marked[i] = len(j) > 0
        out = t.select(["__key", "node", "root", "n_shingles", "__sig"]).filter(pa.array(marked)).combine_chunks()
        return out.to_batches()[0] if out.num_rows else pa.RecordBatch.from_pylist([], schema=out.schema)

    found = _by_bucket(active, ("root", "n_shingles", "__sig"), solve, "__key long, node long, root long, n_shingles long, __sig binary")
    return found.dropDuplicates(["__key", "node"])  # a node of a large bucket may be marked in several pairs of chunks


def _linked(marked: DataFrame, width: int) -> DataFrame:
    """Links (u, v) that connect components, found in each bucket with full sets.

    Rows as before with `__set`. A pair is tested unless links of this bucket connect it already, so a bucket gives
    fewer links than it has nodes.
    """

    def solve(t: pa.Table) -> pa.RecordBatch:
        b = _Bucket(t, width)
        sets = [np.frombuffer(x.as_buffer(), np.uint64) for x in t.column("__set").combine_chunks()]
        root = b.root.copy()
        u, v = [], []
        for i in range(len(b.node)):
            j = b.across(i, root)
            j = b.near(i, j[(j > i) | (b.side[j] == 2)] if b.side[i] != 2 else j[:0])
            if not len(j):
                continue
            sizes = np.array([len(sets[x]) for x in j])
            other = np.concatenate([sets[x] for x in j])
            at = np.searchsorted(sets[i], other)
            hit = sets[i][np.minimum(at, len(sets[i]) - 1)] == other
            both = np.add.reduceat(hit.astype(np.int64), np.cumsum(sizes) - sizes)
            for x in j[both * THRESHOLD[1] >= THRESHOLD[0] * (len(sets[i]) + sizes - both)]:
                if root[x] != root[i]:
                    u.append(max(b.node[i], b.node[x]))
                    v.append(min(b.node[i], b.node[x]))
                    root[root == max(root[x], root[i])] = min(root[x], root[i])
        return pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], ["u", "v"])

    return _by_bucket(marked, ("root", "n_shingles", "__sig", "__set"), solve, "u long, v long")


# --------------------------------------------------------------------------- the operator
def near_duplicates(docs: DataFrame, bands: int = BANDS, rows: int = ROWS, shingle: int = SHINGLE) -> DataFrame:
    """One row for each document: n_shingles, component_id (least doc_id reachable over links) and kept.

    Documents are linked if their sets of word shingles have a Jaccard similarity of 0.75 or more. A document without
    words, without text or without an id is linked with nothing (without an id its component is null, and it is kept).
    Rows that repeat an id are one node; they share its fate. A pair at exactly 0.75 misses all bands with a chance of 5
    in a million, and its estimate falls under the mark (with all links that would connect it otherwise missing) with
    one of 8 in a million; together 13 in a million, less the more similar two documents are. Nothing else is lost.
    """
    scratch = Scratch(docs.sparkSession, "near")
    sketch = scratch.keep(_sketches(docs, bands, rows, shingle), "sketches")
    named = sketch.where("doc_id is not null")
    sets = ["__a", "__b", "n_shingles"]
    nodes = scratch.keep(named.where("n_shingles > 0").groupBy(*sets).agg(F.min("doc_id").alias("node")), "nodes", "snappy")
    own = named.join(nodes.select(F.col("node").alias("doc_id"), *sets), ["doc_id", *sets], "left_semi").select(F.col("doc_id").alias("node"), "n_shingles", "__bands", "__sig")
    banded = own.select("node", F.explode("__bands").alias("__key"))
    buckets = scratch.keep(banded.groupBy("__key").agg(F.min("node").alias("leader"), F.max("node").alias("__last")).where("leader < __last").drop("__last"), "buckets", "snappy")
    members = scratch.keep(banded.join(buckets, "__key").select("__key", "node", "leader"), "members", "snappy")

    def roots_with(edges: DataFrame, roots: DataFrame, label: str) -> DataFrame:
        """Roots after adding links; links are contracted to known components first."""
        ru, rv = roots.select(F.col("node").alias("u"), F.col("root").alias("__ru")), roots.select(F.col("node").alias("v"), F.col("root").alias("__rv"))
        short = edges.join(ru, "u", "left").join(rv, "v", "left").select(F.coalesce("__ru", "u").alias("u"), F.coalesce("__rv", "v").alias("v"))
        upper = components(short, scratch, label)
        moved = roots.join(upper.select(F.col("node").alias("root"), F.col("root").alias("__up")), "root", "left").select("node", F.coalesce("__up", "root").alias("root"))
        fresh = upper.join(moved.select("node"), "node", "left_anti")
        return scratch.keep(moved.unionByName(fresh.select("node", "root")), f"{label}roots", "snappy")

    # one leader for each node
    shares = members.where("leader < node").groupBy("node", "leader").agg(F.count(F.lit(1)).alias("__k"))
    pairs = shares.groupBy("node").agg(F.min_by("leader", F.struct(-F.col("__k"), "leader")).alias("leader"))
    pairs = scratch.keep(pairs, "pairs0", "snappy")
    salted, copies = _salted(pairs)
    everyone = members.select("node").distinct().join(salted, "node", "left").select("node", "leader", "__salt")
    full = scratch.keep(_sets_of(docs, everyone, shingle), "sets", "snappy")

    first = full.select("node", "__set").join(copies.withColumnRenamed("leader", "node"), "node").select(F.col("node").alias("__group"), "__salt", F.lit(0).alias("__role"), "node", "__set")
    second = full.where("leader is not null").select(F.col("leader").alias("__group"), "__salt", F.lit(1).alias("__role"), "node", "__set")
    # a node has one leader, and that is less than the node: links are a forest; repeated ids give a link twice
    links = scratch.keep(_verified(first.unionByName(second), scratch.partitions("sets")).groupBy("u").agg(F.min("v").alias("v")), "links0", "snappy")
    roots = forest_roots(links, scratch, "c0_")
    at = scratch.keep(members.join(roots, "node", "left").select("__key", "node", F.coalesce("root", "node").alias("root")), "at", "snappy")
    active = _sides(at).join(own.select("node", "n_shingles", "__sig"), "node")
    marked = scratch.keep(_with_candidates(active, bands * rows), "marked", "snappy")
    links = scratch.keep(_linked(_sides(marked).join(full.select("node", "__set"), "node"), bands * rows).distinct(), "links1", "snappy")
    roots = roots_with(links, roots, "c1_")
    known = scratch.keep(nodes.join(roots, "node", "left").select(*sets, F.coalesce("root", "node").alias("__root")), "known", "snappy")
    out = sketch.select("doc_id", *sets).join(known, sets, "left")
    component = F.when(F.col("doc_id").isNull(), None).otherwise(F.coalesce("__root", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """The documents that stay, with all their columns: of each component, the one with the least id (all its rows).

    Documents without an id stay. No column of `docs` can clash with one of this join's.
    """
    gone = near_duplicates(docs).where("not kept").select(F.col("doc_id").alias("gone")).distinct().alias("g")
    own = docs.select(F.col("doc_id").cast("long").alias("id"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")).alias("d")
    return own.join(gone, F.col("d.id") == F.col("g.gone"), "left_anti").select("row.*")


def op4_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))


#: All pairs that share a shingle, with exact similarities; components by transitive closure.
ORACLE = """
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS g FROM w
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
meet AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY ALL),
link AS (SELECT a, b FROM meet JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 75 * (x.n + y.n - k)),
way AS (SELECT a, b FROM link UNION ALL SELECT b, a FROM link),
reach AS (SELECT a, b FROM way UNION SELECT r.a, e.b FROM reach r JOIN way e ON r.b = e.a),
low AS (SELECT a, min(b) AS m FROM reach GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, least(d.doc_id, coalesce(low.m, d.doc_id)) AS component_id, d.doc_id <= coalesce(low.m, d.doc_id) AS kept
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN low ON low.a = d.doc_id
"""
