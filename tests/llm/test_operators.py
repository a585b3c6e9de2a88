"""Every operator against brute force on small inputs, and on odd ones."""

import hashlib
import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
from latticecube import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from latticecube.llm import bpe, common, exactdup, hmm, langid, media, minhash, packing, quality, registry, sharding, substring

SF = "/root/testdata/sf0.001"
R = random.Random(3)
WORDS = [f"{a}{b}{c}" for a in "bdfgk" for b in "aeiou" for c in ("n", "r", "st")]


def text(n):
    return " ".join(R.choice(WORDS) for _ in range(n))


@pytest.fixture(scope="module")
def documents(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def lower(t):
    return (t or "").encode().lower()


def random_texts(n, seed=11):
    """Texts of letters of several scripts, digits, marks, spaces and pieces of special tokens."""
    r = random.Random(seed)
    some = list("abcdefghijklmnopqrstuvwxyz" * 2 + "ABCXYZ0189 \t\n  ''.,!?-_<|>é\xdfñœıİſǅ日本語🙂ΩΣжЩ½²\u0301\u200b") + ["<|endoftext|>", "<|ENDOFTEXT|>", "'ll", "'S", "the ", " ing"]
    return ["".join(r.choice(some) for _ in range(r.randint(0, 70))) for _ in range(n)]


# --------------------------------------------------------------------------- common
def test_word_hashes_match_words():
    texts = ["one two  two", "", "Two\tone\n", "x" * 300 + " one"]
    data = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.cumsum([0, *[len(t.encode()) for t in texts]])
    s, e, b = common.word_spans(data, offsets)
    raw = data.tobytes()
    words = [raw[i:j] for i, j in zip(s, e, strict=True)]
    assert [words[b[i] : b[i + 1]] for i in range(4)] == [t.encode().split() for t in texts]
    h = common.word_hashes(data, s, e)
    assert len({int(x) for x in h}) == len(set(words)) and h[0] == h[words.index(b"one", 1)]


# --------------------------------------------------------------------------- 1 packing
def used_by(plan):
    used = Counter()
    for lengths, k in plan:
        assert sum(lengths) <= 1024 and k > 0
        for x in lengths:
            used[x] += k
    return used


def best_fit_decreasing(counts):
    """The number of sequences of plain best fit, one piece after the other."""
    gaps = []
    for x in sorted((x for x, k in counts.items() for _ in range(k)), reverse=True):
        fit = [g for g in gaps if g >= x]
        if fit:
            gaps.remove(min(fit))
        gaps.append((min(fit) if fit else 1024) - x)
    return len(gaps)


def test_plan_uses_every_piece_once_and_is_no_worse_than_best_fit():
    mixes = [{300: 3000}, {512: 5}, {1024: 2, 1: 1}, dict(Counter(R.randint(1, 1024) for _ in range(1500))), dict(Counter(R.randint(200, 700) for _ in range(1500))), {}]
    mixes += [dict(Counter(min(1024, 1 + int(R.expovariate(1 / 200))) for _ in range(1500)))]
    for counts in mixes:
        plan = packing.plan_packing(counts)
        assert used_by(plan) == Counter(counts)
        assert sum(k for _, k in plan) <= best_fit_decreasing(counts)
    uniform = dict(Counter(R.randint(1, 1024) for _ in range(20000)))
    n = sum(k for _, k in packing.plan_packing(uniform))
    assert n <= 1.01 * math.ceil(sum(x * c for x, c in uniform.items()) / 1024)
    assert sum(k for _, k in packing.plan_packing({300: 3000})) == 1000
    with pytest.raises(ValueError):
        packing.plan_packing({1025: 1})


def test_plan_size_does_not_grow_with_counts():
    small = {x: 1 + x % 7 for x in range(1, 1025)}
    large = {x: k * 10**9 for x, k in small.items()}
    plan = packing.plan_packing(large)
    assert used_by(plan) == Counter(large) and len(plan) < 3000


def test_index_finds_single_pair_triple_under_counts():
    index = packing.SumIndex({5: 1, 3: 2, 2: 1, 1: 3}, 16)
    assert index.exact(5) == (5,) and index.exact(6) == (5, 1) and index.exact(9) == (5, 3, 1) and index.exact(16) is None
    assert packing.SumIndex({3: 1}, 16).exact(6) is None and packing.SumIndex({3: 2}, 16).exact(6) == (3, 3)
    assert index.take((3, 3), 5) == 1 and index.exact(6) == (5, 1) and index.take((5, 1), 1) == 1 and index.exact(6) is None
    from itertools import combinations_with_replacement

    for _ in range(40):
        counts = {R.randint(1, 20): R.randint(1, 3) for _ in range(6)}
        for total in range(1, 41):
            have = any(sum(c) == total and all(c.count(x) <= counts[x] for x in c) for k in (1, 2, 3) for c in combinations_with_replacement(counts, k))
            found = packing.SumIndex(counts, 40).exact(total)
            assert (found is not None) == have and (not have or sum(found) == total and all(found.count(x) <= counts[x] for x in found))


def test_token_ids_equal_library_on_random_texts():
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    exact, fast = packing.byte_encoder(path), packing.byte_encoder(path, _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    for t in random_texts(1500):
        assert (exact(t) == fast(t)).all(), t


def packed_ok(rows, expected):
    ids = packing.byte_encoder(_tokenizer_assets.path("byte_bpe_50k.json"))
    seats = defaultdict(list)
    got = Counter()
    for r in rows:
        seats[r["sequence_id"]].append((r["offset"], r["length"]))
        got[r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]] += 1
    want = Counter()
    for i, t in expected:
        x = np.append(ids(t or ""), 2).astype("<u4")
        for k, (s, n) in enumerate(packing.cut(len(x))):
            want[i, k, s, n, zlib.crc32(x[s : s + n].tobytes())] += 1
    assert got == want
    for s in seats.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 1024


def test_packing_query(spark, documents):
    rows = packing.op1_packing(spark, SF).collect()
    packed_ok(rows, [(r["doc_id"], r["text"]) for r in documents.collect()])
    assert len({r["sequence_id"] for r in rows}) <= best_fit_decreasing(Counter(r["length"] for r in rows))


def test_packing_on_the_larger_table(spark):
    rows = packing.op1_packing(spark, "/root/testdata/sf0.01").select("length", "sequence_id").collect()
    assert len({r["sequence_id"] for r in rows}) <= best_fit_decreasing(Counter(r["length"] for r in rows)) == 964


def test_packing_odd(docs_of, odd):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    special = [*odd, (20, "ends <|endoftext|> here"), (21, "   spaces   x")]
    packed_ok(packing.pack(docs_of(special), path, _tokenizer_assets.path("byte_bpe_50k.tiktoken")).collect(), special)
    assert packing.pack(docs_of([]), path).count() == 0


# --------------------------------------------------------------------------- 2 sharding
def sharded_ok(rows, shards=24):
    total, by = sum(r["size"] for r in rows), defaultdict(list)
    for r in rows:
        by[r["shard"]].append(r)
    for s, mine in by.items():
        assert 0 <= s < shards and sorted(r["slot"] for r in mine) == list(range(len(mine)))
        assert abs(sum(r["size"] for r in mine) - total / shards) <= max(r["size"] for r in rows) + total / shards / 100


def test_sharding_query(spark, documents):
    rows = sharding.op2_sharding(spark, SF).collect()
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in documents.collect()}
    assert Counter(r["doc_id"] for r in rows) == Counter(list(texts))
    assert all(r["size"] == len(texts[r["doc_id"]]) + 8 and r["text_crc32"] == zlib.crc32(texts[r["doc_id"]]) and r["law"] == "bytes" and r["grown_shard"] is None for r in rows)
    sharded_ok(rows)


def test_sharding_odd(docs_of, odd):
    rows = sharding.shard_by_bytes(docs_of(odd), 3).collect()
    assert len(rows) == len(odd)
    sharded_ok(rows, 3)
    groups = [(i, f"text number {i % 400} " * 3) for i in range(1200)]
    by = defaultdict(set)
    for r in (rows := sharding.shard_by_bytes(docs_of(groups), 3).collect()):
        by[r["text_crc32"]].add(r["shard"])
    sharded_ok(rows, 3)
    assert len(by) == 400 and all(len(x) == 1 for x in by.values())
    same = sharding.shard_by_bytes(docs_of([(i, "same text") for i in range(500)]), 24).collect()
    sharded_ok(same)
    assert sharding.shard_by_bytes(docs_of([])).count() == 0


# --------------------------------------------------------------------------- 3 exact duplicates
def exact_brute(rows):
    groups = defaultdict(list)
    for i, t in rows:
        groups[lower(t)].append(i)
    out = Counter()
    for x, ids in groups.items():
        keep = max((i for i in ids if i is not None), default=None)
        left = 1
        for i in sorted(ids, key=lambda i: (i is not None, i), reverse=True):
            out[i, keep, len(ids), left == 1, hashlib.sha256(x).hexdigest()] += 1
            left = 0
    return out


@pytest.mark.parametrize("block", [4, 64, 2048])
def test_exact_against_brute(docs_of, odd, block):
    base = [text(40) for _ in range(6)]
    rows = [*odd, *[(100 + i, R.choice(base)[: R.choice([10, 57, 200, 999])]) for i in range(200)], (990, base[0].upper()), (991, "É"), (992, "é")]
    got = exactdup.exact_groups(docs_of(rows), block_bytes=block, segment_bytes=4000, buckets=8)
    assert Counter(tuple(r) for r in got.select("doc_id", "keep_id", "group_size", "kept", "text_sha256").collect()) == exact_brute(rows)


def test_exact_hot_group_and_stage(docs_of):
    rows = [(i, "the same " * 50) for i in range(300)] + [(1000 + i, text(30)) for i in range(50)]
    kept = exactdup.drop_exact_copies(docs_of(rows).withColumn("__c0", F.lit(1)))
    assert kept.columns[-1] == "__c0" and sorted(r["doc_id"] for r in kept.collect()) == [299, *range(1000, 1050)]
    assert exactdup.exact_groups(docs_of([])).count() == 0


# --------------------------------------------------------------------------- 4 near duplicates
def near_brute(rows):
    sets, ids = [], []
    for i, t in rows:
        w = lower(t).split()
        sets.append(frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
        ids.append(i)
    root = {i: i for i in ids if i is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            if ids[a] is None or ids[b] is None or not sets[a] or not sets[b]:
                continue
            both = len(sets[a] & sets[b])
            if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                x, y = sorted((find(ids[a]), find(ids[b])))
                root[y] = x
    return Counter((i, len(s), None if i is None else find(i), i is None or find(i) == i) for i, s in zip(ids, sets, strict=True))


def edited(t, k):
    w = t.split()
    for _ in range(k):
        w[R.randrange(len(w))] = R.choice(WORDS) + "x"
    return " ".join(w)


def test_near_against_brute(docs_of, odd):
    base = [text(120) for _ in range(4)]
    common_ = text(60)
    rows = [*odd, *[(100 + i, edited(R.choice(base), R.randint(0, 5))) for i in range(120)], *[(300 + i, text(25) + " " + common_) for i in range(60)], (400, "one two"), (401, "ONE two"), (402, "one two three four five")]
    got = minhash.near_duplicates(docs_of(rows))
    assert Counter(tuple(r) for r in got.collect()) == near_brute(rows)
    assert minhash.near_duplicates(docs_of([])).count() == 0


def test_near_query_against_brute(spark, documents):
    got = minhash.op4_minhash_dedup(spark, SF)
    assert Counter(tuple(r) for r in got.collect()) == near_brute([(r["doc_id"], r["text"]) for r in documents.collect()])


def test_near_stage_keeps_one_of_each(docs_of):
    base = text(200)
    rows = [(i, edited(base, 1)) for i in range(1, 40)] + [(100, text(50))]
    kept = minhash.drop_near_duplicates(docs_of(rows))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(x[0] for x in near_brute(rows) if x[3])


@pytest.mark.parametrize(("block", "served"), [(8, 250), (256, 3), (3, 2)])
def test_cut_work_gives_the_same(docs_of, monkeypatch, block, served):
    monkeypatch.setattr(minhash, "BLOCK", block)
    monkeypatch.setattr(minhash, "SERVED", served)
    base = [text(80) for _ in range(3)]
    rows = [(i, edited(base[i % 7 % 3], R.randint(0, 6))) for i in range(150)]
    assert Counter(tuple(r) for r in minhash.near_duplicates(docs_of(rows)).collect()) == near_brute(rows)


def test_roots_of_forests(spark):
    """Chains of any depth, stars and trees of both; an empty table has no roots."""
    parents = {i: i - 1 for i in range(1, 12)} | {i: 100 for i in range(101, 140)} | {200: 101, 201: 200, 300: 7}
    scratch = common.Scratch(spark, "forest")
    rows = spark.createDataFrame(list(parents.items()), "u long, v long")
    found = {r["node"]: r["root"] for r in minhash.forest_roots(rows, scratch, "f").collect()}

    def root(x):
        return root(parents[x]) if x in parents else x

    assert found == {u: root(u) for u in parents}
    assert minhash.forest_roots(rows.limit(0), scratch, "g").count() == 0
    scratch.drop()


def test_rows_of_a_bucket_with_one_large_component_grow_in_proportion(spark, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", 16)
    seen = []

    def count(rows, columns):
        def solve(t):
            return __import__("pyarrow").RecordBatch.from_pydict({"n": [t.num_rows]})

        got = [r["n"] for r in minhash._by_bucket(minhash._sides(rows), columns, solve, "n long").collect()]
        return sum(got), max(got)

    for n in (400, 800):
        rows = spark.range(n).selectExpr("7L AS __key", "id AS node", "CASE WHEN id < 3 THEN id ELSE 3L END AS root")
        seen.append(count(rows, ("root",)))
    assert seen[1][0] < 2.2 * seen[0][0] < 5 * 400 and seen[1][1] <= 32 + 16
    plain = spark.range(50).selectExpr("7L AS __key", "id AS node", "4L AS root")
    assert minhash._sides(plain).count() == 0


def test_miss_chance_is_as_stated():
    cut, width = 0.75 - 4.5 * math.sqrt(0.75 * 0.25 / 225), minhash.BANDS * minhash.ROWS
    low = sum(math.comb(width, k) * 0.75**k * 0.25 ** (width - k) for k in range(width + 1) if (k / width - 1 / 256) / (1 - 1 / 256) < cut)
    bands = (1 - 0.75**minhash.ROWS) ** minhash.BANDS
    assert bands < 5.2e-6 and low < 8.5e-6 and bands + low < 1.35e-5


def test_near_stage_on_odd_rows_and_names(docs_of, odd):
    rows = [*odd, (100, t := text(90)), (101, None)]
    docs = docs_of(rows).withColumnsRenamed({"lang": "gone", "source": "row"}).withColumn("id", F.lit(1)).withColumn("node", F.lit(2))
    twice = docs.unionByName(docs.where("doc_id = 100").withColumn("doc_id", F.lit(200).cast("long")))
    kept = minhash.drop_near_duplicates(twice)
    assert kept.columns == twice.columns
    want = near_brute([*rows, (200, t)])
    assert Counter(r["doc_id"] for r in kept.collect()) == Counter(x[0] for x in want.elements() if x[3])
    assert minhash.drop_near_duplicates(docs.limit(0)).count() == 0


def test_signatures_estimate_jaccard():
    a, b = np.arange(1000, dtype=np.uint64) * 7919, np.arange(200, 1200, dtype=np.uint64) * 7919
    s = minhash.signatures([common.mix64(a), common.mix64(b)], 600)
    assert abs((s[0] == s[1]).mean() - 800 / 1200) < 0.08


# --------------------------------------------------------------------------- 5 byte-pair encoding
def test_bpe_equals_library(documents, docs_of, odd):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(path)
    lib.no_truncation()
    lib.no_padding()
    texts = [*odd, (30, "a<|endoftext|>b <|startoftext|>"), (31, "ΑΣ ΣΑΣ don't WE'LL 12345 ½²"), (32, "aaaaaaaa rrrrrr llllll bananananana"), (33, "İstanbul ǅ ſ é"), (34, "x\x1cy\x85z")]
    rows = [*texts, *[(r["doc_id"] + 1000, r["text"]) for r in documents.collect()]]
    got = {}
    for r in bpe.encode_texts(docs_of(rows), path).collect():
        got.setdefault((r["doc_id"], r["ids"], r["decoded"], r["n_tokens"]), 0)
    for i, t in rows:
        e = lib.encode(t or "", add_special_tokens=False)
        assert (i, " ".join(map(str, e.ids)), lib.decode(e.ids, skip_special_tokens=False), len(e.ids)) in got


def test_bpe_digest(spark, documents):
    plain = {r["doc_id"]: r for r in bpe.encode_texts(documents, _tokenizer_assets.path("word_bpe_49k.json")).collect()}
    for r in bpe.op5_bpe(spark, SF).collect():
        assert r["ids_sha256"] == hashlib.sha256(plain[r["doc_id"]]["ids"].encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(plain[r["doc_id"]]["decoded"].encode()).hexdigest()


def merged(word, merges):
    """Byte-pair encoding by its definition: the first merge that applies, everywhere from the left, again and again."""
    parts = list(word)
    while True:
        ranks = [merges.index(p) for p in zip(parts, parts[1:], strict=False) if p in merges]
        if not ranks:
            return parts
        pair, out, i = merges[min(ranks)], [], 0
        while i < len(parts):
            two = tuple(parts[i : i + 2]) == pair
            out.append("".join(parts[i : i + 2]) if two else parts[i])
            i += 2 if two else 1
        parts = out


def test_automaton_on_every_short_word():
    from itertools import product

    fixed = [("a", "a"), ("b", "a"), ("aa", "b"), ("a", "b"), ("ba", "ba"), ("c", "c"), ("cc", "cc")]
    cases = [("abc", fixed, 8)]
    for _ in range(120):  # also merges that never apply
        tokens, merges = list("ab"), []
        for _ in range(R.randint(1, 9)):
            u, v = R.choice(tokens), R.choice(tokens)
            if u + v not in tokens:
                merges.append((u, v))
                tokens.append(u + v)
        cases.append(("ab", merges, 9))
    for symbols, merges, most in cases:
        vocabulary = {t: i for i, t in enumerate([*symbols, *[u + v for u, v in merges]])}
        auto = bpe.MergeAutomaton(vocabulary, merges)
        for n in range(1, most):
            for w in map("".join, product(symbols, repeat=n)):
                assert [auto.names[x] for x in auto.encode(w)] == merged(w, merges), (w, merges)
    with pytest.raises(ValueError):
        bpe.MergeAutomaton({"a": 0, "aa": 1, "aaa": 2}, [("a", "a"), ("aa", "a"), ("a", "aa")])


def gadgets(symbols, merges):
    """Arcs (state, label) after all merge gadgets, applied to an explicit automaton one after the other."""
    out = {s: set(symbols) for s in ["", *symbols]}
    for u, v in merges:
        if u not in out or v not in out[u] or not any(u in arcs for arcs in out.values()):
            continue
        copy = set(out[v])
        beside = [s for s, arcs in out.items() if u in arcs]
        out[u].discard(v)
        for s in beside:
            if not (s == u == v):
                out[s].add(u + v)
        out[u + v] = copy | ({u + v} if u in copy else set())
    return out


def test_table_is_that_of_explicit_gadgets():
    for _ in range(200):
        tokens, merges = list("abc"), []
        for _ in range(12):
            u, v = R.choice(tokens), R.choice(tokens)
            if u + v not in tokens:
                merges.append((u, v))
                tokens.append(u + v)
        auto = bpe.MergeAutomaton({t: i for i, t in enumerate(tokens)}, merges)
        arcs = gadgets("abc", merges)
        for s, name in enumerate(auto.names):
            if auto.alive[s]:
                mine = {t for x, t in enumerate(auto.names) if auto.rows[s][x >> 3] >> (x & 7) & 1}
                assert mine == arcs[name], (name, merges)


def test_bpe_equals_library_on_random_texts():
    path = _tokenizer_assets.path("word_bpe_49k.json")
    encoder, lib = bpe.WordEncoder(path), Tokenizer.from_file(path)
    lib.no_truncation()
    lib.no_padding()
    for t in [*random_texts(2500), "".join(R.choice("etaoin") for _ in range(100_000)), "a" * 3001]:
        e = lib.encode(t, add_special_tokens=False)
        assert encoder.encode(t) == (" ".join(map(str, e.ids)), lib.decode(e.ids, skip_special_tokens=False), len(e.ids)), t[:80]


# --------------------------------------------------------------------------- 6 quality
def test_quality_on_held_out(spark):
    big = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{big}/labels.parquet").collect()}
    rows = quality.op6_quality(spark, big).collect()
    assert len(rows) == 1000 and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) and r["held_out"] == (common.crc_mod_py(r["doc_id"], 3) == 1) for r in rows)
    held = [(labels[r["doc_id"]], r["predicted"]) for r in rows if r["held_out"] and r["doc_id"] in labels]
    assert sum(a == b for a, b in held) / len(held) > 0.95


def test_quality_against_one_process(spark):
    """The same fit without tasks: normal equations, ridge and calibration over all rows at once."""
    big = "/root/testdata/sf0.01"
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{big}/labels.parquet").collect()}
    docs = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{big}/documents.parquet").collect()}
    ids = list(docs)
    raw = [docs[i].encode() for i in ids]
    x = quality.statistics(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]))
    train = np.array([i in labels and common.crc_mod_py(i, 3) != 1 for i in ids])
    y = np.array([labels[i] for i, t in zip(ids, train, strict=True) if t], float)
    rng = np.random.default_rng(7)
    mean, scale = x[train].mean(0), x[train].std(0)
    scale = np.where(scale > 1e-9, scale, 1.0)
    d = x.shape[1]
    directions, phases = rng.normal(0, 1 / np.sqrt(d), (d, 256)), rng.uniform(0, 2 * np.pi, 256)
    f = np.hstack([np.cos(np.clip((x - mean) / scale, -6, 6) @ directions + phases) * np.sqrt(2 / 256), np.ones((len(x), 1))])
    penalty = np.diag([1e-4 * train.sum()] * 256 + [1e-9])
    value = f @ np.linalg.solve(f[train].T @ f[train] + penalty, f[train].T @ y)
    at = np.clip(((value[train] + 0.25) / 1.5 * 512).astype(int), 0, 511)
    bins = np.unique(at)
    level, weight = [y[at == b].mean() for b in bins], [(at == b).sum() for b in bins]
    iso = list(zip(level, weight, [1] * len(bins), strict=True))  # pool adjacent violators, the slow way
    while (bad := next((k for k in range(len(iso) - 1) if iso[k][0] > iso[k + 1][0]), None)) is not None:
        (a, m, k1), (b, n, k2) = iso[bad : bad + 2]
        iso[bad : bad + 2] = [((a * m + b * n) / (m + n), m + n, k1 + k2)]
    levels = [v for v, _, k in iso for _ in range(k)]
    want = dict(zip(ids, np.interp(value, -0.25 + (bins + 0.5) * 1.5 / 512, levels), strict=True))
    got = {r["doc_id"]: r["score"] for r in quality.op6_quality(spark, big).collect()}
    assert max(abs(got[i] - want[i]) for i in ids) < 0.02 and sum(abs(got[i] - want[i]) > 1e-6 for i in ids) < 10


def test_quality_stage_on_odd_rows_and_names(spark, docs_of, odd):
    labels = spark.createDataFrame([(i, int(i % 2)) for i in range(40)], "doc_id bigint, quality int")
    rows = [*odd, *[(i, text(40) if i % 2 else "||| !!! " * 40) for i in range(20, 40)]]
    docs = docs_of(rows).withColumnsRenamed({"lang": "row", "source": "x"}).withColumn("held out", F.lit(1))
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns
    marks = Counter((r["doc_id"], r["predicted"]) for r in quality.classify(docs_of(rows), labels).collect())
    assert Counter(r["doc_id"] for r in kept.collect()) == Counter({i: n for (i, p), n in marks.items() if p})
    assert quality.keep_good(docs.limit(0), labels).count() == 0


def test_quality_odd(spark, docs_of, odd):
    labels = spark.createDataFrame([(5, 1), (8, 0), (8, None), (None, 1)], "doc_id bigint, quality int")
    assert quality.classify(docs_of(odd), labels).count() == len(odd)
    none = quality.classify(docs_of(odd), labels.limit(0))
    assert {r["score"] for r in none.collect()} == {0.5}
    assert quality.classify(docs_of([]), labels).count() == 0
    kept = quality.keep_good(docs_of(odd).withColumn("x", F.lit(1)), labels.limit(0))
    assert kept.count() == len(odd) and kept.columns[-1] == "x"


def test_pooling_is_monotone():
    out = quality.pooled(np.array([0.1, 0.5, 0.3, 0.9, 0.2]), np.array([1, 1, 3, 1, 1.0]))
    assert (np.diff(out) >= 0).all() and abs((out * [1, 1, 3, 1, 1]).sum() - 2.6) < 1e-9


# --------------------------------------------------------------------------- 7 media
def test_codecs_round_trip_and_known_files():
    rng = np.random.default_rng(1)
    for shape in ((5, 7), (3, 4, 3), (1, 1), (24, 24)):
        a = rng.integers(0, 256, shape, dtype=np.uint8)
        assert (media.decode_netpbm(media.encode_netpbm(a)) == a).all()
        assert (media.decode_bmp(media.encode_bmp(a)) == a).all()
        assert (media.from_npy(media.to_npy(a)) == a).all()
    assert media.decode(b"P2 # note\n2 1\n15\n0 15\n").tolist() == [[0, 255]]
    assert media.decode(b"P1\n2 2\n1 0\n0 1").tolist() == [[0, 255], [255, 0]]
    assert media.decode(b"P4\n3 1\n\xa0").tolist() == [[0, 255, 0]]
    assert media.decode(b"P5\n1 1\n9\n\x09").tolist() == [[255]]


#: Damaged files: short, without samples, with numbers out of range, with headers that lie.
DAMAGED = [b"", b"P5\n2 2\n255\n\x00", b"BM", b"P5\n", b"P7\n", b"P5\n0 0\n255\n", b"P1\n0 0\n", b"P4\n8 0\n", b"P2\n1 1\n255\n" + b"9" * 23, b"P2\n1 1\n255\n-5", b"P2\n1 1\n9\n10",
           b"P5\n1 1\n9\n\x0a", b"P5\n99999999999 1\n255\n", b"P3\n1 1\n255\n1 x 3", b"P2\n1 1\n999999999999999999999999\n1", b"BM" + b"\xff" * 60, b"P6\n1 1\n0\n\x00\x00\x00"]


@pytest.mark.parametrize("bad", DAMAGED)
def test_damaged_files_raise(bad):
    with pytest.raises(media.DAMAGED):
        media.decode(bad)


def test_damaged_bytes_never_stop_a_task(spark):
    r = random.Random(5)
    good = [media.encode_netpbm(np.arange(12, dtype=np.uint8).reshape(3, 4)), media.encode_bmp(np.arange(12, dtype=np.uint8).reshape(3, 4)), b"P2\n2 2\n255\n1 2 3 4", b"P1\n3 2\n1 0 1 0 1 0", media.encode_bmp(np.zeros((2, 3, 3), np.uint8))]
    files = list(DAMAGED)
    for _ in range(1500):
        x = bytearray(r.choice(good))
        for _ in range(r.randint(1, 3)):
            x[r.randrange(len(x))] = r.randrange(256)
        files.append(bytes(x[: r.randint(0, len(x))] if r.random() < 0.3 else x))
    df = spark.createDataFrame([(i, bytearray(f)) for i, f in enumerate(files)], "k int, content binary")
    rows = media.decode_media(df, "k", "content", 4, 4).collect()
    assert {x["k"] for x in rows} == set(range(len(files))) and all((x["npy"] is None) == (x["error"] is not None) for x in rows)
    assert {x["k"] for x in rows if x["error"]} >= set(range(len(DAMAGED)))


def test_area_resize_is_mean():
    a = np.arange(24.0).reshape(4, 6)
    assert np.allclose(media.area_resize(a, 2, 3), a.reshape(2, 2, 3, 2).mean((1, 3)))
    assert np.allclose(media.area_resize(a, 3, 4).mean(), a.mean())


def test_media_columns(spark):
    a = np.random.default_rng(2).integers(0, 256, (100, 90), dtype=np.uint8)
    df = spark.createDataFrame([(1, bytearray(media.encode_netpbm(a))), (2, bytearray(media.encode_bmp(a))), (3, bytearray(b"junk")), (4, None)], "k int, content binary")
    rows = media.decode_media(df, "k", "content", 80, 70).collect()
    assert len([r for r in rows if r["k"] == 1]) == 4 and {r["k"] for r in rows if r["error"]} == {3, 4}
    assert {bytes(r["npy"]) for r in rows if r["k"] == 1} == {bytes(r["npy"]) for r in rows if r["k"] == 2}
    assert len({r["dhash"] for r in rows if r["k"] in (1, 2)}) == 1


def npy_bytes(a):
    out = __import__("io").BytesIO()
    np.save(out, a)
    return out.getvalue()


def stored_brute(raw):
    """All columns of one text, with plain means over areas and numpy's own writer."""
    full = raw + b"\xff" * (-len(raw) % 576 if raw else 576)
    image = np.frombuffer(full, np.uint8).reshape(-1, 24)
    h, w = image.shape
    means = np.empty((8, 9))
    for i in range(8):
        for j in range(9):
            rows = [max(0.0, min((i + 1) * h / 8, y + 1) - max(i * h / 8, y)) for y in range(h)]
            cols = [max(0.0, min((j + 1) * w / 9, x + 1) - max(j * w / 9, x)) for x in range(w)]
            means[i, j] = np.array(rows) @ image @ np.array(cols) / (h * w / 72)
    small = np.rint(means * 256).astype(np.uint16)
    stored = b"".join(npy_bytes(image[y : y + 96]) for y in range(0, h, 96)) + npy_bytes(small)
    mark = "".join("1" if small[i, j] < small[i, j + 1] else "0" for i in range(8) for j in range(8))
    return len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), f"{int(mark, 2):016x}"


def test_stored_texts(spark, docs_of, odd):
    rows = media.store_texts(docs_of(odd)).collect()
    assert Counter(tuple(r) for r in rows) == Counter((i, *stored_brute((t or "").encode())) for i, t in odd)
    assert media.store_texts(docs_of([])).count() == 0


def test_media_query_against_brute(spark, documents):
    got = Counter(tuple(r) for r in media.op7_media(spark, SF).collect())
    assert got == Counter((r["doc_id"], *stored_brute((r["text"] or "").encode())) for r in documents.collect())


def test_both_formats_store_the_same():
    for n in (576, 5760, 57600):
        data = bytes(R.randrange(256) for _ in range(n))
        image = np.frombuffer(data, np.uint8).reshape(-1, 24)
        assert (media.decode(media.encode_bmp(image)) == media.decode(media.encode_netpbm(image))).all() and (media.from_records(media.to_records(image))[0] == image).all()
    assert {media.to_media(bytes([i]) * 576)[:2] for i in range(40)} == {b"BM", b"P5"}


# --------------------------------------------------------------------------- 8 language model
def test_hmm_recursions_against_brute():
    rng = np.random.default_rng(4)
    m = hmm.Hmm(rng.dirichlet([1] * 3), rng.dirichlet([1] * 3, 3), rng.dirichlet([1] * 5, 3).T)
    seqs = [rng.integers(0, 5, n).astype(np.int32) for n in (1, 4, 31, 32, 33, 100, 64)]

    def forward(s):
        a, total = m.start, 0.0
        for x in s:
            a = (a @ m.move) * m.emit[x]
            total += np.log(a.sum())
            a = a / a.sum()
        return total

    assert np.allclose(m.loglik(seqs), [forward(s) for s in seqs])
    starts, moves, emits, ll = m.expected(seqs)
    assert np.isclose(starts.sum(), len(seqs)) and np.isclose(moves.sum(), sum(map(len, seqs))) and np.isclose(emits.sum(), sum(map(len, seqs))) and np.isclose(ll, sum(map(forward, seqs)))
    again = hmm.Hmm(starts / starts.sum(), moves / moves.sum(1, keepdims=True), emits / emits.sum(0))
    assert again.loglik(seqs).sum() >= ll - 1e-9


def test_lm_base_scores_and_gain(spark, documents):
    rows = {r["doc_id"]: r for r in hmm.op8_lm_scoring(spark, SF).collect()}
    docs = {r["doc_id"]: [*lower(r["text"]).split(), None] for r in documents.collect()}
    held = {i: common.crc_mod_py(i, 7) == 2 for i in docs}
    counts = Counter(w for i, ws in docs.items() if not held[i] for w in ws)
    n, v = sum(counts.values()), len(counts)
    for i, ws in docs.items():
        r = rows[i]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (held[i], len(ws), sum(counts[w] > 0 for w in ws), n)
        assert math.isclose(r["base_score"], sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in ws), rel_tol=1e-9)
        assert r["score"] < 0
    gain = [rows[i]["score"] - rows[i]["base_score"] for i in docs if held[i]]
    assert sum(gain) > 0


def lm_brute(docs, states, rounds):
    """Scores of a list of (id, text) by the definition: a loop over tokens, one state vector at a time."""
    held = {i: common.crc_mod_py(i, 7) == 2 for i, _ in docs}
    words = {i: lower(t).split() for i, t in docs}
    counts = Counter(w for i, ws in words.items() if not held[i] for w in ws)
    ends = sum(not h for h in held.values())

    def class_of(w):
        x = np.frombuffer(w, np.uint8)
        return int(common.word_hashes(x, np.array([0]), np.array([len(x)]))[0] % np.uint64(hmm.CLASSES))

    of = {w: class_of(w) for ws in words.values() for w in ws}
    tokens, distinct = np.zeros(hmm.CLASSES + 1), np.zeros(hmm.CLASSES + 1)
    for w, c in counts.items():
        tokens[of[w]] += c
        distinct[of[w]] += 1
    tokens[-1], distinct[-1] = ends, 1
    shares = tokens + 1
    m = hmm.Hmm.seeded(shares, states)
    start, move, emit = m.start, m.move, m.emit
    paths = {i: [*[of[w] for w in ws], hmm.CLASSES] for i, ws in words.items()}
    for _ in range(rounds):
        starts, moves, emits = np.ones(states), np.ones((states, states)), np.outer(shares / shares.sum(), np.ones(states))
        for i, path in paths.items():
            if held[i]:
                continue
            ahead = [start]
            for c in path:
                a = (ahead[-1] @ move) * emit[c]
                ahead.append(a / a.sum())
            back = np.ones(states)
            for t in range(len(path) - 1, -1, -1):
                both = ahead[t][:, None] * move * (emit[path[t]] * back)[None, :]
                both /= both.sum()
                moves += both
                emits[path[t]] += both.sum(0)
                back = move @ (emit[path[t]] * back)
                back /= back.sum()
            opening = start * back
            starts += opening / opening.sum()
        start, move, emit = starts / starts.sum(), moves / moves.sum(1, keepdims=True), emits / emits.sum(0)
    out = {}
    for i, path in paths.items():
        a, total = start, 0.0
        for c in path:
            a = (a @ move) * emit[c]
            total += math.log10(a.sum())
            a = a / a.sum()
        within = sum(math.log10((counts[w] + 1) / (tokens[of[w]] + distinct[of[w]] + 1)) for w in words[i])
        out[i] = total + within + math.log10((ends + 1) / (ends + 2))
    return out


def test_lm_scores_against_brute(spark, documents):
    docs = [(r["doc_id"], r["text"]) for r in documents.collect()]
    want = lm_brute(docs, hmm.STATES, 3)
    for r in hmm.op8_lm_scoring(spark, SF).collect():
        assert math.isclose(r["score"], want[r["doc_id"]], rel_tol=1e-6), r["doc_id"]


def test_trained_states_beat_one_state_on_unseen_texts(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    held = {k: sum(r["score"] for r in hmm.score_corpus(docs, states=k).where("held_out").collect()) for k in (1, 4)}
    base = sum(r["base_score"] for r in hmm.score_corpus(docs, rounds=0, states=1).where("held_out").collect())
    assert held[4] > held[1] + 0.02 * abs(held[1]) and abs(held[1] - base) < 0.005 * abs(base)


def test_lm_segments_make_no_difference(docs_of, odd):
    rows = [*odd, *[(100 + i, text(60)) for i in range(60)]]
    small = {(r["doc_id"], round(r["score"], 6), round(r["base_score"], 6)) for r in hmm.score_corpus(docs_of(rows), segment_bytes=500).collect()}
    assert small == {(r["doc_id"], round(r["score"], 6), round(r["base_score"], 6)) for r in hmm.score_corpus(docs_of(rows)).collect()}


def test_lm_odd(docs_of, odd):
    rows = hmm.score_corpus(docs_of(odd), rounds=1).collect()
    assert len(rows) == len(odd) and all(math.isfinite(r["score"]) and math.isfinite(r["base_score"]) for r in rows)
    assert hmm.score_corpus(docs_of([])).count() == 0
    unseen = next(i for i in range(100) if common.crc_mod_py(i, 7) == 2)
    only = hmm.score_corpus(docs_of([(unseen, "never trained on")])).collect()[0]
    assert only["held_out"] and only["train_tokens"] == 0 and math.isfinite(only["score"])


# --------------------------------------------------------------------------- 9 language
def test_language_on_held_out(spark):
    big = "/root/testdata/sf0.01"
    langs = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{big}/documents.parquet").collect()}
    rows = [r for r in langid.op9_langid(spark, big).collect() if r["held_out"]]
    assert sum(langs[r["doc_id"]] == r["lang_pred"] for r in rows) / len(rows) > 0.97


def test_language_against_one_process(spark, documents):
    """The same counts, mixtures and language sets, one text after the other."""
    rows = documents.collect()
    totals = defaultdict(lambda: np.full(langid.BINS, 0.5))

    def bins(t):
        b, out = lower(t), np.zeros(langid.BINS)
        for i in range(len(b) - 2):
            h = (b[i] * langid._A + b[i + 1] * langid._B + b[i + 2] * 2_654_435_761) % (1 << 32)
            out[(h ^ h >> 15) % langid.BINS] += 1
        return out

    grams = {r["doc_id"]: bins(r["text"]) for r in rows}
    for r in rows:
        if common.crc_mod_py(r["doc_id"], 3) != 1 and r["lang"] is not None and r["text"] is not None:
            totals[r["lang"]] += grams[r["doc_id"]]
    names = sorted(totals)
    like = np.array([totals[x] / totals[x].sum() for x in names])

    def fit(n, p):
        w = np.full(len(p), 1 / len(p))
        for _ in range(25):
            share = w[:, None] * p
            new = (share / share.sum(0)) @ n / n.sum()
            done = np.abs(new - w).max() < 1e-4
            w = new
            if done:
                break
        return w, float(n @ np.log(w @ p))

    got = {r["doc_id"]: r for r in langid.op9_langid(spark, SF).collect()}
    for r in rows:
        n = grams[r["doc_id"]]
        used = n > 0
        if not r["text"] or not any(c.isalpha() for c in r["text"]):
            assert got[r["doc_id"]]["lang_pred"] == "und"
            continue
        p, n = like[:, used], n[used]
        cost = 0.5 * math.log(max(n.sum(), 2.0)) + 4
        alone = [float(n @ np.log(x)) for x in p]
        chosen = [int(np.argmax(alone))]
        best, w = max(alone), np.ones(1)
        everything, _ = fit(n, p)
        for x in sorted(range(len(names)), key=lambda x: -everything[x]):
            if x != chosen[0] and everything[x] > 0.01:
                share, ll = fit(n, p[[*chosen, x]])
                if ll - cost > best:
                    chosen, w, best = [*chosen, x], share, ll - cost
        assert got[r["doc_id"]]["lang_pred"] == names[chosen[int(w.argmax())]] and math.isclose(got[r["doc_id"]]["score"], min(1.0, w.max()), rel_tol=1e-6)


def test_language_of_tiny_texts_and_many_values(spark, docs_of):
    rows = docs_of([(1, "aaa bbb " * 50), (2, "ccc"), (3, "z")]).withColumn("lang", F.when(F.col("doc_id") == 1, "zz").otherwise("aa"))
    langs, logs = langid.learn(rows)
    assert langs == ["zz", "aa"]
    assert {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(docs_of([(9, "q"), (8, "é")]), langs, logs).collect()} == {9: ("zz", 0.5), 8: ("zz", 0.5)}
    many = spark.range(langid.MOST_LANGUAGES + 1).selectExpr("'some text' AS text", "CAST(id AS string) AS lang")
    with pytest.raises(ValueError):
        langid.learn(many)


def test_language_mixture_and_odd(spark, documents, docs_of, odd):
    langs, logs = langid.learn(documents)
    by = defaultdict(str)
    for r in documents.collect():
        by[r["lang"]] += " " + r["text"][:3000]
    mixed = by["de"][:2000] + by["fr"][:1500]
    got = {r["doc_id"]: r for r in langid.identify(docs_of([(50, mixed), (51, "123 456 !!"), *odd]), langs, logs).collect()}
    assert {x.split(":")[0] for x in got[50]["lang_set"].split()} == {"de", "fr"} and got[50]["lang_pred"] == "de"
    assert got[51]["lang_pred"] == got[1]["lang_pred"] == got[2]["lang_pred"] == "und" and got[51]["score"] == 0
    nothing = langid.identify(docs_of(odd), *langid.learn(docs_of([])))
    assert {r["lang_pred"] for r in nothing.collect()} == {"und"}


# --------------------------------------------------------------------------- 10 passages
def passages_brute(rows, k):
    words = [(i, (t or "").encode().split()) for i, t in rows]
    first = {}
    for i, w in words:
        if i is not None:
            for j in range(len(w) - k + 1):
                x = tuple(w[j : j + k])
                first[x] = min(first.get(x, i), i)
    out = Counter()
    for i, w in words:
        gone = [False] * len(w)
        for j in range(len(w) - k + 1):
            if i is not None and first[tuple(w[j : j + k])] < i:
                gone[j : j + k] = [True] * k
        kept = b" ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out[i, len(w), sum(gone), hashlib.sha256(kept).hexdigest()] += 1
    return out


@pytest.mark.parametrize("frequent", [3, 4096])
def test_passages_against_brute(docs_of, odd, frequent):
    shared = [text(n) for n in (12, 20, 33)]
    rows = [*odd, *[(100 + i, " ".join([text(R.randint(0, 20)), R.choice(shared), text(R.randint(0, 20)), R.choice(shared)])) for i in range(150)], (400, "z " * 60), (401, "z " * 70)]
    got = substring.repeated_passages(docs_of(rows), k=10, m=3, segment_bytes=3000, frequent=frequent)
    assert Counter(tuple(r) for r in got.collect()) == passages_brute(rows, 10)


def test_passages_query_against_brute(spark, documents):
    got = substring.op10_substring_dedup(spark, SF)
    assert Counter(tuple(r) for r in got.collect()) == passages_brute([(r["doc_id"], r["text"]) for r in documents.collect()], 50)


def test_passages_stage(docs_of):
    p = text(60)
    rows = [(1, p), (2, "before " + p + " after"), (3, "clean  text")]
    kept = {r["doc_id"]: r for r in substring.drop_repeated_passages(docs_of(rows)).collect()}
    assert kept[1]["text"] == p and kept[2]["text"] == "before after" and kept[2]["n_chars"] == 12 and kept[3]["text"] == "clean  text"
    assert substring.repeated_passages(docs_of([])).count() == 0


# --------------------------------------------------------------------------- all
def test_one_query_for_each_operator():
    names = list(registry.queries())
    assert sorted(int(n[2:].split("_")[0]) for n in names) == list(range(1, 11))


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_query_equals_its_sql(spark, con, name):
    from verify import compare

    assert compare(spark, con, name, registry.queries()[name], registry.oracle_sql()[name], SF).startswith("ok")


def test_near_duplicates_of_the_larger_table_equal_sql(spark):
    import duckdb

    from verify import compare

    big = duckdb.connect()
    big.execute("CREATE VIEW documents AS SELECT * FROM '/root/testdata/sf0.01/documents.parquet'")
    assert compare(spark, big, "op4", minhash.op4_minhash_dedup, minhash.ORACLE, "/root/testdata/sf0.01").startswith("ok")


def test_staging_is_refused_without_a_shared_folder(spark, monkeypatch):
    from latticecube.sources import staging

    class Conf:
        def get(self, *_):
            return None

    class Nowhere:
        def __getattr__(self, _):
            return lambda: self

        def isDefined(self):  # noqa: N802
            return False

    class Context:
        master, _jsc = "spark://host:7077", Nowhere()

    class Session:
        conf, sparkContext = Conf(), Context()

    with pytest.raises(RuntimeError):
        staging.shared_dir(Session())
