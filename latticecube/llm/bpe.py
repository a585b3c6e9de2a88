"""Byte-pair encoding by a compiled automaton over tokens.

Arcs carry tokens; a path spells a word by its arcs' labels, and the only path that spells a word is the sequence that
the merges make of it. The automaton starts with one state and an arc for each base symbol. Merge (u, v) is one
gadget: the state behind u is split off and loses its arc v, and wherever arcs u and v followed each other, an arc uv
leads to a copy of the state behind v. All arcs with one label end in one state, so states are named by labels.

`compile` applies the gadgets in the order of the merges and gives one row of bits for each state: which labels leave
it. Encoding goes through a word once. Each prefix has one path, so its last label says all about it: of the labels that
end at a place, the one that may leave the state in which it starts is the prefix' last, by one look into the table for
each. Nothing is searched and nothing taken back; the labels are then read off from the end.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_rows, slices, table

#: Texts of these Latin characters alone (composed, no other digits or spaces, one lower case each) are
#: lower-cased and split here, with the file's pattern; all others by the library's normaliser and splitter.
_PLAIN = re.compile(r"[\t\n\r -~¡-¬®-±´-¸º»¿-įı-ſ]*\Z")
_PLAIN_WORD = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|[0-9]|(?:[^\s\w]|_)+")


class MergeAutomaton:
    """A deterministic automaton of a vocabulary and its ordered merges.

    Labels are numbered by birth: base symbols, then the products of the merges. A label that ends a word has no state,
    since nothing follows it. The table has a bit for each state and label; it depends on the vocabulary alone.
    """

    def __init__(self, vocabulary: dict[str, int], merges: list[tuple[str, str]], word_end: str | None = None):
        self.end = word_end or ""
        made = {u + v for u, v in merges}
        if len(made) < len(merges):
            raise ValueError("each merge must make a token of its own")
        base = [t for t in vocabulary if t not in made and len(t.removesuffix(self.end)) == 1]  # no special tokens
        names = base + [u + v for u, v in merges]
        at = {t: i for i, t in enumerate(names)}
        self.ids = np.array([vocabulary[t] for t in names])
        self.names, self.base = names, len(names) - len(merges)
        parts = np.full((len(names), 2), -1, np.int64)
        parts[self.base :] = [(at[u], at[v]) for u, v in merges]
        self.last = [bool(self.end) and t.endswith(self.end) for t in names]
        self.rows = self.compile(parts)
        #: labels by their string without the end mark, and the lengths that occur with each two last symbols
        self.inner = {t: i for i, t in enumerate(names) if not self.last[i] and self.alive[i]}
        self.final = {t[: len(t) - len(self.end)]: i for i, t in enumerate(names) if self.last[i] and self.alive[i]} if self.end else self.inner
        self.inner_sizes, self.final_sizes = self._sizes(self.inner), self._sizes(self.final)

    @staticmethod
    def _sizes(labels: dict[str, int]) -> dict[str, list[int]]:
        sizes: dict[str, set[int]] = {}
        for t in labels:
            sizes.setdefault(t[-2:], set()).add(len(t))
        return {k: sorted(v, reverse=True) for k, v in sizes.items()}

    def compile(self, parts: np.ndarray) -> list[bytes | None]:
        """The rows of all states, as bits by label.

        A gadget makes the state s = uv as a copy of the state behind v as it is then; a later gadget y = ab gives s an
        arc y if s has an arc a then, and gadget (s, x) takes arc x. So a row is a copy up to its birth, and from there
        on each label's bit is that of its left part, taken for all labels with equally many left parts at once.
        """
        n, base = len(self.names), self.base
        left, depth = np.where(parts[:, 0] < 0, np.arange(n), parts[:, 0]), np.zeros(n, np.int32)
        taken: list[list[tuple[int, int]]] = [[] for _ in range(n)]  # by state: labels and the gadgets that take them
        beside: list[list[int]] = [[] for _ in range(n)]  # by label: labels made beside it, in order
        for y in range(base, n):
            u, v = parts[y].tolist()
            depth[y] = depth[u] + 1
            taken[u].append((v, y))
            beside[u].append(y)
        levels = [np.flatnonzero(depth == d) for d in range(1, int(depth.max(initial=0)) + 1)]
        made_beside = [np.array(x, np.int64) for x in beside]
        self.alive = alive = self._alive(parts)
        rows: list[bytes | None] = [None] * n
        had: dict[tuple[int, int], int] = {}  # (state, label taken from it): was the arc there?
        for s in range(n):
            if self.last[s]:
                continue
            row, mine = np.zeros(n, np.uint8), taken[s]
            if s < base:
                row[:base] = 1
            else:
                u, v = parts[s].tolist()
                row[:s] = np.unpackbits(np.frombuffer(rows[v], np.uint8), count=s, bitorder="little")
                for x, when in taken[v]:
                    if when >= s and x < s:  # taken from the state behind v after this copy was made
                        row[x] = had[v, x]
                row[s] = row[u]
            for x, _ in mine:
                if x <= s or x < base:
                    had[s, x], row[x] = int(row[x]), 0
            for d, level in enumerate(levels, 1):
                fresh = level[np.searchsorted(level, s, side="right") :]
                if not len(fresh):
                    continue
                row[fresh] = row[left[fresh]] & alive[fresh]
                for x, when in mine:
                    if depth[x] == d - 1 and had[s, x]:  # arcs made beside x while it was there
                        some = made_beside[x]
                        some = some[np.searchsorted(some, s, side="right") : np.searchsorted(some, when)]
                        row[some] = alive[some]
                for x, _ in mine:
                    if depth[x] == d and x > s:
                        had[s, x], row[x] = int(row[x]), 0
            rows[s] = np.packbits(row, bitorder="little").tobytes()
        return rows

    def _alive(self, parts: np.ndarray) -> np.ndarray:
        """Of each label, whether its gadget finds its two arcs one behind the other, so that there are such arcs."""
        n, base, pair = len(self.names), self.base, [tuple(p) for p in parts.tolist()]
        alive = np.ones(n, np.uint8)
        taken = {pair[y]: y for y in range(base, n)}

        def follows(state: int, label: int, when: int) -> bool:
            """Does arc `label` leave the state behind `state` just before gadget `when`? Undoes the later gadget, and so on."""
            while True:
                if not alive[state] or not alive[label] or taken.get((state, label), n) < when:
                    return False
                if state < base and label < base:
                    return True
                if pair[label] == (state, state):  # this gadget takes the arc that it would need here
                    return False
                when = min(when, max(state, label))
                state, label = (pair[state][1] if state >= label else state), (pair[label][0] if label >= state else label)

        for y in range(base, n):
            alive[y] = follows(*pair[y], y)
        return alive

    def encode(self, word: str) -> list[int]:
        """Labels on the path that spells `word`, a string of base symbols; its end mark is added here."""
        n, rows, inner = len(word), self.rows, self.inner
        whole = self.final.get(word)
        if whole is not None:
            return [whole]
        lasts, sizes = [-1] * (n + 1), [0] * (n + 1)
        for at in range(1, n + 1):
            labels, by_tail = (inner, self.inner_sizes) if at < n else (self.final, self.final_sizes)
            for size in (*by_tail.get(word[at - 2 : at], ()), 1) if at > 1 else (1,):
                label = labels.get(word[at - size : at]) if size <= at else None
                if label is not None and (size == at or rows[lasts[at - size]][label >> 3] >> (label & 7) & 1):
                    lasts[at], sizes[at] = label, size
                    break
            else:
                raise ValueError(f"no path spells {word!r}")
        path = []
        while n:
            path.append(lasts[n])
            n -= sizes[n]
        return path[::-1]


def byte_symbols() -> dict[int, str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in keep]
    return {b: chr(b) for b in keep} | {b: chr(256 + i) for i, b in enumerate(rest)}


class WordEncoder:
    """Whole texts to ids and labels: the file's own normaliser and splitter, then the automaton."""

    def __init__(self, path: str, keep_words: int = 300_000):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        self.automaton = MergeAutomaton(model["vocab"], [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]], model.get("end_of_word_suffix"))
        self.ids = self.automaton.ids.astype(str).tolist()
        whole = Tokenizer.from_file(path)
        self.normalizer, self.splitter = whole.normalizer, whole.pre_tokenizer
        self.added = {t.content: i for i, t in whole.get_added_tokens_decoder().items()}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.added, key=len, reverse=True))) + ")") if self.added else None
        self.symbols = byte_symbols()
        self.known: dict[str, tuple[str, str, int]] = {}
        self.before: dict[str, tuple[str, str, int]] = {}
        self.keep_words = keep_words

    def _word(self, word: str) -> tuple[str, str, int]:
        """Ids and labels of a word, joined by spaces, and their number. A word after NUL is in byte symbols already."""
        found = self.before.get(word)
        if found is None:
            spelt = word[1:] if word[0] == "\0" else word if word.isascii() else "".join(map(self.symbols.__getitem__, word.encode()))
            path = self.automaton.encode(spelt)
            found = (" ".join(map(self.ids.__getitem__, path)), " ".join(map(self.automaton.names.__getitem__, path)), len(path))
        if len(self.known) >= self.keep_words:  # a memory of recent words, nothing more
            self.before, self.known = self.known, {}
        self.known[word] = found
        return found

    def encode(self, text: str) -> tuple[str, str, int]:
        """Decimal ids joined by spaces, decoded text, number of ids."""
        known, got = self.known, []
        if _PLAIN.match(text) and not (self.added and "<|" in text):
            words = _PLAIN_WORD.findall(text.lower())
        else:
            words = []
            for part in self.cut.split(text) if self.cut else [text]:
                if part in self.added:
                    words.append(part)
                elif part:
                    words += ["\0" + w for w, _ in self.splitter.pre_tokenize_str(self.normalizer.normalize_str(part))]
        for w in words:
            got.append(known.get(w) or (self._word(w) if w not in self.added else (str(self.added[w]), w, 1)))
            known = self.known
        return " ".join([g[0] for g in got]), " ".join([g[1] for g in got]), sum([g[2] for g in got])


_OUT = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids", pa.string()), ("decoded", pa.string())])
_DIGEST = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])


def _encoder_of_worker(path: str) -> WordEncoder:
    """One automaton for each Python worker, kept between its tasks."""
    kept = _encoder_of_worker.__dict__
    if kept.get("of") != path:
        kept["of"], kept["encoder"] = path, WordEncoder(path)
    return kept["encoder"]


def encode_texts(docs: DataFrame, path: str, digest: bool = False) -> DataFrame:
    """doc_id, n_tokens, and ids and decoded text of every whole text, or their SHA-256 if `digest`.

    Null texts count as empty: no tokens, empty strings. Null ids and repeated rows are kept.
    """
    schema = _DIGEST if digest else _OUT

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder_of_worker(path)
        for b in slices(batches, 1 << 20):
            found = [encoder.encode(t or "") for t in b.column("text").to_pylist()]
            columns = [[f[0] for f in found], [f[1] for f in found]]
            if digest:
                columns = [[hashlib.sha256(x.encode()).hexdigest() for x in c] for c in columns]
            yield arrow_rows(dict(zip(schema.names, [b.column("doc_id"), [f[2] for f in found], *columns], strict=True)), schema)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, ", ".join(f"{f.name} {'long' if pa.types.is_int64(f.type) else 'string'}" for f in schema))


def op5_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from latticecube import _tokenizer_assets

    return encode_texts(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), digest=True)
