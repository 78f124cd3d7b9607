"""Benchmark decontamination by a generalised suffix automaton of the test items.

The automaton holds every run of words of every item. Training words stream through it
and the length of the longest run that ends at each word is followed; where it reaches the
window, the words of the window are hit. Regions where not even a short run of words is
found in any item (a vectorised test by hashes) can't reach the window and are passed over.

The automaton is built from blocks of items with a bound on their words, so each has a
bounded size however large the benchmark is; a task goes through the blocks one by one.
"""

from __future__ import annotations

import hashlib
import pickle

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.llm.common import ALNUM, LOWER, Powers, Rolling, filesystem, mix, shared_folder, text_slices, words_of


class SuffixAutomaton:
    """Of several word sequences. ``step[state]`` maps a word's hash to the next state."""

    def __init__(self):
        self.step, self.link, self.length = [{}], [-1], [0]

    def add(self, words: list[int]) -> None:
        last = 0
        for w in words:
            last = self._extend(last, w)

    def _new(self, step, link, length) -> int:
        self.step.append(step)
        self.link.append(link)
        self.length.append(length)
        return len(self.step) - 1

    def _split(self, p: int, q: int, w: int) -> int:
        """A state for the runs of q that are one word longer than p's longest."""
        copy = self._new(dict(self.step[q]), self.link[q], self.length[p] + 1)
        self.link[q] = copy
        while p >= 0 and self.step[p].get(w) == q:
            self.step[p][w] = copy
            p = self.link[p]
        return copy

    def _extend(self, p: int, w: int) -> int:
        q = self.step[p].get(w)
        if q is not None:  # another item has this run already
            return q if self.length[q] == self.length[p] + 1 else self._split(p, q, w)
        new = self._new({}, 0, self.length[p] + 1)
        while p >= 0 and w not in self.step[p]:
            self.step[p][w] = new
            p = self.link[p]
        if p >= 0:
            q = self.step[p][w]
            self.link[new] = q if self.length[q] == self.length[p] + 1 else self._split(p, q, w)
        return new

    def follow(self, words):
        """(state, longest length) after each word."""
        state = length = 0
        for w in words:
            while state and w not in self.step[state]:
                state = self.link[state]
                length = self.length[state]
            if w in self.step[state]:
                state = self.step[state][w]
                length += 1
            yield state, length

    def at_length(self, state: int, n: int) -> int:
        """The state of the last n words, given one whose run has n words at least."""
        while self.length[self.link[state]] >= n:
            state = self.link[state]
        return state


class Block:
    """The automaton of some items with what each window belongs to."""

    def __init__(self, items: list[tuple[str, list[int]]], window: int):
        self.window, self.automaton = window, SuffixAutomaton()
        items = [(name, words) for name, words in items if words]
        for _, words in items:
            self.automaton.add(words)
        self.owners: dict[int, set[str]] = {}  # by state and, for a whole short item, its length
        self.shorts: dict[int, list[tuple[int, set[str]]]] = {}
        for name, words in items:
            n = min(window, len(words))
            for state, length in self.automaton.follow(words):
                if length >= n:
                    at = self.automaton.at_length(state, n)
                    if n == window:
                        self.owners.setdefault(at, set()).add(name)
                    else:
                        found = self.shorts.setdefault(at, [])
                        same = next((x for x in found if x[0] == n), None)
                        same[1].add(name) if same else found.append((n, {name}))
        self.k = min([5, *(min(window, len(w)) for _, w in items)])
        grams = [runs(np.array(w, np.uint64), self.k) for _, w in items]
        self.grams = np.unique(np.concatenate(grams)) if grams else np.zeros(0, np.uint64)
        self.bits = np.zeros(1 << 20, bool)
        self.bits[self.grams >> np.uint64(44)] = True
        # The nearest state up the links, itself included, that whole short items end in.
        self.up: dict[int, int] = {}

    def _short_from(self, state: int) -> int:
        seen = []
        while state > 0 and state not in self.shorts and state not in self.up:
            seen.append(state)
            state = self.automaton.link[state]
        state = self.up.get(state, max(state, 0))
        self.up.update(dict.fromkeys(seen, state))
        return state

    def seeds(self, words: np.ndarray) -> np.ndarray:
        """Marks where a run of k words starts that an item has (or, rarely, seems to have)."""
        h = runs(words, self.k)
        found = self.bits[h >> np.uint64(44)] if len(h) else np.zeros(0, bool)
        at = np.flatnonzero(found)
        if len(at):
            to = np.searchsorted(self.grams, h[at])
            found[at] = self.grams[np.minimum(to, len(self.grams) - 1)] == h[at]
        return found

    def match(self, words: np.ndarray, begin: int, hit: np.ndarray, names: set[str]) -> None:
        """Marks what is hit in the words, which stand at ``begin`` of ``hit``."""
        for i, (state, length) in enumerate(self.automaton.follow(words.tolist()), begin + 1):
            if length >= self.window:
                hit[i - self.window:i] = True
                names |= self.owners[self.automaton.at_length(state, self.window)]
            if self.shorts:
                at = self._short_from(state)
                while at:
                    for n, owners in self.shorts.get(at, ()):
                        if n <= length:
                            hit[i - n:i] = True
                            names |= owners
                    at = self._short_from(self.automaton.link[at])


def runs(words: np.ndarray, k: int) -> np.ndarray:
    n = max(len(words) - k + 1, 0)
    h = np.zeros(n, np.uint64)
    for i in range(k):
        h = h * np.uint64(0xD6E8FEB86659FD93) + words[i:i + n]
    return mix(h)


def hashed_words(column: pa.Array):
    """For each text: (hashes of its words, their starts and ends, the text's bytes)."""
    powers = Powers()
    for _, data, offsets in text_slices(column):
        starts, ends, rows = words_of(LOWER[data], offsets, ALNUM)
        word = Rolling(LOWER[data], powers)(starts, ends)
        yield data, offsets, starts, ends, rows, word


def examined(column: pa.Array, blocks):
    """For each text: (number of words, hit marks or None, item ids, spans in bytes, its bytes)."""
    for data, offsets, starts, ends, rows, word in hashed_words(column):
        hit, names = np.zeros(len(word), bool), {}
        for block in blocks():
            seed = block.seeds(word)
            at = np.flatnonzero(seed)
            if not len(at):
                continue
            cut = np.flatnonzero(np.diff(at) > 1) + 1
            for run in np.split(at, cut):
                lo, hi = int(run[0]), int(run[-1]) + block.k
                row = int(np.searchsorted(rows, lo, side="right")) - 1
                while lo < hi:  # a run may go over the end of a text
                    end = min(hi, int(rows[row + 1]))
                    if end > lo:
                        block.match(word[lo:end], lo, hit, names.setdefault(row, set()))
                    lo, row = max(lo, end), row + 1
        for row in range(len(rows) - 1):
            lo, hi = int(rows[row]), int(rows[row + 1])
            spans = []
            if names.get(row):
                on = np.flatnonzero(hit[lo:hi]) + lo
                for run in np.split(on, np.flatnonzero(np.diff(on) > 1) + 1):
                    spans.append((int(starts[run[0]] - offsets[row]), int(ends[run[-1]] - offsets[row])))
            yield hi - lo, int(hit[lo:hi].sum()), names.get(row, set()), spans, data[offsets[row]:offsets[row + 1]]


class Index:
    """The blocks' files in the shared folder."""

    def __init__(self, benchmark: DataFrame, window: int = 10, block_words: int = 500_000, item_id: str = "item_id", text: str = "text"):
        """``block_words``: about the most words of a block (an item is not cut). No item at all gives no block."""
        items = benchmark.select(F.col(item_id).cast("string").alias("id"), F.col(text).cast("string").alias("text")).where("text is not null")
        size = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
        n = -(-size // (2 * block_words))  # a word has two bytes at least, with what parts it from the next
        self.paths, folder = [], shared_folder(benchmark.sparkSession)
        fs, path = filesystem(folder)
        fs.create_dir(path)
        for i in range(n):
            rows = items.where(F.pmod(F.xxhash64("id", "text"), F.lit(n)) == i).collect()
            texts = pa.array([r.text for r in rows], pa.string())
            found, at = [], 0
            for _, _, _, _, ends, word in hashed_words(texts):
                for lo, hi in zip(ends[:-1], ends[1:]):
                    found.append((rows[at].id or "", word[lo:hi].tolist()))
                    at += 1
            block = Block(found, window)
            if len(block.grams):
                with fs.open_output_stream(f"{path}/{i}.pickle") as out:
                    out.write(cloudpickle.dumps(block))
                self.paths.append(f"{folder}/{i}.pickle")

    def reader(self):
        """A function for executors that gives the blocks, of which one at a time is in memory."""
        paths = self.paths

        def read(path):
            fs, p = filesystem(path)
            with fs.open_input_stream(p) as f:
                return pickle.loads(f.read())

        only = []

        def blocks():
            if len(paths) == 1:
                only.extend([] if only else [read(paths[0])])
                yield from only
            else:
                for p in paths:
                    yield read(p)

        return blocks


def find_contamination(docs: DataFrame, index: Index, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_words, n_hit, items (array of item ids, sorted as strings),
    spans (array of structs start, end: byte offsets in the UTF-8 text of the hit passages).

    Null and empty texts have no words; with no benchmark nothing is hit. Repeated rows get a row each.
    """
    blocks = index.reader()
    span = pa.struct([("start", pa.int64()), ("end", pa.int64())])

    def run(batches):
        for batch in batches:
            found = list(examined(batch.column(1), blocks))
            yield pa.RecordBatch.from_arrays([
                batch.column(0), pa.array([x[0] for x in found], pa.int64()), pa.array([x[1] for x in found], pa.int64()),
                pa.array([sorted(x[2]) for x in found], pa.list_(pa.string())),
                pa.array([[{"start": a, "end": b} for a, b in x[3]] for x in found], pa.list_(span)),
            ], names=["doc_id", "n_words", "n_hit", "items", "spans"])

    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(run, "doc_id long, n_words long, n_hit long, items array<string>, spans array<struct<start:long,end:long>>")


def decontaminate(docs: DataFrame, index: Index, coverage: float = 0.5, text: str = "text") -> DataFrame:
    """The documents with hit passages cut out; those of which more than ``coverage`` of the words is hit go.

    Columns stay as they are but for the text; where a passage is cut, a space is left. Clean
    documents, null and empty texts among them, are not changed.
    """
    blocks, at = index.reader(), docs.columns.index(text)

    def run(batches):
        for batch in batches:
            texts, keep = [], []
            for (n, hits, _, spans, data), old in zip(examined(batch.column(at), blocks), batch.column(at)):
                keep.append(hits <= coverage * n)
                if spans:
                    raw, parts, last = data.tobytes(), [], 0
                    for a, b in spans:
                        parts.append(raw[last:a])
                        last = b
                    texts.append(b" ".join([*parts, raw[last:]]).decode())
                else:
                    texts.append(old.as_py())
            columns = [pa.array(texts, batch.schema.field(i).type) if i == at else c for i, c in enumerate(batch.columns)]
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema).filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def digest(names: list[str]) -> str:
    return hashlib.sha256(",".join(names).encode()).hexdigest()
