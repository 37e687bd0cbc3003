"""Benchmark decontamination by edit-to-Hamming embedding and bit sampling.

Texts are read as words (runs of ASCII letters, digits and all non-ASCII characters,
A-Z lower-cased). The random walk of an embedding emits the word it stands on and
moves on or stays by a random bit of that word and the step, so two sequences at a small edit
distance fall into step again after an edit and emit mostly equal symbols: their edit
distance becomes a Hamming distance. A sampling table joins the symbols of a few random
steps into a key; equal keys in any of several tables make a candidate.

Windows are item-sized: an item's length, rounded down to a ladder of lengths that grow by
half (there is no longest one), with two steps a word, so that a walk crosses its window.
An item is embedded three times, with its window at its start, in its middle and so as to
end with its end, which together cover it. A document's windows start at each of its
words, but for those where the words that occur in no item make up too much of the window
for an item to be near. Several walks that know nothing of each other have some tables each; how many in
all follows from the target recall at the largest edit rate. All candidates are then
checked exactly: the least edit distance (characters) between the item and any part of the
text around the window must be at most (1 - similarity) of the item's length.

The pass over the documents has no shuffle. The benchmark's keys go to every task in
blocks of a bounded number of items; a benchmark of more items takes another pass for each
block.

Defined results: null or wordless texts and items match nothing; repeated rows and items
are judged each; an empty table on either side gives no matches.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sigrules.llm import textnum as tn
from sigrules.llm.batches import arrow_map, text_columns

SIMILARITY = 0.8
#: share of equal symbols expected in a walk at the largest word edit rate looked for, and the recall aimed at there
EQUAL_SHARE, RECALL = 0.54, 0.95
SAMPLED, WALKS = 4, 3
STEPS_A_WORD = 2
#: the share of the bytes of a window's words that must be in words which occur in the benchmark
KNOWN_SHARE = 0.55
#: bytes that a word counts at most
MOST_WEIGHT = 16
BLOCK_ITEMS = 50_000
FILTER_BITS = 18
VOCABULARY_BITS = 22
U = np.uint64

_BREAK = np.ones(256, bool)
for _lo, _hi in ((48, 58), (65, 91), (97, 123), (128, 256)):
    _BREAK[_lo:_hi] = False
_PAD = U(0x243F6A8885A308D3)


def tables_for(recall: float = RECALL, equal_share: float = EQUAL_SHARE, sampled: int = SAMPLED) -> int:
    """Sampling tables that reach the recall when each sampled step agrees with ``equal_share``."""
    return math.ceil(math.log(1 - recall) / math.log(1 - equal_share**sampled))


def window_size(n_words: int) -> int:
    """The longest rung of the ladder 1, 2, 3, 4, 6, 9, 13, 19, ... that an item of so many words holds."""
    size = 1
    while (more := max(size + 1, size * 3 // 2)) <= n_words:
        size = more
    return size


class Walk:
    """The random choices of one embedding and its sampling tables for one window size; the same in every process."""

    def __init__(self, size: int, seed: int, n_tables: int):
        steps = size * STEPS_A_WORD
        rng = np.random.Generator(np.random.PCG64([seed, size]))
        self.moves = rng.integers(1, 1 << 63, steps, dtype=np.uint64) * U(2) + U(1)
        self.n_tables = n_tables
        self.use: list[list[tuple[int, np.uint64]]] = [[] for _ in range(steps)]
        for t in range(n_tables):
            for j in rng.choice(steps, min(SAMPLED, steps), replace=False):
                self.use[j].append((t, U(int(rng.integers(1, 1 << 63)) * 2 + 1)))
        self.last = max(j for j, use in enumerate(self.use) if use)

    def keys(self, h: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Keys [table, window] of the windows that start at ``start`` in texts that stop at ``end``; h ends with a pad."""
        pos = start.copy()
        pad = len(h) - 1
        out = np.zeros((self.n_tables, len(pos)), U)
        for j in range(self.last + 1):
            x = h[np.where(pos < end, pos, pad)]
            for t, factor in self.use[j]:
                out[t] += x * factor
            pos += ((x * self.moves[j]) >> U(63)).astype(np.int64)
        return out


def normal_words(text: str | None) -> tuple[np.ndarray, list[bytes]]:
    raw = np.frombuffer((text or "").encode(), np.uint8)
    off = np.array([0, len(raw)])
    s, e, _ = tn.words(raw, off, _BREAK)
    low = raw.tobytes().lower()
    return tn.span_hashes(raw, s, e, tn.LOWER_CODES), [low[a:b] for a, b in zip(s.tolist(), e.tolist(), strict=True)]


class Pattern:
    """An item's characters as bit masks, for the least edit distance to any part of a text."""

    def __init__(self, words: list[bytes]):
        self.text = b" ".join(words).decode()
        self.masks: dict[str, int] = {}
        for k, c in enumerate(self.text):
            self.masks[c] = self.masks.get(c, 0) | 1 << k

    def best(self, text: str) -> int:
        n = len(self.text)
        full, top = (1 << n) - 1, 1 << (n - 1)
        plus, minus, score = full, 0, n
        least, get = n, self.masks.get
        for c in text:
            eq = get(c, 0)
            across = (((eq & plus) + plus) ^ plus) | eq | minus
            up = minus | ~(across | plus) & full
            down = plus & across
            if up & top:
                score += 1
            elif down & top:
                score -= 1
                if score < least:
                    least = score
            up = up << 1 & full  # a match may start anywhere: no cost in the first row
            down = down << 1 & full
            plus = down | ~((eq | minus) | up) & full
            minus = up & (eq | minus)
        return least


class Index:
    """The keys of one block of items."""

    def __init__(self, items: list[tuple], n_tables: int):
        self.items = []
        for item_id, text in items:
            h, words = normal_words(text)
            if len(words):
                self.items.append((item_id, h, len(words), Pattern(words)))
        each = -(-n_tables // WALKS)
        self.known = np.zeros(1 << VOCABULARY_BITS, bool)
        by_size: dict[int, list[int]] = {}
        for k, (_, h, n, _) in enumerate(self.items):
            self.known[h >> U(64 - VOCABULARY_BITS)] = True
            by_size.setdefault(window_size(n), []).append(k)
        self.tables = []  # (size, walk, table's sorted keys, owners (item, first word), hint) for each size and walk
        for size, members in sorted(by_size.items()):
            lengths = np.array([self.items[k][2] for k in members])
            ends = np.cumsum(lengths)
            h = np.append(np.concatenate([self.items[k][1] for k in members]), _PAD)
            owners = np.unique(np.concatenate([np.stack([np.arange(len(members)), at], 1) for at in (0 * lengths, (lengths - size) // 2, lengths - size)]), axis=0)
            item, at = owners[:, 0], owners[:, 1]
            owners = np.stack([np.array(members)[item], at], 1)
            for seed in range(WALKS):
                walk = Walk(size, seed, each)
                found = []
                for keys in walk.keys(h, ends[item] - lengths[item] + at, ends[item]):
                    order = np.argsort(keys, kind="stable")
                    hint = np.zeros(1 << FILTER_BITS, bool)
                    hint[keys >> U(64 - FILTER_BITS)] = True
                    found.append((keys[order], owners[order], hint))
                self.tables.append((size, walk, found))

    def candidates(self, h: np.ndarray, length: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Distinct (row, item, first word of the item's place) with a key in common; length: bytes of each word."""
        row = tn.rows_of(first)
        end = first[1:][row]
        every = np.r_[0, np.cumsum(length)]
        known = np.r_[0, np.cumsum(np.where(self.known[h >> U(64 - VOCABULARY_BITS)], length, 0))]
        padded = np.append(h, _PAD)
        found, start, of = [], np.zeros(0, np.int64), 0
        for size, walk, tables in self.tables:
            if size != of:
                of = size
                here = np.arange(len(h))
                stop = np.minimum(here + size, end)
                start = np.flatnonzero(known[stop] - known[here] >= KNOWN_SHARE * (every[stop] - every[here]))
            if not len(start):
                continue
            for key, (keys, owners, hint) in zip(walk.keys(padded, start, end[start]), tables, strict=True):
                window = np.flatnonzero(hint[key >> U(64 - FILTER_BITS)])
                lo, hi = np.searchsorted(keys, key[window], "left"), np.searchsorted(keys, key[window], "right")
                while (more := lo < hi).any():
                    window, lo, hi = window[more], lo[more], hi[more]
                    own = owners[lo]
                    at = start[window]
                    found.append(np.stack([row[at], own[:, 0], at - own[:, 1]], 1))
                    lo = lo + 1
        return np.unique(np.concatenate(found), axis=0) if found else np.zeros((0, 3), np.int64)

    def matches(self, data: np.ndarray, off: np.ndarray, similarity: float):
        """(row, item_id, distance, similarity, first word) of the rows' best place for each item."""
        s, e, first = tn.words(data, off, _BREAK)
        if not len(s) or not self.items:
            return []
        h = tn.span_hashes(data, s, e, tn.LOWER_CODES)
        found = self.candidates(h, np.minimum(e - s, MOST_WEIGHT), first)
        if not len(found):
            return []
        low = data.tobytes().lower()
        best: dict[tuple[int, int], tuple[int, int]] = {}
        places = iter(found.tolist())  # in the order of row, item, place
        now = next(places, None)
        while now is not None:
            row, k, at = now
            item_id, _, n, pattern = self.items[k]
            slack = 2 + n // 4
            until = at
            # places within each other's slack are one stretch of text
            while (now := next(places, None)) is not None and now[:2] == [row, k] and now[2] <= until + slack:
                until = now[2]
            have = best.get((row, k))
            lo = max(int(first[row]), at - slack)
            hi = min(int(first[row + 1]), until + n + slack)
            if hi <= lo or have is not None and have[0] == 0:
                continue
            text = b" ".join(low[s[i] : e[i]] for i in range(lo, hi)).decode()
            distance = pattern.best(text)
            if distance <= (1 - similarity) * len(pattern.text) and (have is None or distance < have[0]):
                best[row, k] = distance, max(at, int(first[row])) - int(first[row])
        return [(row, self.items[k][0], d, 1 - d / len(self.items[k][3].text), at) for (row, k), (d, at) in sorted(best.items())]


def _blocks(benchmark: DataFrame, block_items: int, n_tables: int):
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text").filter("text is not null")
    block: list[tuple] = []
    for row in items.toLocalIterator():
        block.append((row["item_id"], row["text"]))
        if len(block) == block_items:
            yield Index(block, n_tables)
            block = []
    if block:
        yield Index(block, n_tables)


def contaminated(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """doc_id, item_id, edit_distance, similarity, first_word: one row for each text and item it holds."""
    spark = docs.sparkSession
    schema = "doc_id long, item_id long, edit_distance int, similarity double, first_word int"
    texts = text_columns(docs, F.col("doc_id").cast("long").alias("doc_id"))
    out = None
    for index in _blocks(benchmark, block_items, tables_for(recall)):
        shared = spark.sparkContext.broadcast(index)

        def find(batch, shared=shared):
            for lo, hi, data, off in tn.text_slices(batch.column(1)):
                rows = shared.value.matches(data, off, similarity)
                if rows:
                    row, item, distance, same, at = zip(*rows, strict=True)
                    ids = batch.column(0).slice(lo, hi - lo).take(pa.array(row, pa.int64()))
                    yield pa.RecordBatch.from_arrays([ids, pa.array(item, pa.int64()), pa.array(distance, pa.int32()), pa.array(same, pa.float64()), pa.array(at, pa.int32())], ["doc_id", "item_id", "edit_distance", "similarity", "first_word"])

        found = arrow_map(texts, find, schema)
        out = found if out is None else out.unionByName(found)
    return out if out is not None else spark.createDataFrame([], schema)


def clean_documents(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY, recall: float = RECALL, block_items: int = BLOCK_ITEMS) -> DataFrame:
    """The rows of ``docs`` that hold no item, with all their columns; a map without a shuffle."""
    at = docs.columns.index("text")
    for index in _blocks(benchmark, block_items, tables_for(recall)):
        shared = docs.sparkSession.sparkContext.broadcast(index)

        def clean(batch, shared=shared):
            keep = np.ones(batch.num_rows, bool)
            for lo, _, data, off in tn.text_slices(batch.column(at)):
                for row, *_ in shared.value.matches(data, off, similarity):
                    keep[lo + row] = False
            yield batch.filter(pa.array(keep))

        docs = arrow_map(docs, clean, docs.schema)
    return docs
