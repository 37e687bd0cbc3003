"""Best-fit packing of tokenised documents by linear grouping.

1. Every text is tokenised once into pieces of at most ``capacity`` tokens.
2. Only the histogram of piece lengths (at most ``capacity`` numbers, whatever the
   input) goes to the driver, which plans on runs of equal sequences:
   large lengths are ranked, cut into groups of equal cardinality and rounded up to
   their group's longest; configurations of these few sizes are optimised as a linear
   program by column generation; the whole part of the optimum is kept. Actual lengths
   take the slots' places, but for the smallest slot of each configuration, where the
   length that fills the sequence best is substituted when what is left over and the
   small lengths are placed by best fit, longest first. This is done for a few numbers
   of groups, and the shortest plan is taken.
3. The plan says for each length which ranks among the pieces of that length go to
   which sequences and offset; pieces are ranked in salted buckets, so a frequent
   length is dealt over many tasks, and take their place by one join with the plan.

The plan's size depends on the capacity and the number of groups only, which is why it
may be broadcast. Defined results: a null text counts as empty and is one end token;
rows with equal or null doc_id are packed each for itself; an empty table gives none.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.llm.batches import arrow_map, text_columns
from sigrules.llm.tokens import encoder
from sigrules.plans.storage import materialize

CAPACITY = 2048
END_ID = 0
#: numbers of groups, each with k for which lengths above capacity / k count as large
CHOICES = ((24, 3), (24, 4))
#: of a configuration's slots, the smallest so many are left to best fit
LEFT_OPEN = 1
BUCKET_ROWS = 2000

Run = tuple[tuple[tuple[int, int], ...], int]  # ((length, copies), ...) of a sequence; how many sequences


def token_pieces(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Pieces of every text: doc_id, piece, start, length, ids_crc32 (and ids as uint32 bytes).

    Only a document longer than ``capacity`` is cut; all its pieces but the first are full.
    """
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long" + (", ids binary" if with_ids else "")
    names = [x.split()[0] for x in schema.split(", ")]
    end = np.array([end_id], "<u4").tobytes()
    width = 4 * capacity

    def cut(batch):
        encode = encoder(vocabulary).encode
        out: tuple[list, ...] = ([], [], [], [], [], [])
        for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            ids = encode(text.as_py()) + end
            first = len(ids) % width or width
            at = 0
            for k, stop in enumerate(range(first, len(ids) + 1, width)):
                part = ids[at:stop]
                for col, value in zip(out, (doc_id, k, at // 4, len(part) // 4, zlib.crc32(part), part), strict=True):
                    col.append(value)
                at = stop
        arrays = [pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()), strict=True)]
        yield pa.RecordBatch.from_arrays(arrays[: len(names)], names)

    return arrow_map(text_columns(docs, F.col("doc_id").cast("long").alias("doc_id")), cut, schema)


def _best_pattern(sizes: np.ndarray, values: np.ndarray, capacity: int) -> tuple[float, np.ndarray]:
    """The most valuable multiset of sizes that fits: an unbounded knapsack."""
    best = np.zeros(capacity + 1)
    pick = np.full(capacity + 1, -1)
    for room in range(int(sizes.min()), capacity + 1):
        fits = sizes <= room
        gain = np.where(fits, best[np.where(fits, room - sizes, 0)] + values, -1.0)
        k = int(gain.argmax())
        if gain[k] > best[room - 1] + 1e-12:
            best[room], pick[room] = gain[k], k
        else:
            best[room] = best[room - 1]
    use = np.zeros(len(sizes), np.int64)
    room = capacity
    while room > 0:
        if pick[room] < 0:
            room -= 1
            continue
        use[pick[room]] += 1
        room -= int(sizes[pick[room]])
    return float(best[capacity]), use


def optimise_configurations(sizes: list[int], demand: list[int], capacity: int, rounds: int = 400) -> list[tuple[np.ndarray, int]]:
    """Whole multiplicities of patterns over few sizes, from the linear optimum by column generation."""
    w, d = np.array(sizes), np.array(demand, float)
    n = len(w)
    columns = np.diag((capacity // w).astype(float))
    for _ in range(rounds):
        inverse = np.linalg.inv(columns)
        price = inverse.sum(axis=0)  # each pattern costs one sequence
        value, use = _best_pattern(w, price, capacity)
        if value <= 1 + 1e-7:
            break
        step = inverse @ use
        amount = inverse @ d
        ratio = np.where(step > 1e-9, np.maximum(amount, 0) / np.where(step > 1e-9, step, 1), np.inf)
        columns[:, int(ratio.argmin())] = use
    amount = np.linalg.solve(columns, d)
    return [(columns[:, k].astype(np.int64), int(np.floor(amount[k] + 1e-9))) for k in range(n) if amount[k] >= 1 - 1e-9]


def _grouped(counts: np.ndarray, low: int, groups: int) -> list[tuple[int, list[list[int]]]]:
    """Groups of about equal cardinality: the size each is rounded up to, and its [length, count] longest first."""
    total = int(counts[low + 1 :].sum())
    each = -(-total // groups)
    out: list[tuple[int, list[list[int]]]] = []
    room = 0
    for length in range(len(counts) - 1, low, -1):
        left = int(counts[length])
        while left:
            if not room:
                out.append((length, []))
                room = each
            take = min(left, room)
            out[-1][1].append([length, take])
            left -= take
            room -= take
    return out


def plan(counts: np.ndarray, capacity: int = CAPACITY, choices: tuple[tuple[int, int], ...] = CHOICES) -> list[Run]:
    """Runs of equal sequences that hold exactly counts[length] pieces of every length.

    ``choices`` are numbers of groups and what a large length is; the plan with the fewest sequences wins.
    """
    return planned(counts, capacity, choices)[0]


def planned(counts: np.ndarray, capacity: int = CAPACITY, choices: tuple[tuple[int, int], ...] = CHOICES) -> tuple[list[Run], int]:
    """The plan, and how many of its sequences an optimised configuration began."""
    return min((_plan(counts, capacity, groups, capacity // share) for groups, share in choices), key=lambda found: sum(n for _, n in found[0]))


def _plan(counts: np.ndarray, capacity: int, groups: int, low: int) -> tuple[list[Run], int]:
    counts = counts.copy()
    runs: list[Run] = []
    if counts[capacity]:
        runs.append((((capacity, 1),), int(counts[capacity])))
        counts[capacity] = 0
    open_runs: list[list] = []  # [room, parts, sequences]
    grouped = _grouped(counts, low, groups)
    counts[low + 1 :] = 0
    by_size: dict[int, list[list[int]]] = {}
    for size, stock in grouped:
        by_size.setdefault(size, []).extend(stock)
    if by_size:
        sizes = sorted(by_size)
        for pattern, times in optimise_configurations(sizes, [sum(c for _, c in by_size[s]) for s in sizes], capacity):
            slots = [s for s, k in zip(sizes, pattern, strict=True) for _ in range(int(k))]
            # the smallest slot stays open: best fit substitutes what fills the sequence best, up to its size and beyond
            filled = [_take(by_size[s], times)[:: 1 - 2 * (k % 2)] for k, s in enumerate(slots[LEFT_OPEN:] or slots)]
            open_runs += _aligned(filled, capacity, times)
    configured = sum(n for _, _, n in open_runs)
    for stock in by_size.values():
        for length, count in stock:
            counts[length] += count

    rooms: list[list[list]] = [[] for _ in range(capacity + 1)]
    present: list[int] = []

    def put(run: list) -> None:
        if not rooms[run[0]]:
            at = bisect_left(present, run[0])
            present.insert(at, run[0])
        rooms[run[0]].append(run)

    for run in open_runs:
        put(run)
    for length in range(capacity, 0, -1):
        left = int(counts[length])
        while left:
            at = bisect_left(present, length)
            if at == len(present):
                fit = capacity // length
                full, rest = divmod(left, fit)
                if full:
                    put([capacity - fit * length, ((length, fit),), full])
                if rest:
                    put([capacity - rest * length, ((length, rest),), 1])
                break
            room = present[at]
            room, parts, times = rooms[room].pop()
            if not rooms[room]:
                present.pop(at)
            fit = min(room // length, left)
            full = min(times, left // fit)
            put([room - fit * length, (*parts, (length, fit)), full])
            if times > full:
                put([room, parts, times - full])
            left -= fit * full
    for room in present:
        runs += [(parts, times) for _, parts, times in rooms[room]]
    return runs, configured


def _take(stock: list[list[int]], n: int) -> list[list[int]]:
    out = []
    while n:
        length, count = stock[0]
        k = min(n, count)
        out.append([length, k])
        n -= k
        if k == count:
            stock.pop(0)
        else:
            stock[0][1] -= k
    return out


def _aligned(filled: list[list[list[int]]], capacity: int, times: int) -> list[list]:
    """Runs over which every slot keeps its length."""
    filled = [[x[:] for x in f] for f in filled]
    out = []
    while times:
        k = min(f[0][1] for f in filled)
        lengths = [f[0][0] for f in filled]
        parts = tuple((v, lengths.count(v)) for v in sorted(set(lengths), reverse=True))
        out.append([capacity - sum(lengths), parts, k])
        for f in filled:
            f[0][1] -= k
            if not f[0][1]:
                f.pop(0)
        times -= k
    return out


def placements(runs: list[Run]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, last rank, first sequence, offset): ranks of a length in their sequences."""
    seen: dict[int, int] = {}
    out, base = [], 0
    for parts, times in runs:
        offset = 0
        for length, copies in parts:
            for _ in range(copies):
                rank = seen.get(length, 0)
                out.append((length, rank, rank + times - 1, base, offset))
                seen[length] = rank + times
                offset += length
        base += times
    return out


def ranked(pieces: DataFrame, bucket_rows: int = BUCKET_ROWS) -> DataFrame:
    """Each piece with its rank among the pieces of its length, from 0."""
    n = pieces.count()
    buckets = max(1, -(-n // bucket_rows))
    salted = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    before = (
        salted.groupBy("length", "bucket").agg(F.count(F.lit(1)).alias("rows_"))
        .withColumn("before", F.sum("rows_").over(W.partitionBy("length").orderBy("bucket")) - F.col("rows_"))
        .drop("rows_")
    )
    inside = F.row_number().over(W.partitionBy("length", "bucket").orderBy("doc_id", "piece")) - 1
    return salted.withColumn("inside", inside).join(before, ["length", "bucket"]).withColumn("rank_", F.col("before") + F.col("inside")).drop("bucket", "before", "inside")


def pack(docs: DataFrame, vocabulary: str, capacity: int = CAPACITY, end_id: int = END_ID, choices: tuple[tuple[int, int], ...] = CHOICES, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for every piece (and its ids)."""
    spark = docs.sparkSession
    pieces = materialize(token_pieces(docs, vocabulary, capacity, end_id, with_ids), "pack-pieces")
    counts = np.zeros(capacity + 1, np.int64)
    for length, n in pieces.groupBy("length").count().collect():  # one row per length: capacity at most
        counts[length] = n
    schema = "length_ long, rank_from long, rank_to long, first_sequence long, offset long"
    places = spark.createDataFrame(placements(plan(counts, capacity, choices)), schema)
    p = ranked(pieces)
    joined = p.join(F.broadcast(places), (p["length"] == places["length_"]) & p["rank_"].between(F.col("rank_from"), F.col("rank_to")))
    out = joined.withColumn("sequence_id", F.col("first_sequence") + F.col("rank_") - F.col("rank_from"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", *(["ids"] if with_ids else []))


def assemble(packed: DataFrame) -> DataFrame:
    """The packed sequences themselves, from ``pack(..., with_ids=True)``: sequence_id, n_tokens, ids."""
    parts = F.sort_array(F.collect_list(F.struct("offset", "ids")))  # at most capacity tokens
    joined = F.aggregate(parts, F.lit(b""), lambda acc, x: F.concat(acc, x["ids"]))
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("n_tokens"), joined.alias("ids"))
