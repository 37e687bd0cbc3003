"""Counting scans: x and y of every candidate, in five physical ways with equal results.

``occurrence`` joins what stands in a transaction with its candidates, for pairs with all
else that stands there: pairs that occur are made one by one, and no candidates. It holds
for baskets of any length. ``blocks`` (pairs only) deals the items into blocks and adds up
the pairs of two blocks in one task, so neither single pairs nor sums of them travel, and
only those that matter leave it. ``combinations`` (pairs only) makes a basket's pairs within its
row; for short baskets. ``bitmap`` intersects one bitmap per item and 32,768 transactions; good for few
items in dense baskets. ``trie`` sends candidates to every task, a bounded block in each scan.
"""

from __future__ import annotations

from collections import defaultdict
from itertools import combinations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.plans.storage import materialize

BROADCAST_ROWS = 200_000
#: items of a block on average: a task holds a table of two blocks' pairs
BLOCK_ITEMS = 3000
#: occurrences that are cut into blocks, and that are counted, at once; pairs that are made at once
CHUNK, MERGED, SLICE = 4_000_000, 1_000_000, 2_000_000
#: float64 sums of weights are whole up to here
EXACT = 1 << 53


def sums():
    return F.sum("w").alias("x"), F.sum(F.col("w") * F.col("c")).alias("y")


def small(df: DataFrame, rows: int) -> DataFrame:
    """Broadcast only what has been counted to be small."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def level_one(long: DataFrame) -> DataFrame:
    return long.groupBy("sid").agg(*sums()).select("sid", F.array("sid").alias("ids"), "x", "y")


def pairs_by_combination(occ: DataFrame) -> DataFrame:
    """All pairs that occur, from each basket's sorted ids."""
    baskets = occ.groupBy("tid", "w", "c").agg(F.array_sort(F.collect_list("sid")).alias("s")).filter(F.size("s") > 1)
    pairs = F.flatten(F.transform("s", lambda a, i: F.transform(F.slice("s", i + 2, F.size("s")), lambda b: F.array(a, b))))
    return baskets.select(F.explode(pairs).alias("ids"), "w", "c").groupBy("ids").agg(*sums())


def pairs_by_join(occ: DataFrame) -> DataFrame:
    """The same by a self-join on the transaction: pairs stream through it, and are added up by two plain ids."""
    a, b = occ.alias("a"), occ.select("tid", F.col("sid").alias("other")).alias("b")
    met = a.join(b, "tid").filter(F.col("sid") < F.col("other"))
    return met.groupBy("sid", "other").agg(*sums()).select(F.array("sid", "other").alias("ids"), "x", "y")


def _pack(values: np.ndarray, press: zstandard.ZstdCompressor) -> bytes:
    """16-bit numbers, low bytes before high ones."""
    return press.compress(values.astype("<u2").view(np.uint8).reshape(-1, 2).T.tobytes())


def _unpack(raw: bytes) -> np.ndarray:
    both = np.frombuffer(zstandard.decompress(raw), np.uint8).reshape(2, -1).astype(np.int64)
    return both[0] | both[1] << 8


def _cut_into_blocks(batches, n_blocks: int):
    """Transactions in order of tid as (pair of blocks, both blocks' counts and items for each transaction, weights, conclusions)."""
    press = zstandard.ZstdCompressor(level=3)
    names = ["first", "second", "n_first", "i_first", "n_second", "i_second", "w", "c"]

    def cut(tid, block, no, w, c):
        new = np.flatnonzero(np.r_[True, tid[1:] != tid[:-1]])
        row = np.repeat(np.arange(len(new)), np.diff(np.r_[new, len(tid)]))
        order = np.lexsort((no, row, block))
        row, no = row[order], no[order]
        edge = np.searchsorted(block[order], np.arange(n_blocks + 1))
        packed = [(_pack(np.bincount(row[a:b], minlength=len(new)), press), _pack(no[a:b], press)) if b > a else None for a, b in zip(edge[:-1], edge[1:], strict=True)]
        held = press.compress(w[new].astype("<i8").tobytes()), press.compress(c[new].astype(np.uint8).tobytes())
        for i in range(n_blocks):
            rows = [(i, j, *packed[i], *packed[j], *held) for j in range(i, n_blocks) if packed[i] and packed[j]]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(v, pa.int32() if k < 2 else pa.binary()) for k, v in enumerate(zip(*rows, strict=True))], names)

    held, size = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append([column.to_numpy(zero_copy_only=False) for column in batch.columns])
        size += batch.num_rows
        if size > CHUNK:
            columns = [np.concatenate(v) for v in zip(*held, strict=True)]
            # the last transaction may go on in the next batch
            end = int(np.flatnonzero(columns[0] != columns[0][-1])[-1]) + 1 if columns[0][0] != columns[0][-1] else 0
            if end:
                yield from cut(*(v[:end] for v in columns))
            held, size = [[v[end:] for v in columns]], len(columns[0]) - end
    if size:
        yield from cut(*(np.concatenate(v) for v in zip(*held, strict=True)))


def _add_pairs(table: np.ndarray, row: np.ndarray, item: np.ndarray, counts: np.ndarray, others: np.ndarray, weight: np.ndarray | None) -> None:
    """Add to table[item, other] the transactions (rows) that hold both."""
    start = np.r_[0, np.cumsum(counts)[:-1]]
    met = counts[row] > 0
    order = np.argsort(item[met].astype(np.uint16), kind="stable")  # items in order: sums fall near each other
    row, item = row[met][order], item[met][order]
    reach = counts[row]
    ends, width = np.cumsum(reach), table.shape[1]
    at = 0
    while at < len(row):
        done = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, done + SLICE, "right")))
        own, low, high = reach[at:to], int(item[at]), int(item[to - 1]) + 1
        spot = np.arange(ends[to - 1] - done) + np.repeat(start[row[at:to]] - (ends[at:to] - own - done), own)
        code = np.repeat((item[at:to] - low) * width, own) + others[spot]
        each = None if weight is None else np.repeat(weight[row[at:to]], own)
        table[low:high] += np.bincount(code, each, minlength=(high - low) * width).reshape(-1, width).astype(table.dtype)
        at = to


def _count_blocks(batches, sizes: list[int], n: int, need: tuple[int, int | None]):
    """Rows in order of their pair of blocks as the pairs of items that reach ``need``, and for each pair of blocks one row of totals without items."""
    kind = np.int32 if n < 1 << 31 else np.int64
    names = ["first", "a", "second", "b", "x", "y", "q", "yq", "p", "yp"]
    types = [pa.int32()] * 4 + [pa.int64()] * 6

    def add(x, y, same, parts):
        n_left, left, n_right, right, w, c = (np.concatenate(v) for v in zip(*parts, strict=True))
        row = np.repeat(np.arange(len(n_left)), n_left)
        if same:
            n_right, right = n_left, left
        weight = None if (w == 1).all() else w.astype(np.float64)
        _add_pairs(x, row, left, n_right, right, weight)
        own = c[row] == 1
        _add_pairs(y, row[own], left[own], n_right, right, weight)

    def finish(key, x, y):
        q, p, yq, yp = 0, 0, [], []
        for lo in range(0, len(x), 256):
            xs, ys = x[lo : lo + 256], y[lo : lo + 256]
            a, b = np.nonzero(xs)
            if key[0] == key[1]:
                once = a + lo < b
                a, b = a[once], b[once]
            if not len(a):
                continue
            xs, ys = xs[a, b].astype(np.int64), ys[a, b].astype(np.int64)
            q += len(a)
            yq.append(ys.min())
            keep = ys >= need[0]
            if need[1] is not None:
                keep |= xs - ys >= need[1]
            if not keep.any():
                continue
            a, b, xs, ys = a[keep] + lo, b[keep], xs[keep], ys[keep]
            p += len(a)
            yp.append(ys.min())
            fixed = [np.full(len(a), k) for k in key]
            none = [pa.nulls(len(a), pa.int64())] * 4
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip((fixed[0], a, fixed[1], b, xs, ys), types, strict=False)] + none, names)
        total = (key[0], None, key[1], None, None, None, q, min(yq, default=None), p, min(yp, default=None))
        yield pa.RecordBatch.from_arrays([pa.array([v], t) for v, t in zip(total, types, strict=True)], names)

    key = x = y = None
    parts, size = [], 0
    for batch in batches:
        for k in range(batch.num_rows):
            first, second, *raw, w, c = (column[k].as_py() for column in batch.columns)
            if (first, second) != key:
                if parts:
                    add(x, y, key[0] == key[1], parts)
                    yield from finish(key, x, y)
                key, parts, size = (first, second), [], 0
                x = y = None  # before the next ones are made
                x, y = (np.zeros((sizes[first], sizes[second]), kind) for _ in range(2))
            parts.append((*map(_unpack, raw), np.frombuffer(zstandard.decompress(w), "<i8"), np.frombuffer(zstandard.decompress(c), np.uint8)))
            size += len(parts[-1][1]) + len(parts[-1][3])
            if size > MERGED:
                add(x, y, first == second, parts)
                # a part without rows: the pair of blocks isn't finished yet
                parts, size = [tuple(v[:0] for v in parts[-1])], 0
    if parts:
        add(x, y, key[0] == key[1], parts)
        yield from finish(key, x, y)


def numbered_items(items: DataFrame, n_items: int) -> tuple[DataFrame, list[int]]:
    """sid, block and no within the block of the items, and the blocks' sizes."""
    n_blocks = max(1, -(-n_items // BLOCK_ITEMS))
    block = F.pmod(F.xxhash64("sid", F.lit(n_blocks)), F.lit(n_blocks)).cast("int").alias("block")
    numbered = materialize(items.select("sid", block).withColumn("no", F.row_number().over(W.partitionBy("block").orderBy("sid")) - 1), "block-items")
    of_block = {r["block"]: r["count"] for r in numbered.groupBy("block").count().collect()}  # one number for each block
    sizes = [of_block.get(k, 0) for k in range(n_blocks)]
    if max(sizes) > 1 << 16:
        raise ValueError("a block holds more items than 16 bits tell apart")
    return numbered, sizes


def pairs_by_blocks(long: DataFrame, numbered: DataFrame, sizes: list[int], n: int, need: tuple[int, int | None]) -> DataFrame:
    """All pairs of numbered items that occur and have y >= need[0] or x - y >= need[1]: first, a, second, b (blocks and numbers), x, y.

    Rows without a and b add up what occurs: q pairs with yq as their least y, of which p with
    yp reach ``need``. Each occurrence is sent once for each block, in two bytes before compression.
    """
    known = small(numbered, sum(sizes))
    dealt = long.join(known, "sid").select("tid", "block", "no", F.coalesce("w", F.lit(0)).alias("w"), "c").repartition("tid").sortWithinPartitions("tid")
    n_blocks = len(sizes)
    fields = "first int, second int, n_first binary, i_first binary, n_second binary, i_second binary, w binary, c binary"
    cut = dealt.mapInArrow(lambda batches: _cut_into_blocks(batches, n_blocks), fields)
    met = cut.repartition(min(n_blocks * (n_blocks + 1) // 2, 2000), "first", "second").sortWithinPartitions("first", "second")
    return met.mapInArrow(lambda batches: _count_blocks(batches, sizes, n, need), "first int, a int, second int, b int, x long, y long, q long, yq long, p long, yp long")


def with_ids(pairs: DataFrame, numbered: DataFrame, n_items: int) -> DataFrame:
    """``ids`` for the blocks and numbers of ``pairs_by_blocks``."""
    of = lambda block, no, sid: small(numbered.select(F.col("block").alias(block), F.col("no").alias(no), F.col("sid").alias(sid)), n_items)
    both = pairs.join(of("first", "a", "left_"), ["first", "a"], "left").join(of("second", "b", "right_"), ["second", "b"], "left")
    return both.withColumn("ids", F.when(F.col("a").isNotNull(), F.array_sort(F.array("left_", "right_")))).drop("left_", "right_")


def by_occurrence(occ: DataFrame, candidates: DataFrame, n_candidates: int) -> DataFrame:
    """occ: (tid, sid, w, c) of the level before; candidates: (left, right, ids)."""
    first = occ.join(small(candidates, n_candidates), occ["sid"] == candidates["left"]).select("tid", "w", "c", "right", "ids")
    second = occ.select("tid", F.col("sid").alias("right"))
    return first.join(second, ["tid", "right"]).groupBy("ids").agg(*sums())


def occurrences(occ: DataFrame, kept: DataFrame, n_kept: int) -> DataFrame:
    """Where the itemsets of ``kept`` (left, right, sid) stand, from the level before."""
    first = occ.join(small(kept, n_kept), occ["sid"] == kept["left"]).select("tid", "w", "c", "right", kept["sid"].alias("new"))
    second = occ.select("tid", F.col("sid").alias("right"))
    return first.join(second, ["tid", "right"]).select("tid", F.col("new").alias("sid"), "w", "c")


def bitmaps(long: DataFrame) -> DataFrame:
    """sid, bucket, bits: one bitmap for each item and 32,768 transactions."""
    tid = F.col("tid")
    return long.groupBy("sid", F.bitmap_bucket_number(tid).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(tid)).alias("bits"))


def planes(long: DataFrame) -> DataFrame:
    """bucket, share, c, pbits: the transactions with each binary digit of the weight, with and without the conclusion."""
    digits = F.filter(F.sequence(F.lit(0), F.lit(62)), lambda d: F.call_function("shiftright", F.col("w"), d).bitwiseAND(F.lit(1)) == 1)
    held = long.select("tid", "w", "c").distinct().select("tid", "c", F.explode(digits).alias("digit")).withColumn("share", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("digit")))
    tid = F.col("tid")
    return held.groupBy(F.bitmap_bucket_number(tid).alias("bucket"), "share", "c").agg(F.bitmap_construct_agg(F.bitmap_bit_position(tid)).alias("pbits"))


def by_bitmap(maps: DataFrame, weights: DataFrame, candidates: DataFrame, n_candidates: int) -> DataFrame:
    """maps: ``bitmaps`` of the items; weights: ``planes`` of the transactions."""
    flat = candidates.select("ids", F.size("ids").alias("k"), F.explode("ids").alias("sid"))
    met = maps.join(small(flat, n_candidates * 4), "sid").groupBy("ids", "k", "bucket").agg(F.bitmap_and_agg("bits").alias("bits"), F.count(F.lit(1)).alias("have")).filter("have = k")
    both = met.join(weights, "bucket").select("ids", "bucket", "share", "c", F.explode(F.array("bits", "pbits")).alias("b"))
    counted = both.groupBy("ids", "bucket", "share", "c").agg(F.bitmap_count(F.bitmap_and_agg("b")).alias("n"))
    each = F.col("n") * F.col("share")
    return counted.groupBy("ids").agg(F.sum(each).alias("x"), F.sum(each * F.col("c")).alias("y"))


def by_trie(long: DataFrame, candidates: DataFrame, n_candidates: int) -> DataFrame:
    """Candidates go to every task as a prefix tree; tasks send one sum for each that they met.

    More than BROADCAST_ROWS candidates are dealt into blocks by their hash, a scan for each.
    """
    blocks = max(1, -(-n_candidates // BROADCAST_ROWS))
    baskets = long.groupBy("tid", "w", "c").agg(F.collect_list("sid").alias("s"))
    if blocks > 1:
        baskets = materialize(baskets, "trie-baskets")
    out = None
    for block in range(blocks):
        own = candidates.select("ids").filter(F.pmod(F.xxhash64("ids"), F.lit(blocks)) == block)
        counted = _trie_scan(baskets, own)
        if blocks > 1:
            counted = materialize(counted, "trie-block")
        out = counted if out is None else out.unionByName(counted)
    return out


def _trie_scan(baskets: DataFrame, candidates: DataFrame) -> DataFrame:
    found = [tuple(sorted(r["ids"])) for r in candidates.collect()]  # a bounded block
    by_first: dict = defaultdict(list)
    for ids in found:
        by_first[ids[0]].append(ids)
    shared = baskets.sparkSession.sparkContext.broadcast((len(found[0]) if found else 0, dict(by_first), frozenset(i for c in found for i in c)))

    def count(batches):
        k, first, used = shared.value
        table: dict[tuple, list[int]] = {}
        for batch in batches:
            for s, w, c in zip(batch.column("s").to_pylist(), batch.column("w").to_pylist(), batch.column("c").to_pylist(), strict=True):
                have = {i for i in s if i in used}
                if len(have) < k:
                    continue
                for a in have & first.keys():
                    for ids in first[a]:
                        if have.issuperset(ids):
                            cell = table.setdefault(ids, [0, 0])
                            cell[0] += w
                            cell[1] += w * c
        rows = [{"ids": list(i), "w": v[0], "wc": v[1]} for i, v in table.items()]
        yield pa.RecordBatch.from_pylist(rows, pa.schema([("ids", pa.list_(pa.int64())), ("w", pa.int64()), ("wc", pa.int64())]))

    return baskets.mapInArrow(count, "ids array<long>, w long, wc long").groupBy("ids").agg(F.sum("w").alias("x"), F.sum("wc").alias("y"))


def sub_itemsets(ids: list[int], k: int) -> list[tuple[int, ...]]:
    return list(combinations(sorted(ids), k))
