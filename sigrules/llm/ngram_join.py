"""N-gram Jaccard join as a blocked sparse matrix product.

Rows of the incidence matrix are texts, columns their distinct word n-grams. The
product of the matrix with its transpose holds the overlap of every pair; only the part
that can reach the threshold is made:

* equal sets are one row (a class), so copies cost nothing further;
* columns are ordered from rare to frequent by a count-min sketch of all texts, and a
  row of n entries takes part with its first n - ceil(t n) + 1 only: two rows at
  Jaccard t or more share one of these. Frequent passages end up past the cut;
* a column with one entry gives no product and goes; the rest is blocked by column;
* a pair is dropped by its sizes (n_a < t n_b), by what can follow its first common column
  (columns now ordered by their exact number of rows), and, once the overlaps of its
  columns are accumulated, when overlap + longest rest stays below t / (1 + t) (n_a + n_b);
* what remains is checked on whole sets.

Components come first by stars: each row of a column meets that column's pivot alone,
and linked rows leave the product, so a group of thousands of near copies costs one
check a row. The last product is over columns that still hold two components; hence no
link between components is missed, and none is needed within one. There each row also
carries ``PARITY`` bits, the parities of its entries' hashes: two rows differ in at least
as many entries as bits, so a pair with more unequal bits than entries it may differ in
goes before it is made.

Set entries are 59-bit hashes of n-grams, classes 64-bit hashes of sets.

Defined results: a text without words, empty or null, has an empty set and is linked
with nothing; rows with equal doc_id share their component; a null doc_id never gives a
component its name (a component of such rows alone has none); no rows give none.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.llm import textnum as tn
from sigrules.llm.batches import arrow_map, free_name, release, text_columns
from sigrules.llm.components import linked_components
from sigrules.plans.storage import materialize, small_batches

WIDTH = 4
PERCENT = 85
#: cells of each of the sketch's two rows; its size doesn't grow with the input
CELLS = 1 << 20
BLOCKS = 64
STAR_ROUNDS = 2
#: parity bits of a set
PARITY = 1024
#: so many 8-byte ids may be sent to all tasks
MAX_SENT = 500_000
U = np.uint64


def _grams(data: np.ndarray, off: np.ndarray, width: int):
    s, e, first = tn.words(data, off)
    h, row = tn.shingles(tn.span_hashes(data, s, e, tn.LOWER_CODES), first, width)
    return h >> U(5), row


def _cells(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (h & U(CELLS - 1)).astype(np.int64), ((h >> U(24)) & U(CELLS - 1)).astype(np.int64)


def frequency_levels(texts: DataFrame, width: int = WIDTH) -> np.ndarray:
    """uint8 levels (log2) of the two rows of a count-min sketch of all n-grams of all texts.

    Tasks count into a table of fixed size; tables are added block by block.
    """

    def count(batches):
        table = np.zeros((2, CELLS), np.uint32)
        for batch in batches:
            for lo, hi, data, off in tn.text_slices(batch.column(0)):
                h, _ = _grams(data, off, width)
                for row, cell in enumerate(_cells(h)):
                    table[row] += np.bincount(cell, minlength=CELLS).astype(np.uint32)
        if table.any():
            parts = table.reshape(BLOCKS, -1)
            yield pa.RecordBatch.from_arrays([pa.array(range(BLOCKS), pa.int32()), pa.array([p.tobytes() for p in parts], pa.binary())], ["block", "counts"])
        release()

    def add(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for block, raw in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                got = np.frombuffer(raw.as_py(), np.uint32)
                sums[block] = sums[block] + got if block in sums else got.astype(np.uint64)
        if sums:
            levels = [np.ceil(np.log2(v + 1.0)).astype(np.uint8).tobytes() for v in sums.values()]
            yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array(levels, pa.binary())], ["block", "levels"])

    with small_batches(texts.sparkSession):
        rows = texts.select("text").mapInArrow(count, "block int, counts binary").repartition(BLOCKS, "block").mapInArrow(add, "block int, levels binary").collect()
    out = np.zeros((BLOCKS, 2 * CELLS // BLOCKS), np.uint8)
    for r in rows:
        out[r["block"]] = np.frombuffer(r["levels"], np.uint8)
    return out.reshape(2, CELLS)


def ordered_sets(data: np.ndarray, off: np.ndarray, width: int, levels: np.ndarray):
    """Each row's distinct entries from rare to frequent, and each row's first index.

    An entry is its level in the upper bits over its hash, so its order is its value's.
    """
    h, row = _grams(data, off, width)
    a, b = _cells(h)
    level = np.minimum(levels[0][a], levels[1][b])
    return tn.distinct_sets((np.minimum(level, 31).astype(U) << U(59)) | h, row, len(off) - 1)


def _prefix(n: int | np.ndarray, percent: int):
    return n - -(-percent * n // 100) + 1


def _class_keys(entries: np.ndarray, first: np.ndarray) -> np.ndarray:
    run = np.r_[U(0), np.cumsum(tn.mix(entries), dtype=U)]
    return tn.mix((run[first[1:]] - run[first[:-1]]) + np.diff(first).astype(U)).view(np.int64)


def parities(entries: np.ndarray, first: np.ndarray, rows: int = 2048) -> np.ndarray:
    """PARITY bits of each set as 64-bit words: the parity of the number of its entries that hash to the bit; ``rows`` sets at a time."""
    n = len(first) - 1
    cell = (tn.mix(entries) & U(PARITY - 1)).astype(np.int64)
    out = np.zeros((n, PARITY // 64), np.int64)
    for lo in range(0, n, rows):
        hi = min(n, lo + rows)
        own = tn.rows_of(first[lo : hi + 1] - first[lo]) * PARITY + cell[first[lo] : first[hi]]
        odd = (np.bincount(own, minlength=(hi - lo) * PARITY) & 1).astype(np.uint8)
        out[lo:hi] = np.packbits(odd.reshape(hi - lo, PARITY), axis=1).view(np.int64)
    return out


def row_key() -> Column:
    return F.xxhash64(F.col("doc_id"), F.col("text"))


def doc_sets(docs: DataFrame, levels, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, rid (the row's key), n (set size), cls (the set's key), the entries that take part in the product, and the parity bits."""

    def sets(batch):
        for lo, hi, data, off in tn.text_slices(batch.column(2)):
            entries, first = ordered_sets(data, off, width, levels.value)
            n = np.diff(first)
            take = np.where(n > 0, _prefix(n, percent), 0)
            bounds = np.r_[0, np.cumsum(take)]
            at = np.repeat(first[:-1] - bounds[:-1], take) + np.arange(bounds[-1])
            lists = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(entries[at].view(np.int64)))
            bits = parities(entries, first)
            odd = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1) * bits.shape[1], pa.int32()), pa.array(bits.ravel()))
            ids = [c.slice(lo, hi - lo) for c in batch.columns[:2]]
            yield pa.RecordBatch.from_arrays([*ids, pa.array(n, pa.int32()), pa.array(_class_keys(entries, first)), lists, odd], ["doc_id", "rid", "n", "cls", "lead", "odd"])

    return arrow_map(text_columns(docs, F.col("doc_id").cast("long").alias("doc_id"), row_key().alias("rid")), sets, "doc_id long, rid long, n int, cls long, lead array<long>, odd array<long>")


def whole_sets(docs: DataFrame, sets: DataFrame, wanted: DataFrame, levels, width: int = WIDTH, max_sent: int = MAX_SENT) -> DataFrame:
    """cls and all its entries (sorted, as bytes) for the classes of ``wanted``; one text each.

    Few classes are looked up by a map over the texts; many meet them in a join.
    """
    one = materialize(sets.join(wanted, "cls", "left_semi").groupBy("cls").agg(F.min("doc_id").alias("rep")), "ngram-wanted")
    texts = text_columns(docs, F.col("doc_id").cast("long").alias("doc_id"))
    schema = "cls long, entries binary"

    def packed(classes: np.ndarray | None, col: pa.Array):
        for lo, hi, data, off in tn.text_slices(col):
            entries, first = ordered_sets(data, off, width, levels.value)
            own = _class_keys(entries, first)
            want = own if classes is None else classes[lo:hi]
            keep = np.flatnonzero(own == want)  # rows with equal doc_id may hold another text
            raw = [entries[first[k] : first[k + 1]].tobytes() for k in keep]
            yield pa.RecordBatch.from_arrays([pa.array(want[keep]), pa.array(raw, pa.binary())], ["cls", "entries"])

    known = one.filter("rep is not null")
    if known.count() <= max_sent:
        rows = known.toArrow().sort_by("rep")
        shared = docs.sparkSession.sparkContext.broadcast((rows.column("rep").to_numpy(), rows.column("cls").to_numpy()))

        def pick(batch):
            reps, classes = shared.value
            own = batch.column(0).to_numpy()
            lo, hi = np.searchsorted(reps, own, "left"), np.searchsorted(reps, own, "right")
            if (hi > lo).any():
                row = np.repeat(np.arange(len(own)), hi - lo)
                at = np.concatenate([np.arange(a, b) for a, b in zip(lo[hi > lo], hi[hi > lo], strict=True)])
                yield from packed(classes[at], batch.column(1).take(pa.array(row)))

        found = arrow_map(texts.filter("doc_id is not null"), pick, schema)
    else:
        met = texts.join(known, texts["doc_id"] == known["rep"]).select("cls", "text")
        found = arrow_map(met, lambda b: packed(b.column(0).to_numpy(), b.column(1)), schema)
    nameless = arrow_map(texts.filter("doc_id is null"), lambda b: packed(None, b.column(1)), schema)
    nameless = nameless.join(one.filter("rep is null").select("cls"), "cls", "left_semi").dropDuplicates(["cls"])
    return materialize(found.union(nameless), "ngram-sets")


def linked(pairs: DataFrame, store: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Those (a, b) whose whole sets reach the threshold; a's set travels to b."""
    left = pairs.join(store.select(F.col("cls").alias("a"), F.col("entries").alias("ea")), "a")
    both = left.join(store.select(F.col("cls").alias("b"), F.col("entries").alias("eb")), "b").select("a", "b", "ea", "eb")

    def check(batch):
        keep = []
        for x, y in zip(batch.column(2), batch.column(3), strict=True):
            x, y = np.frombuffer(x.as_buffer(), U), np.frombuffer(y.as_buffer(), U)
            both = np.sort(np.concatenate((x, y)))
            common = int((both[1:] == both[:-1]).sum())
            keep.append(100 * common >= percent * (len(x) + len(y) - common))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep))

    return arrow_map(both, check, "a long, b long")


def _sizes_fit(n: Column, m: Column, percent: int) -> Column:
    return (100 * F.least(n, m) >= percent * F.greatest(n, m))


def _need(n: Column, m: Column, percent: int) -> Column:
    """The least overlap of two sets of these sizes at the threshold."""
    return F.ceil(percent * (n + m) / (100.0 + percent) - 1e-9)


def class_components(docs: DataFrame, sets: DataFrame, levels, width: int = WIDTH, percent: int = PERCENT, star_rounds: int = STAR_ROUNDS) -> DataFrame | None:
    """node, comp of every class that is linked with another; None if there are none."""
    classes = sets.filter("n > 0").select("cls", "n", "lead", "odd").dropDuplicates(["cls"])
    classes = materialize(classes, "ngram-sets-once")
    entries = classes.select(F.col("cls").alias("id"), F.explode("lead").alias("key"))
    shared = entries.groupBy("key").agg(F.count(F.lit(1)).alias("c")).filter("c > 1")
    met = entries.join(shared, "key")
    # from here on, entries are ordered by how many classes' leading parts they stand in;
    # ``left``: entries of the class from this one on that another class has, too
    left = F.row_number().over(W.partitionBy("id").orderBy(F.desc("c"), F.desc("key"))).alias("left")
    central = F.sum(F.log2("c")).over(W.partitionBy("id")).alias("central")
    placed = met.select("key", "id", left, central)
    product = materialize(placed.join(classes.select(F.col("cls").alias("id"), "n"), "id").select("key", "id", "central", F.col("n").alias("extent"), "n", "left"), "ngram-product")

    def rest(size: Column) -> Column:
        return F.ceil(percent * size / 100.0 - 1e-9) - 1

    def fits(x: str, y: str) -> Column:
        """By sizes; and the first entry that two classes share must leave room for the overlap they need among their leading entries."""
        n, m = F.col(f"{x}.n"), F.col(f"{y}.n")
        return _sizes_fit(n, m, percent) & (F.least(F.col(f"{x}.left"), F.col(f"{y}.left")) + F.greatest(rest(n), rest(m)) >= _need(n, m, percent))

    def enough(n: Column, m: Column, overlap: Column) -> Column:
        """The overlap of the leading entries and the longest rest past the cut reach the threshold."""
        return overlap + F.greatest(rest(n), rest(m)) >= _need(n, m, percent)

    words = PARITY // 64
    detail = classes.select(F.col("cls").alias("id"), *(F.col("odd")[k].alias(f"odd{k}") for k in range(words)))

    def fits_detail(x: str, y: str) -> Column:
        n, m = F.col(f"{x}.n"), F.col(f"{y}.n")
        unequal = reduce(lambda a, b: a + b, (F.bit_count(F.col(f"{x}.odd{k}").bitwiseXOR(F.col(f"{y}.odd{k}"))) for k in range(words)))
        return unequal <= n + m - 2 * _need(n, m, percent)

    def screen(pairs: DataFrame, last: bool) -> DataFrame:
        wanted = pairs.select(F.col("a").alias("cls")).union(pairs.select("b")).distinct()
        leads = materialize(classes.join(wanted, "cls", "left_semi"), "ngram-leads")
        side = lambda t: leads.select(F.col("cls").alias(t), F.col("n").alias(f"n{t}"), F.col("lead").alias(f"lead{t}"))
        met = pairs.join(side("a"), "a").join(side("b"), "b")
        return met.filter(enough(F.col("na"), F.col("nb"), F.size(F.array_intersect("leada", "leadb")))).select("a", "b")

    stores: list[DataFrame] = []

    def verify(pairs: DataFrame) -> DataFrame:
        new = pairs.select(F.col("a").alias("cls")).union(pairs.select("b")).distinct()
        for known in stores:
            new = new.join(known.select("cls"), "cls", "left_anti")
        stores.append(whole_sets(docs, sets, new, levels, width))
        every = stores[0]
        for more in stores[1:]:
            every = every.union(more)
        return linked(pairs, every, percent)

    return linked_components(product, fits, verify, screen=screen, detail=detail, fits_detail=fits_detail, star_rounds=star_rounds, label="ngram")


def jaccard_components(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id (the smallest doc_id reachable by links), class_id and row_id of every row."""
    texts = text_columns(docs)
    levels = docs.sparkSession.sparkContext.broadcast(frequency_levels(texts, width))
    sets = materialize(doc_sets(docs, levels, width, percent), "ngram-classes")
    labels = class_components(docs, sets, levels, width, percent)
    named = sets.select("doc_id", "rid", "n", "cls")
    if labels is not None:
        named = named.join(labels.withColumnRenamed("node", "cls"), "cls", "left").withColumn("comp", F.coalesce("comp", "cls"))
    else:
        named = named.withColumn("comp", F.col("cls"))
    full = named.filter("n > 0")
    # written first: a join of two plain exchanges can be split where one component is huge
    first = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "rid")).alias("first")
    names = materialize(full.groupBy("comp").agg(first), "ngram-names")
    ids = [F.col("cls").alias("class_id"), F.col("rid").alias("row_id")]
    joined = full.join(names, "comp").select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.col("first.doc_id").alias("component_id"), *ids, F.col("first.rid").alias("first_row_id"))
    bare = named.filter("n = 0").select("doc_id", F.lit(0).cast("long").alias("n_shingles"), F.col("doc_id").alias("component_id"), *ids, F.col("rid").alias("first_row_id"))
    return joined.unionByName(bare)


def keep_one(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """One document of each component stays: the one with the smallest doc_id; rows keep their columns.

    Rows equal in doc_id and text are one document: one of them stays, whatever their other
    columns hold. Of rows with equal doc_id and other texts, each is judged for itself; rows
    with a null doc_id come last in their component.
    """
    found = materialize(jaccard_components(docs, width, percent), "ngram-rows")
    gone = found.filter(F.col("row_id") != F.col("first_row_id")).select("row_id").distinct()
    again = materialize(found.groupBy("row_id").agg(F.count(F.lit(1)).alias("c")).filter("c > 1").select("row_id").join(gone, "row_id", "left_anti"), "ngram-again")
    key = free_name(docs, "row_id_")
    keyed = docs.withColumn(key, row_key())
    out = keyed.join(gone.union(again).withColumnRenamed("row_id", key), key, "left_anti")
    if not again.isEmpty():
        out = out.union(keyed.join(again.withColumnRenamed("row_id", key), key, "left_semi").select(*out.columns).dropDuplicates([key]))
    return out.select(*(F.col(f"`{c}`") for c in docs.columns))
