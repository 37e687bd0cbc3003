"""Quality rules with adaptive thresholds.

Each measure of a text (share of symbols, repeated words, repeated lines, capitals,
mean word length) is compared with a fence that its own (lang, source) group gives:
upper quartile + ``reach`` * spread + a small slack, where the spread is the wider of the
interquartile range and the way from the median to the ``TAIL`` quantile, as most texts
have no symbol or repetition at all, and the slack is what one accident makes in a text of
the least length that passes the base rule. The quantiles come
from mergeable logarithmic-bucket quantile sketches, kept as plain (group, measure,
bucket, count) rows: merging is adding counts, so partial sketches combine before the
shuffle, a hot source costs one row per bucket and task, and the result doesn't depend
on partitioning. Groups with fewer than ``min_group`` texts take the merged sketch of
their language, and that of the whole table where the language is small too.

Defined results: a null text counts as empty and fails the base rule; null lang or
source is a group of its own; repeated rows are judged each; an empty table gives an
empty result; columns other than doc_id, text, lang and source are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from sigrules.llm import textnum as tn
from sigrules.llm.batches import arrow_map, free_name
from sigrules.plans.storage import materialize

MIN_WORDS = 50
SYMBOLS = "#*$%&|<>"
#: relative width of a sketch bucket, and the value below which everything is bucket 0
GAMMA, FLOOR = 1.02, 1e-3
#: measure -> slack added to its fence, the work of one accident: a symbol, a repeated window of three words,
#: a repeated line of five, a word of capitals, a word of 30 characters
MEASURES = {"symbol_share": 1 / MIN_WORDS, "repeat_share": 6 / MIN_WORDS, "dup_line_share": 1 / 5, "upper_share": 1 / MIN_WORDS, "word_length": 25 / MIN_WORDS}
#: above the quartile, but below any share of junk that a group is thought to have
TAIL = 0.85
REACH = 3.0
MIN_GROUP = 50

_IS_SYMBOL = np.zeros(256, bool)
_IS_SYMBOL[[ord(c) for c in SYMBOLS]] = True
_IS_UPPER = np.zeros(256, bool)
_IS_UPPER[65:91] = True
_IS_LETTER = _IS_UPPER.copy()
_IS_LETTER[97:123] = True

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_letters")


def _per_row(flags: np.ndarray, off: np.ndarray) -> np.ndarray:
    return np.diff(np.r_[0, np.cumsum(flags)][off])


def count_slice(data: np.ndarray, off: np.ndarray) -> dict[str, np.ndarray]:
    """All counts of the rows of one slice."""
    n = len(off) - 1
    s, e, first = tn.words(data, off)
    blank = tn.BLANK[data]
    out = {
        "n_words": np.diff(first),
        "word_chars": _per_row(tn.LEAD[data] & ~blank, off),
        "n_symbols": _per_row(_IS_SYMBOL[data], off),
        "n_upper": _per_row(_IS_UPPER[data], off),
        "n_letters": _per_row(_IS_LETTER[data], off),
    }
    ls, le, lfirst = tn.lines(data, off)
    inked = np.searchsorted(s, le) > np.searchsorted(s, ls)
    row = tn.rows_of(lfirst)[inked]
    h = tn.span_hashes(data, ls[inked], le[inked])
    out["n_lines"] = np.bincount(row, minlength=n)
    _, kinds = tn.distinct_sets(h, row, n)
    out["n_dup_lines"] = out["n_lines"] - np.diff(kinds)

    # words in 3-word windows that occur twice or more in their row
    marks = np.zeros(len(s) + 1, np.int64)
    word_row = tn.rows_of(first)
    at = np.flatnonzero(np.arange(len(s)) + 3 <= first[1:][word_row]) if len(s) else np.zeros(0, np.int64)
    if len(at):
        key = tn.fold_hashes(tn.span_hashes(data, s, e), at, at + 3) ^ tn.mix(word_row[at].astype(np.uint64) + np.uint64(1))
        order = np.argsort(key)
        same = np.flatnonzero(key[order][1:] == key[order][:-1])
        twice = np.zeros(len(at), bool)
        twice[order[same]] = True
        twice[order[same + 1]] = True
        hit = at[twice]
        covered = np.zeros(len(s), bool)
        for k in range(3):
            covered[hit + k] = True
        marks[1:] = np.cumsum(covered)
    out["n_repeat_words"] = np.diff(marks[first])
    return out


def row_key() -> Column:
    return F.xxhash64("doc_id", "text", "lang", "source")


def text_counts(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, row_id (of equal rows the same) and the counts of every whole text."""
    schema = "doc_id long, lang string, source string, row_id long, " + ", ".join(f"{c} long" for c in COUNTS)
    texts = docs.select(F.col("doc_id").cast("long"), F.col("lang").cast("string"), F.col("source").cast("string"), row_key().alias("row_id"), F.coalesce("text", F.lit("")).alias("text"))

    def count(batch):
        for lo, hi, data, off in tn.text_slices(batch.column(4)):
            got = count_slice(data, off)
            part = batch.slice(lo, hi - lo)
            yield pa.RecordBatch.from_arrays([*part.columns[:4], *(pa.array(got[c], pa.int64()) for c in COUNTS)], ["doc_id", "lang", "source", "row_id", *COUNTS])

    return arrow_map(texts, count, schema)


def _measures() -> dict[str, Column]:
    def share(a: str, b: str) -> Column:
        return F.col(a) / F.greatest(F.col(b), F.lit(1))

    return {
        "symbol_share": share("n_symbols", "n_words"),
        "repeat_share": share("n_repeat_words", "n_words"),
        "dup_line_share": share("n_dup_lines", "n_lines"),
        "upper_share": share("n_upper", "n_letters"),
        "word_length": share("word_chars", "n_words"),
    }


def bucket_of(value: Column) -> Column:
    """The sketch bucket of a value: 0 up to FLOOR, then one for each factor GAMMA."""
    return F.when(value <= FLOOR, 0).otherwise(F.ceil(F.log(F.greatest(value, F.lit(FLOOR)) / FLOOR) / math.log(GAMMA))).cast("int")


def value_of(bucket: Column) -> Column:
    return F.when(bucket == 0, 0.0).otherwise(FLOOR * F.pow(F.lit(GAMMA), bucket))


def sketches(counts: DataFrame, groups: tuple[str, ...] = ("lang", "source")) -> DataFrame:
    """Mergeable quantile sketches: one row per group, measure and bucket with its count.

    Texts that fail the base rule don't shape the fences.
    """
    rows = counts.filter(~base_failed())
    stacked = rows.select(*groups, F.explode(F.array(*(F.struct(F.lit(k).alias("measure"), bucket_of(v).alias("bucket")) for k, v in _measures().items()))).alias("m"))
    return stacked.groupBy(*groups, "m.measure", "m.bucket").agg(F.count(F.lit(1)).alias("n"))


def merged(sketch: DataFrame, *groups: str) -> DataFrame:
    """The same sketches for coarser groups."""
    return sketch.groupBy(*groups, "measure", "bucket").agg(F.sum("n").alias("n"))


def fences(sketch: DataFrame, *groups: str, reach: float = REACH) -> DataFrame:
    """Quartiles and upper fence of each group and measure."""
    by = W.partitionBy(*groups, "measure")
    run = sketch.withColumn("upto", F.sum("n").over(by.orderBy("bucket"))).withColumn("total", F.sum("n").over(by))

    def quantile(q: float) -> Column:
        return value_of(F.min(F.when(F.col("upto") >= F.col("total") * q, F.col("bucket"))))

    slack = F.element_at(F.create_map(*(F.lit(x) for kv in MEASURES.items() for x in kv)), F.col("measure"))
    return (
        run.groupBy(*groups, "measure")
        .agg(quantile(0.25).alias("q1"), quantile(0.5).alias("q2"), quantile(0.75).alias("q3"), quantile(TAIL).alias("tail"), F.max("total").alias("n_texts"))
        .withColumn("fence", F.col("q3") + reach * F.greatest(F.col("q3") - F.col("q1"), F.col("tail") - F.col("q2")) + slack)
    )


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def thresholds(counts: DataFrame, reach: float = REACH, min_group: int = MIN_GROUP) -> DataFrame:
    """One row per (lang, source) that occurs, with the fence of each measure."""
    fine = materialize(sketches(counts), "quality-sketch")
    coarse = merged(fine, "lang")

    def wide(sketch: DataFrame, tag: str, *groups: str) -> DataFrame:
        f = fences(sketch, *groups, reach=reach)
        return f.groupBy(*groups).agg(F.max("n_texts").alias(f"{tag}_n"), *(F.max(F.when(F.col("measure") == m, F.col("fence"))).alias(f"{tag}_{m}") for m in MEASURES))

    own = wide(fine, "own", "lang", "source")
    by_lang = wide(coarse, "lang", "lang").withColumnRenamed("lang", "lang_")
    overall = wide(merged(coarse), "all")
    joined = own.join(by_lang, own.lang.eqNullSafe(by_lang.lang_), "left").join(F.broadcast(overall))  # overall: one row
    pick = [F.when(F.col("own_n") >= min_group, F.col(f"own_{m}")).when(F.col("lang_n") >= min_group, F.col(f"lang_{m}")).otherwise(F.col(f"all_{m}")).alias(f"max_{m}") for m in MEASURES]
    return joined.select(F.col("lang").alias("lang_"), F.col("source").alias("source_"), *pick)


def judge(docs: DataFrame, reach: float = REACH, min_group: int = MIN_GROUP) -> DataFrame:
    """Counts, base verdict, the measures that break their fence, and the final verdict of every row."""
    counts = materialize(text_counts(docs), "quality-counts")
    limits = thresholds(counts, reach, min_group)
    values = _measures()
    broken = F.array_compact(F.array(*(F.when(values[m] > F.col(f"max_{m}"), m) for m in MEASURES)))
    return (
        counts.join(limits, counts.lang.eqNullSafe(limits.lang_) & counts.source.eqNullSafe(limits.source_), "left")
        .withColumn("base_failed", base_failed())
        .withColumn("broken", broken)
        .withColumn("kept", ~F.col("base_failed") & (F.size("broken") == 0))
        .select("doc_id", *COUNTS[:5], "base_failed", "kept", "broken", "lang", "source", "row_id")
    )


def rejections(judged: DataFrame) -> DataFrame:
    """measure, n_texts: of the texts past the base rule, how many break the fence of each measure."""
    names = judged.sparkSession.createDataFrame([(m,) for m in MEASURES], "measure string")
    found = judged.filter(~F.col("base_failed")).select(F.explode("broken").alias("measure")).groupBy("measure").agg(F.count(F.lit(1)).alias("n_texts"))
    return names.join(found, "measure", "left").select("measure", F.coalesce("n_texts", F.lit(0)).alias("n_texts"))


def keep_good(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` that pass, with all their columns; rows with equal or null ids are judged each."""
    bad = judge(docs, **options).filter(~F.col("kept")).select("row_id").distinct()
    key = free_name(docs, "row_id_")
    keyed = docs.withColumn(key, row_key())
    return keyed.join(bad.withColumnRenamed("row_id", key), key, "left_anti").select(*(F.col(f"`{c}`") for c in docs.columns))
