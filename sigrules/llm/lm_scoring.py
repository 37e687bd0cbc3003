"""Language-model scores by a subword lattice.

An existing vocabulary gives the pieces. A word's probability is the sum over all its
segmentations into pieces (a forward recursion in log space), each piece with a unigram
score. The scores start from the vocabulary's own, which are ranks at hand and are read as
a Zipf law, and are re-estimated by expected counts (forward-backward) over all training
words, so the model learns from the corpus without a word list:

    P(text) = prod over words of (1 - e) * sum over segmentations of prod P(piece)  *  e

with e the share of ends among the training tokens. It is a probability over spellings,
so its value for a word that was never seen is a true one; the base score is none, as it
gives every unknown word the same share.

All training words are counted over the whole table. Word statistics stay distributed:
the ``HEAD`` most frequent words, a number that doesn't grow with the input, go to every
task; all other occurrences meet their word by a shuffle on the word's hash. Bytes stand
for what no piece covers.

Defined results: a null text counts as empty and has one token, its end; null ids are
hashed as an empty text and so are in the training part; without training texts all
counts are 0; no rows give none.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sigrules.llm import textnum as tn
from sigrules.llm.batches import arrow_map, text_columns
from sigrules.plans.storage import materialize

FOLDS, HELD_FOLD = 5, 1
HEAD = 300_000
ROUNDS = 2
#: the least share of ends, and of words, where the training texts have none
LEAST = 1e-4
#: pieces longer than this are not used as arcs of a word
MAX_PIECE = 16
#: arcs of words longer than this are not kept, but made again for the backward pass
KEPT_ARCS = 400
LOG10 = math.log(10.0)
_MARK = "▁"


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == HELD_FOLD, F.lit(False))


def _codes(data: np.ndarray, off: np.ndarray):
    s, e, first = tn.words(data, off)
    return s, e, first, tn.span_hashes(data, s, e, tn.LOWER_CODES).view(np.int64)


def word_counts(texts: DataFrame) -> DataFrame:
    """word hash, word, occurrences in training texts (n) and in all (n_all); ends aren't words here.

    ``texts``: held, text. Tasks add up their own words before the shuffle.
    """
    schema = "h long, word string, n long, n_all long"

    def count(batches):
        table: dict[int, list] = {}

        def flush():
            rows = pa.RecordBatch.from_arrays([pa.array(list(table), pa.int64()), *(pa.array([v[k] for v in table.values()], t) for k, t in ((0, pa.string()), (1, pa.int64()), (2, pa.int64())))], ["h", "word", "n", "n_all"])
            table.clear()
            return rows

        for batch in batches:
            held = np.array(batch.column(0).to_pylist(), bool)
            for lo, hi, data, off in tn.text_slices(batch.column(1)):
                s, e, first, h = _codes(data, off)
                seen, at, back = np.unique(h, return_index=True, return_inverse=True)
                train = ~held[lo:hi][tn.rows_of(first)]
                n = np.bincount(back, train, minlength=len(seen)).astype(np.int64)
                n_all = np.bincount(back, minlength=len(seen))
                raw = data.tobytes().lower()
                for key, a, b, k, k_all in zip(seen.tolist(), s[at].tolist(), e[at].tolist(), n.tolist(), n_all.tolist(), strict=True):
                    have = table.get(key)
                    if have is None:
                        table[key] = [raw[a:b].decode(), k, k_all]
                    else:
                        have[1] += k
                        have[2] += k_all
                if len(table) > 300_000:
                    yield flush()
        if table:
            yield flush()

    return texts.mapInArrow(count, schema).groupBy("h").agg(F.min("word").alias("word"), F.sum("n").alias("n"), F.sum("n_all").alias("n_all"))


class Lattice:
    """Pieces with natural-log scores, and the recursions over one word's segmentations."""

    def __init__(self, scores: dict[str, float], byte_score: float):
        self.scores, self.byte_score = scores, byte_score
        self.longest = min(MAX_PIECE, max(map(len, scores), default=1))

    def into(self, word: str, stop: int) -> list[tuple[int, float, str]]:
        """The arcs that end at ``stop``."""
        get, into = self.scores.get, []
        for start in range(max(0, stop - self.longest), stop):
            score = get(word[start:stop])
            if score is not None:
                into.append((start, score, word[start:stop]))
        if not into or into[-1][0] != stop - 1:  # no piece for this character: its bytes
            into.append((stop - 1, self.byte_score * len(word[stop - 1].encode()), ""))
        return into

    def forward(self, word: str) -> tuple[list[float], list[list[tuple[int, float, str]]]]:
        """Log mass of every prefix, and, but for long words, the arcs that end there: (start, score, piece)."""
        n, exp, log = len(word), math.exp, math.log
        alpha = [0.0] + [-math.inf] * n
        arcs: list[list[tuple[int, float, str]]] = [[]]
        for stop in range(1, n + 1):
            into = self.into(word, stop)
            if len(into) == 1:
                alpha[stop] = alpha[into[0][0]] + into[0][1]
            else:
                masses = [alpha[a] + s for a, s, _ in into]
                top = max(masses)
                alpha[stop] = top + log(sum([exp(m - top) for m in masses]))
            if n <= KEPT_ARCS:
                arcs.append(into)
        return alpha, arcs

    def log_mass(self, word: str) -> float:
        return self.forward(word)[0][-1]

    def expected(self, word: str, weight: float, into: dict[str, float]) -> None:
        """Add the expected number of uses of every piece in ``weight`` occurrences of a word."""
        alpha, arcs = self.forward(word)
        beta = [-math.inf] * len(alpha)
        beta[-1] = 0.0
        for stop in range(len(word), 0, -1):
            after = beta[stop]
            if after == -math.inf:
                continue
            for start, score, piece in arcs[stop] if len(arcs) > stop else self.into(word, stop):
                mass = score + after
                use = math.exp(alpha[start] + mass - alpha[-1]) * weight
                into[piece] = into.get(piece, 0.0) + use
                low, high = (beta[start], mass) if beta[start] < mass else (mass, beta[start])
                beta[start] = high + math.log1p(math.exp(low - high)) if low > -math.inf else high


    def _tables(self):
        """Sorted hashes of the pieces and their places, a table of the slots that these fall to, probabilities by place, and the least log score of a byte."""
        if not hasattr(self, "_made"):
            usable = [p for p in self.scores if len(p) <= self.longest]
            keys = np.array([_piece_key(p) for p in usable], np.uint64)
            order = np.argsort(keys)
            filled = np.zeros(1 << SLOT_BITS, bool)
            filled[_slots(keys)] = True
            logs = np.array([self.scores[usable[k]] for k in order])
            self._made = keys[order], filled, np.exp(logs), [usable[k] for k in order], min([*logs.tolist(), self.byte_score])
        return self._made

    def _together(self, words: list[str]):
        """Yield (numbers of words of one length, their arcs, probabilities of prefixes), and (numbers, None, None) of those left to the recursion in logarithms.

        A word goes there where the product of its least scores isn't far from what a float holds.
        """
        keys, filled, chance, pieces, least = self._tables()
        length = np.array([len(w) for w in words])
        size = np.array([len(w.encode()) for w in words])
        fit = (size * -least < DEEPEST) & (length > 0)
        if not fit.all():
            yield np.flatnonzero(~fit), None, None
        for n in np.unique(length[fit]).tolist():
            own = np.flatnonzero(fit & (length == n))
            codes = np.frombuffer("".join([words[k] for k in own]).encode("utf-32-le"), np.uint32).reshape(len(own), n).T.astype(np.uint64)
            width = 1 + (codes > 0x7F).astype(int) + (codes > 0x7FF) + (codes > 0xFFFF)
            alpha = np.zeros((n + 1, len(own)))
            alpha[0] = 1.0
            arcs = []
            for start in range(n):
                key = np.zeros(len(own), np.uint64)
                for stop in range(start + 1, min(n, start + self.longest) + 1):
                    key = _next_key(key, codes[stop - 1])
                    rows = np.flatnonzero(filled[_slots(key)])
                    at = np.searchsorted(keys, key[rows])
                    at[at == len(keys)] = 0
                    same = keys[at] == key[rows] if len(keys) else np.zeros(0, bool)
                    rows, at = rows[same], at[same]
                    p = chance[at]
                    if stop == start + 1 and len(rows) < len(own):  # no piece for this character: its bytes
                        bare = np.ones(len(own), bool)
                        bare[rows] = False
                        bare = np.flatnonzero(bare)
                        rows, at = np.r_[rows, bare], np.r_[at, np.full(len(bare), len(pieces))]
                        p = np.r_[p, np.exp(self.byte_score * width[start, bare])]
                    if len(rows):
                        alpha[stop, rows] += alpha[start, rows] * p
                        arcs.append((start, stop, rows, at, p))
            yield own, arcs, alpha

    def log_masses(self, words: list[str]) -> np.ndarray:
        """``log_mass`` of many words: the same sums, those of words of one length together."""
        out = np.zeros(len(words))
        for own, arcs, alpha in self._together(words):
            out[own] = [self.log_mass(words[k]) for k in own] if arcs is None else np.log(alpha[-1])
        return out

    def expected_all(self, words: list[str], weights: list[float], into: dict[str, float]) -> None:
        """``expected`` of many words, those of one length together."""
        pieces = self._tables()[3]
        total = np.zeros(len(pieces) + 1)
        seen = np.zeros(len(pieces) + 1, bool)
        weight = np.array(weights, np.float64)
        for own, arcs, alpha in self._together(words):
            if arcs is None:
                for k in own:
                    self.expected(words[k], weights[k], into)
                continue
            beta = np.zeros_like(alpha)
            beta[-1] = 1.0
            share = weight[own] / alpha[-1]
            for start, stop, rows, at, p in reversed(arcs):
                after = p * beta[stop, rows]
                beta[start, rows] += after
                np.add.at(total, at, alpha[start, rows] * after * share[rows])
                seen[at] = True
        for k in np.flatnonzero(seen).tolist():
            piece = pieces[k] if k < len(pieces) else ""
            into[piece] = into.get(piece, 0.0) + float(total[k])


#: bits of the slots that hashes of pieces fall to; the least log probability that products of plain floats are trusted with
SLOT_BITS, DEEPEST = 20, 600.0
_STEP = 0x9E6C63D0876A9A47


def _next_key(key: np.ndarray, code: np.ndarray) -> np.ndarray:
    return (key + code + np.uint64(1)) * np.uint64(_STEP) ^ (key >> np.uint64(29))


def _piece_key(piece: str) -> int:
    key = 0
    for c in piece:
        key = (key + ord(c) + 1) * _STEP & 0xFFFFFFFFFFFFFFFF ^ key >> 29
    return key


def _slots(keys: np.ndarray) -> np.ndarray:
    return (keys >> np.uint64(64 - SLOT_BITS)).astype(np.int64)


def vocabulary_scores(path: str) -> tuple[dict[str, float], float]:
    """The pieces of a sentencepiece vocabulary, lower-cased, with scores from their ranks.

    Rank scores don't sum to one, so they are read as a Zipf law: p ~ 1 / (rank + 10).
    """
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    mass: dict[str, float] = {}
    for i in range(model.get_piece_size()):
        if model.is_control(i) or model.is_unknown(i) or model.is_byte(i):
            continue
        piece = "".join(c.lower() if c.isascii() else c for c in model.id_to_piece(i))
        mass[piece] = mass.get(piece, 0.0) + 1.0 / (10.0 - min(model.get_score(i), 0.0))
    total = sum(mass.values()) * 1.01
    return {p: math.log(m / total) for p, m in mass.items()}, math.log(0.01 / 256)


def _lattice_word(word: str) -> str:
    return _MARK + word


def estimate(words: DataFrame, scores: dict[str, float], byte_score: float, rounds: int = ROUNDS) -> tuple[dict[str, float], float]:
    """Piece scores re-estimated from the expected uses in all training words, add-half smoothed.

    A word counts as often as the training texts hold it. Only the sums of the vocabulary's fixed number of pieces come to the driver.
    """
    train = words.filter("n > 0").select("word", "n")
    for _ in range(rounds):
        lattice = Lattice(scores, byte_score)

        def expect(batches, lattice=lattice):
            uses: dict[str, float] = {}
            for batch in batches:
                lattice.expected_all([_lattice_word(w) for w in batch.column(0).to_pylist()], batch.column(1).to_pylist(), uses)
            yield pa.RecordBatch.from_arrays([pa.array(list(uses), pa.string()), pa.array(list(uses.values()), pa.float64())], ["piece", "uses"])

        # a fixed order of adding makes the sums the same in every run
        rows = train.mapInArrow(expect, "piece string, uses double").groupBy("piece").agg(F.aggregate(F.sort_array(F.collect_list("uses")), F.lit(0.0), lambda a, x: a + x).alias("uses")).collect()
        uses = {r["piece"]: r["uses"] for r in rows}
        total = sum(uses.values()) + 0.5 * (len(scores) + 1)
        byte_score = math.log((uses.get("", 0.0) + 0.5) / total / 256)
        scores = {p: math.log((uses.get(p, 0.0) + 0.5) / total) for p in scores}
    return scores, byte_score


def scored_words(words: DataFrame, lattice: Lattice) -> DataFrame:
    """h, n, n_all and the lattice's natural-log mass of every distinct word."""

    def score(batch):
        mass = lattice.log_masses([_lattice_word(w) for w in batch.column(1).to_pylist()])
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), batch.column(3), pa.array(mass, pa.float64())], ["h", "n", "n_all", "mass"])

    return arrow_map(words.select("h", "word", "n", "n_all"), score, "h long, n long, n_all long, mass double")


def score_texts(docs: DataFrame, vocabulary: str, head: int = HEAD, rounds: int = ROUNDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every row."""
    spark = docs.sparkSession
    texts = text_columns(docs, F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held"))
    words = materialize(word_counts(texts.select("held", "text")), "lm-words")
    totals = words.agg(F.sum("n").alias("n"), F.sum((F.col("n") > 0).cast("long")).alias("v")).first()
    ends = texts.filter(~F.col("held")).count()
    n_train = (totals["n"] or 0) + ends
    kinds = (totals["v"] or 0) + (1 if ends else 0)
    end_share = min(max(ends / max(n_train, 1), LEAST), 1 - LEAST)
    word_share = math.log(1 - end_share)
    scores, byte_score = estimate(words, *vocabulary_scores(vocabulary), rounds=rounds)
    scored = materialize(scored_words(words, Lattice(scores, byte_score)), "lm-scored")

    top = scored.orderBy(F.desc("n_all"), "h").limit(head).toArrow().sort_by("h")
    cols = {c: top.column(c).to_numpy() for c in ("h", "n", "mass")}
    base_of = lambda n: np.log10((n + 0.5) / (n_train + 0.5 * (kinds + 1)))

    head_tables = spark.sparkContext.broadcast((cols["h"], cols["n"] > 0, base_of(cols["n"]), (cols["mass"] + word_share) / LOG10))
    end_base = float(base_of(np.array([ends]))[0])
    end_score = math.log10(end_share)
    schema = "row_ string, doc_id long, held boolean, n_tokens long, n_known long, base double, score double, h array<long>, k array<int>"

    def split(batches):
        keys, known, base, score = head_tables.value
        from pyspark import TaskContext

        part, at = TaskContext.get().partitionId(), 0
        for batch in batches:
            for lo, hi, data, off in tn.text_slices(batch.column(2)):
                _, _, first, h = _codes(data, off)
                n, row = hi - lo, tn.rows_of(first)
                spot = np.minimum(np.searchsorted(keys, h), max(len(keys) - 1, 0))
                in_head = keys[spot] == h if len(keys) else np.zeros(len(h), bool)
                spot, head_row = spot[in_head], row[in_head]
                sums = [np.bincount(head_row, table[spot], minlength=n).astype(np.float64) for table in (known, base, score)]
                tail_h, tail_row = h[~in_head], row[~in_head]
                if len(tail_h):
                    order = np.lexsort((tail_h, tail_row))
                    tail_h, tail_row = tail_h[order], tail_row[order]
                    new = np.r_[True, (tail_h[1:] != tail_h[:-1]) | (tail_row[1:] != tail_row[:-1])]
                    at_new = np.flatnonzero(new)
                    times = np.diff(np.r_[at_new, len(tail_h)]).astype(np.int32)
                    tail_h, bounds = tail_h[at_new], np.searchsorted(tail_row[at_new], np.arange(n + 1)).astype(np.int32)
                else:
                    times, bounds = np.zeros(0, np.int32), np.zeros(n + 1, np.int32)
                ids = [f"{part}-{at + k}" for k in range(n)]
                at += n
                src = batch.slice(lo, n)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids, pa.string()), src.column(0), src.column(1), pa.array(np.diff(first) + 1, pa.int64()), pa.array(sums[0].astype(np.int64)), pa.array(sums[1]), pa.array(sums[2]),
                     pa.ListArray.from_arrays(bounds, pa.array(tail_h, pa.int64())), pa.ListArray.from_arrays(bounds, pa.array(times, pa.int32()))],
                    ["row_", "doc_id", "held", "n_tokens", "n_known", "base", "score", "h", "k"],
                )

    # rows get a key of their own: equal or null doc_ids stay apart
    parts = materialize(texts.mapInArrow(split, schema), "lm-parts")
    norm = n_train + 0.5 * (kinds + 1)
    occurrences = parts.select("row_", F.explode(F.arrays_zip("h", "k")).alias("x")).select("row_", F.col("x.h").alias("h"), F.col("x.k").alias("k"))
    word = scored.select("h", (F.col("n") > 0).cast("long").alias("known"), F.log10((F.col("n") + 0.5) / norm).alias("wb"), ((F.col("mass") + word_share) / LOG10).alias("ws"))
    sums = occurrences.join(word, "h").groupBy("row_").agg(F.sum(F.col("k") * F.col("known")).alias("k_"), F.sum(F.col("k") * F.col("wb")).alias("b_"), F.sum(F.col("k") * F.col("ws")).alias("s_"))
    zero = F.lit(0)
    return parts.join(sums, "row_", "left").select(
        "doc_id",
        F.col("held").alias("held_out"),
        "n_tokens",
        (F.col("n_known") + F.coalesce("k_", zero) + (1 if ends else 0)).alias("n_known"),
        F.lit(n_train).cast("long").alias("train_tokens"),
        (F.col("base") + F.coalesce("b_", F.lit(0.0)) + end_base).alias("base_score"),
        (F.col("score") + F.coalesce("s_", F.lit(0.0)) + end_score).alias("score"),
    )

