"""Quality by importance resampling: hashed n-gram models of target and raw text.

Tokens are the runs of word characters and the runs of other signs, case kept; unigrams
and bigrams of tokens fall into ``buckets`` cells. The raw model counts all documents; the
target model counts a bounded sample of documents labelled good. A document's weight is
the product over its n-grams of target to raw probability, kept as a logarithm. Gumbel
noise, a pure function of the row, is added to it, and the ``k`` largest sums are kept:
a draw of k documents without replacement in proportion to the weights.

Unless given, ``k`` is the number of documents whose weight reaches the cut that parts the
labelled good and bad rows best (a lost good row counts ``good_cost`` times). No row is
judged there by a model that has counted it as good: labelled rows fall into ten folds, and
each is weighed for the cut by a target model that leaves its own fold out.

A bigram of a token and itself has one cell whatever the token, so that repetition is
learned from all tokens together; else it would be spread over cells too rare to matter.

Defined results: null and empty texts have log weight 0 and take part as such; rows with
equal sums at the cut are all kept; repeated rows have equal sums; without labels, or with
labels of one kind, all rows are kept; an empty table gives an empty one; further columns
pass through untouched.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv
from .scratch import dropped, saved, unused

REPEAT = np.uint64(0)  # the bigram of a token and itself, whatever the token
FOLDS = 10
SCALE = 1_000_000  # sums are kept as whole millionths


def features(texts: list[str], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Cells of the unigrams and bigrams of all texts, in text order, and their offsets."""
    codes, offsets = tv.encode(texts)
    kind = np.where(tv.char_class()[codes] == tv.SPACE, np.uint8(2), tv.word_char()[codes].astype(np.uint8))
    starts = tv.run_starts(kind, offsets)
    ends = np.append(starts[1:], len(codes))
    keep = kind[starts] != 2 if len(starts) else np.zeros(0, bool)
    starts, ends = starts[keep], ends[keep]
    h, at = tv.span_hash(codes, starts, ends), np.searchsorted(starts, offsets)
    both = np.empty(2 * len(h), np.uint64)
    both[0::2] = h
    if len(h) > 1:
        inner = np.ones(len(h), bool)
        inner[at[1:][at[1:] > 0] - 1] = False
        i = np.flatnonzero(inner[:-1])
        pair = tv.mix(h[i] * np.uint64(0x9E3779B97F4A7C15) + h[i + 1])
        both[2 * i + 1] = np.where(h[i] == h[i + 1], REPEAT, pair)
    tokens = np.diff(at)
    paired = np.ones(len(both), bool)
    paired[2 * at[1:][tokens > 0] - 1] = False  # a text's last token has no successor
    ends = np.concatenate([[0], np.cumsum(2 * tokens - (tokens > 0))])
    return (both[paired] % np.uint64(buckets)).astype(np.int64), ends


def labelled(labels: DataFrame, max_labelled: int) -> DataFrame:
    """doc_id, good, fold: at most ``max_labelled`` labelled documents, spread by a hash."""
    rows = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isNotNull()).groupBy("doc_id").agg((F.min("quality") >= 1).alias("good"))
    n = rows.count()
    if n > max_labelled:
        rows = rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(n)) < max_labelled)
    return rows.withColumn("fold", F.pmod(F.xxhash64(F.lit(FOLDS), "doc_id"), F.lit(FOLDS)).cast("int")).limit(max_labelled)


def _flagged(docs: DataFrame, sample: DataFrame, *columns) -> DataFrame:
    """The columns given, then good and fold, null for rows that have no label in the sample."""
    names = {c: unused(docs, f"labelled_{c}") for c in sample.columns}
    known = F.broadcast(sample.select(*(F.col(c).alias(n) for c, n in names.items())))
    return docs.join(known, F.col("doc_id") == F.col(names["doc_id"]), "left").select(*columns, F.col(names["good"]).alias("good"), F.col(names["fold"]).alias("fold"))


def fit(docs: DataFrame, sample: DataFrame, buckets: int = 8192, prior: float = 2.0) -> np.ndarray:
    """Log ratio of target to raw probability per cell: by all good rows of the sample, then
    by those outside each fold. ``sample``: doc_id, good, fold (bounded)."""

    def count(batches):
        total = np.zeros((1 + FOLDS, buckets), np.int64)
        for batch in batches:
            texts = tv.text_column(batch, "text")
            fold = np.array([f if g else -1 for g, f in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)], np.int64)
            for a, b in tv.spans_by_size([len(t) for t in texts]):
                cells, at = features(texts[a:b], buckets)
                total[0] += np.bincount(cells, minlength=buckets)
                of_cell = np.repeat(fold[a:b], np.diff(at))
                of_good = of_cell >= 0
                total[1:] += np.bincount(of_cell[of_good] * buckets + cells[of_good], minlength=FOLDS * buckets).reshape(FOLDS, buckets)
        k, cell = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int32)), pa.array(cell.astype(np.int32)), pa.array(total[k, cell])], ["k", "cell", "n"])

    found = _flagged(docs.select("doc_id", "text"), sample, "text").mapInArrow(count, "k int, cell int, n long").groupBy("k", "cell").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros((1 + FOLDS, buckets))
    counts[found.column(0).to_numpy(), found.column(1).to_numpy()] = found.column(2).to_numpy()
    raw = (counts[0] + 1) / (counts[0] + 1).sum()
    good = counts[1:].sum(0) - np.concatenate([np.zeros((1, buckets)), counts[1:]])
    target = (good + prior * buckets * raw) / (good.sum(1, keepdims=True) + prior * buckets)
    return np.log(target / raw)


def log_weights(texts: list[str], ratio: np.ndarray) -> np.ndarray:
    out = [np.zeros(0)]
    for a, b in tv.spans_by_size([len(t) for t in texts]):
        cells, at = features(texts[a:b], len(ratio))
        total = np.zeros(len(cells) + 1)
        np.cumsum(ratio[cells], out=total[1:])
        out.append(total[at[1:]] - total[at[:-1]])
    return np.concatenate(out)


def gumbel(row_hash: np.ndarray) -> np.ndarray:
    u = (tv.mix(row_hash.view(np.uint64)) >> np.uint64(11)).astype(np.float64) + 0.5
    return -np.log(-np.log(u / (1 << 53)))


def _sums(batch, ratio: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    weights = log_weights(tv.text_column(batch, "text"), ratio)
    h = batch.column(batch.num_columns - 1).to_numpy()
    return weights, np.rint((weights + gumbel(h)) * SCALE).astype(np.int64)


ROW_HASH = "row_hash_for_gumbel_noise"


def _with_hash(docs: DataFrame) -> DataFrame:
    return docs.select("*", F.xxhash64("doc_id", "text").alias(unused(docs, ROW_HASH)))


def weigh(docs: DataFrame, ratios: np.ndarray, sample: DataFrame) -> DataFrame:
    """doc_id, log_weight, perturbed (whole millionths of log weight plus Gumbel noise), and
    for labelled rows good and held_weight, the log weight without the row's fold."""
    held = docs.sparkSession.sparkContext.broadcast(ratios)

    def run(batches):
        for batch in batches:
            ratios = held.value
            weights, sums = _sums(batch, ratios[0])
            texts, fold = tv.text_column(batch, "text"), np.array([-1 if f is None else f for f in batch.column(3).to_pylist()], np.int64)
            without = np.full(len(texts), np.nan)
            for f in range(FOLDS):
                at = np.flatnonzero(fold == f)
                without[at] = log_weights([texts[i] for i in at], ratios[1 + f])
            columns = [batch.column(0), pa.array(weights), pa.array(sums), batch.column(2), pa.array(without, mask=fold < 0)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "log_weight", "perturbed", "good", "held_weight"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    rows = _with_hash(_flagged(docs.select("doc_id", "text"), sample, "doc_id", "text"))
    return rows.mapInArrow(run, f"doc_id {kind}, log_weight double, perturbed long, good boolean, held_weight double")


def kth_largest(df: DataFrame, column: str, k: int) -> int:
    """The k-th largest value of a long column, by four counts of 65,536 cells at most."""
    digit = lambda shift: F.shiftright(F.col(column), shift)
    prefix, known = None, None
    for shift in (48, 32, 16, 0):
        rows = df if known is None else df.where(digit(shift + 16) == known)
        counts = sorted(((r["d"], r["n"]) for r in rows.groupBy(digit(shift).alias("d")).agg(F.count("*").alias("n")).collect()), reverse=True)
        for d, n in counts:
            prefix = d
            if k <= n:
                break
            k -= n
        known = prefix
    return known


def best_cut(weights: np.ndarray, good: np.ndarray, good_cost: float) -> float:
    """The weight that parts good from bad rows at least cost; the lowest among equals."""
    if good.all() or not good.any():
        return -np.inf
    order = np.argsort(weights, kind="stable")
    w, g = weights[order], good[order]
    lost = np.concatenate([[0], np.cumsum(g)]) * good_cost
    let_in = (~g).sum() - np.concatenate([[0], np.cumsum(~g)])
    i = int(np.argmin(lost + let_in))
    return -np.inf if i == 0 else np.inf if i == len(w) else (w[i - 1] + w[i]) / 2


def resample_cut(weighed: DataFrame, k: int | None, good_cost: float) -> int:
    """The smallest perturbed sum that is kept. ``weighed`` is a written table. An id's label
    counts once, by its least weight, so no more rows come here than the sample has."""
    lowest = -(1 << 63)
    if k is None:
        known = weighed.where(F.col("good").isNotNull()).groupBy("doc_id", "good").agg(F.min("held_weight").alias("w")).toArrow()
        if not known.num_rows:
            return lowest
        cut = best_cut(known.column(2).to_numpy(), known.column(1).to_numpy(zero_copy_only=False), good_cost)
        if cut == -np.inf:
            return lowest
        k = weighed.where(F.col("log_weight") >= float(cut)).count()
    if k <= 0:
        return (1 << 63) - 1
    return lowest if weighed.count() <= k else kth_largest(weighed, "perturbed", k)


def resample(docs: DataFrame, labels: DataFrame, k: int | None = None, max_labelled: int = 20_000, buckets: int = 8192, good_cost: float = 4.0):
    """Fits, weighs and draws. Returns the weighed rows with ``selected``, and the model
    (ratio, cut) for ``keep_selected``. ``max_labelled`` bounds the rows learned from."""
    sample = saved(labelled(labels, max_labelled), "labelled")
    ratios = fit(docs, sample, buckets)
    weighed = saved(weigh(docs, ratios, sample), "weighed")
    cut = resample_cut(weighed, k, good_cost)
    dropped(sample)
    return weighed.select("doc_id", "log_weight", "perturbed", (F.col("perturbed") >= F.lit(cut)).alias("selected")), (ratios[0], cut)


def selection(docs: DataFrame, labels: DataFrame, **how) -> tuple[np.ndarray, int]:
    """The model alone, for ``keep_selected``."""
    weighed, model = resample(docs, labels, **how)
    dropped(weighed)
    return model


def keep_selected(docs: DataFrame, ratio: np.ndarray, cut: int) -> DataFrame:
    """The selected rows with all their columns: the same sums, computed again row by row."""
    held = docs.sparkSession.sparkContext.broadcast(ratio)
    width = len(docs.columns)

    def run(batches):
        for batch in batches:
            _, sums = _sums(batch, held.value)
            yield batch.select(range(width)).filter(pa.array(sums >= cut))

    return _with_hash(docs).mapInArrow(run, docs.schema)
