"""Language identification: multinomial naive Bayes over hashed character n-grams.

Every 1-, 2- and 3-gram of the lower-case text (all that is not a letter reads as one
blank) falls into one of ``buckets`` cells. Fitting counts the cells per language over a
bounded sample of labelled rows, spread evenly over the corpus by a hash of ``doc_id``;
the log-probability matrix (languages x cells, a few hundred kB) is broadcast, and whole
texts are scored batch by batch in NumPy as one sparse product.

``keep_identified`` also asks whether a text is in any learned language at all: the
likelihood of its grams is held against that of letters drawn one by one, with the
frequencies that they have in all languages together. Grams of a learned language speak
for it, random letters, other languages and other scripts against.

Defined results: null text, empty text and text without a letter are ``und`` with score 0;
no labelled row at all makes every row ``und``; more than 1,000 languages are an error; null ``doc_id`` is never held out and never
learned from; repeated rows are predicted each; further columns of the input are not read;
ties go to the first language in name order. Texts are read whole, in bounded batches.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textvec as tv

UNDETERMINED = "und"
MAX_LANGUAGES = 1000
DOUBT = 3.0


@dataclass
class Model:
    languages: list[str]
    log_prob: np.ndarray  # languages x cells, float32
    log_prior: np.ndarray


def grams(texts: list[str], buckets: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """Cells of all 1-, 2- and 3-grams, per order aligned with the characters (a gram that
    would cross into the next text has the spare cell ``buckets``); offsets; letters per text."""
    codes, offsets = tv.encode([t.lower() for t in texts])
    letter = tv.char_class()[codes] == tv.LETTER
    x = np.where(letter, codes, np.uint32(32)).astype(np.uint32)
    n, bits = len(x), np.uint32(32 - (buckets.bit_length() - 1))
    cells = []
    rolled = np.zeros(n, np.uint32)
    for order in (1, 2, 3):
        if n >= order:
            rolled[: n - order + 1] = rolled[: n - order + 1] * np.uint32(0x01000193) + x[order - 1 :]
        cell = (((rolled ^ (rolled >> np.uint32(15))) * np.uint32(0x9E3779B1)) >> bits).astype(np.int32)
        for back in range(1, order):
            at = offsets[1:] - back
            cell[at[at >= offsets[:-1]]] = buckets
        cells.append(cell)
    total = np.zeros(n + 1, np.int64)
    np.cumsum(letter, out=total[1:])
    return cells, offsets, total[offsets[1:]] - total[offsets[:-1]]


def held_out_column(doc_id="doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 4 == 2, F.lit(False))


def training_rows(docs: DataFrame, per_language: int) -> DataFrame:
    """Labelled rows outside the held-out fold, about ``per_language`` of each language."""
    rows = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out_column())
    sizes = rows.groupBy("lang").count().limit(MAX_LANGUAGES + 1).collect()
    if len(sizes) > MAX_LANGUAGES:
        raise ValueError(f"more than {MAX_LANGUAGES} languages")
    if not sizes:
        return rows.limit(0)
    rate = F.create_map(*[F.lit(v) for r in sizes for v in (r["lang"], min(1 << 20, -(-per_language * (1 << 20) // r["count"])))])
    return rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < rate[F.col("lang")])


def fit(docs: DataFrame, per_language: int = 3000, buckets: int = 1 << 15, smoothing: float = 0.5) -> Model:
    """``per_language`` bounds the sample that is learned from (its expected size)."""

    def count(batches):
        total: dict[str, np.ndarray] = {}
        docs_of: dict[str, int] = {}
        for batch in batches:
            texts, langs = tv.text_column(batch, "text"), batch.column(1).to_pylist()
            order = sorted(range(len(texts)), key=lambda i: langs[i])
            texts, langs = [texts[i] for i in order], [langs[i] for i in order]
            for a, b in tv.spans_by_size([len(t) for t in texts]):
                cells, offsets, letters = grams(texts[a:b], buckets)
                for lang in dict.fromkeys(langs[a:b]):
                    own = [i for i in range(b - a) if langs[a + i] == lang]
                    lo, hi = offsets[own[0]], offsets[own[-1] + 1]
                    counts = sum(np.bincount(c[lo:hi], minlength=buckets + 1) for c in cells)
                    total[lang] = total.get(lang, 0) + counts
                    docs_of[lang] = docs_of.get(lang, 0) + int((letters[own] > 0).sum())
        for lang, counts in total.items():
            counts[buckets] = docs_of[lang]  # the spare cell carries the number of texts
            at = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at)), pa.array(at.astype(np.int32)), pa.array(counts[at].astype(np.int64))], ["lang", "cell", "n"])

    found = training_rows(docs, per_language).select("text", "lang").mapInArrow(count, "lang string, cell int, n long").groupBy("lang", "cell").agg(F.sum("n").alias("n")).toArrow()
    lang, cell, n = (found.column(i) for i in range(3))
    names = sorted(set(lang.to_pylist()))
    counts = np.zeros((len(names), buckets + 1))
    if names:
        index = {x: i for i, x in enumerate(names)}
        counts[[index[x] for x in lang.to_pylist()], cell.to_numpy()] = n.to_numpy()
    texts, counts = counts[:, buckets], counts[:, :buckets] + smoothing
    log_prob = np.log(counts / counts.sum(1, keepdims=True)).astype(np.float32)
    return Model(names, log_prob, np.log((texts + 1) / (texts.sum() + len(names))))


def pooled_log_prob(model: Model) -> np.ndarray:
    """Log probability of every cell in all languages together."""
    weight = np.exp(model.log_prior)
    return np.log((np.exp(model.log_prob.astype(np.float64)) * weight[:, None]).sum(0) / weight.sum())


def by_chance(cells: list[np.ndarray], pooled: np.ndarray) -> list[np.ndarray]:
    """Log probability of every gram if letters were drawn one by one, or cells evenly where
    that is likelier (letters of no learned language); 0 for grams that cross texts."""
    share = np.log(len(cells))  # every order has about an equal share of the grams
    letter = pooled[np.minimum(cells[0], len(pooled) - 1)] + share
    drawn, out = np.zeros(len(letter)), []
    for order, c in enumerate(cells, 1):
        drawn[: max(0, len(letter) - order + 1)] += letter[order - 1 :]
        out.append(np.where(c < len(pooled), np.maximum(drawn - share, -np.log(len(pooled))), 0))
    return out


def score(texts: list[str], model: Model, pooled: np.ndarray | None = None) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Language, posterior, and evidence of each text: the most nats by which a learned
    language explains its grams better than chance does, where a single gram, being unseen
    perhaps, speaks against it by ``DOUBT`` at most (0 where ``pooled`` is not given)."""
    if not model.languages or not texts:
        return [UNDETERMINED] * len(texts), np.zeros(len(texts)), np.zeros(len(texts))
    buckets = model.log_prob.shape[1]
    cells, offsets, letters = grams(texts, buckets)
    logs = np.tile(model.log_prior, (len(texts), 1))
    chance = None if pooled is None else by_chance(cells, pooled)
    evidence = np.full(len(texts), 0.0 if pooled is None else -np.inf)
    for k in range(len(model.languages)):
        row = np.append(model.log_prob[k], np.float32(0))
        total = np.zeros(offsets[-1] + 1)
        for c in cells:
            total[1:] += row[c]
        np.cumsum(total, out=total)
        logs[:, k] += total[offsets[1:]] - total[offsets[:-1]]
        if chance is not None:
            total[:] = 0
            for c, x in zip(cells, chance, strict=True):
                total[1:] += np.maximum(row[c] - x, -DOUBT)
            np.cumsum(total, out=total)
            evidence = np.maximum(evidence, total[offsets[1:]] - total[offsets[:-1]])
    best = logs.argmax(1)
    posterior = 1 / np.exp(logs - logs.max(1, keepdims=True)).sum(1)
    none = letters == 0
    return [UNDETERMINED if x else model.languages[i] for i, x in zip(best.tolist(), none.tolist(), strict=True)], np.where(none, 0.0, posterior), evidence


def _scored(texts: list[str], model: Model, pooled: np.ndarray | None = None) -> tuple[list[str], np.ndarray, np.ndarray]:
    names, scores, evidence = [], [np.zeros(0)], [np.zeros(0)]
    for a, b in tv.spans_by_size([len(t) for t in texts]):
        x, y, z = score(texts[a:b], model, pooled)
        names += x
        scores.append(y)
        evidence.append(z)
    return names, np.concatenate(scores), np.concatenate(evidence)


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, lang_pred, score."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            names, scores, _ = _scored(tv.text_column(batch, "text"), held.value)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", held_out_column().alias("held_out"), "text").mapInArrow(run, f"doc_id {kind}, held_out boolean, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: Model, least: float = 0.3, against: float = 2.0, in_all: float = 100.0) -> DataFrame:
    """Rows whose language is found with a posterior of ``least`` or more, but for those whose
    evidence speaks against every learned language by ``against`` nats per character and by
    ``in_all`` together, so that no short text goes on thin evidence; all columns. Prose in a
    learned language has about +2.6 a character; foreign passages, secrets and license lines
    inside prose lower that, random letters have -2.8 to -4."""
    held = docs.sparkSession.sparkContext.broadcast((model, pooled_log_prob(model) if model.languages else None))

    def run(batches):
        for batch in batches:
            texts = tv.text_column(batch, "text")
            names, scores, evidence = _scored(texts, *held.value)
            enough = evidence > -np.maximum(in_all, against * np.array([len(t) for t in texts]))
            yield batch.filter(pa.array((np.array(names, object) != UNDETERMINED) & (scores >= least) & enough, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
