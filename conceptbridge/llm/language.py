"""Languages of documents as mixtures, fitted and inferred from letter trigrams.

Each language is a distribution over hashed trigrams of its labelled texts.  A document is a
mixture of languages; expectation-maximisation finds the proportions, and of the nested sets
of its strongest languages the one with the best penalised likelihood is kept.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ship, slices

FEATURES = 1 << 15
#: About so many labelled rows are used to fit, picked by a hash of the id: the documented bound.
FIT_ROWS = 20_000
SMOOTHING = 0.05
ROUNDS = 25
#: A language more must raise the log likelihood by so many times log(trigrams).
PENALTY = 3.0
UNKNOWN = "und"


@functools.lru_cache(maxsize=1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def trigram_counts(text: str | None) -> np.ndarray | None:
    """Counts of hashed trigrams around letters, other characters as one blank; None without letters."""
    points = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), "<u4")
    letter = _letters()[points]
    if not letter.any():
        return None
    c = np.where(letter, points, 32).astype(np.uint64)
    keep = letter | np.concatenate(([True], letter[:-1]))
    c = np.concatenate(([32], c[keep], [32])).astype(np.uint64)
    h = (c[:-2] * np.uint64(0x9E3779B97F4A7C15) + c[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F) + c[2:] * np.uint64(0x165667B19E3779F9)) >> np.uint64(40)
    h = (h & np.uint64(FEATURES - 1))[c[1:-1] != 32]
    return np.bincount(h.astype(np.int64), minlength=FEATURES)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % 4 == 2, F.lit(False))


def fit(docs: DataFrame, fit_rows: int = FIT_ROWS) -> tuple[list[str], np.ndarray]:
    """Languages and their trigram probabilities from labelled rows that aren't held out."""
    ship(docs.sparkSession)
    labelled = docs.where(F.col("lang").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", "text", "lang")
    total = labelled.count()
    if total > fit_rows:
        labelled = labelled.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int((1 << 20) * fit_rows / total))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for text, lang in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                got = trigram_counts(text)
                if got is not None:
                    sums[lang] = sums.get(lang, 0) + got
        for lang, got in sums.items():
            at = np.flatnonzero(got)
            yield pa.record_batch([pa.array([lang] * len(at)), pa.array(at.astype(np.int32)), pa.array(got[at])], names=["lang", "feature", "n"])

    rows = labelled.select("text", "lang").mapInArrow(count, "lang string, feature int, n long").groupBy("lang", "feature").agg(F.sum("n").alias("n")).toPandas()
    langs = sorted(rows.lang.unique())
    counts = np.zeros((FEATURES, len(langs)))
    counts[rows.feature.to_numpy(), [langs.index(x) for x in rows.lang]] = rows.n
    counts += SMOOTHING
    return langs, counts / counts.sum(axis=0)


def proportions(n: np.ndarray, p: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, float]:
    """Mixture proportions of trigrams (counts n, probabilities p by language), and the log likelihood."""
    pi = np.full(p.shape[1], 1 / p.shape[1])
    total = n.sum()
    for _ in range(rounds):
        new = pi * (p.T @ (n / (p @ pi))) / total
        done = np.abs(new - pi).max() < 1e-4
        pi = new
        if done:
            break
    return pi, float(n @ np.log(p @ pi))


def language_set(n: np.ndarray, p: np.ndarray, penalty: float = PENALTY) -> tuple[np.ndarray, np.ndarray]:
    """Languages (strongest first) and proportions of the set with the best penalised likelihood.

    Sets are nested by the proportions of the mixture of all languages; that mixture's
    likelihood bounds every set's, so most documents need no other.
    """
    step = penalty * np.log(n.sum() + 1)
    alone = n @ np.log(p)
    best, value = np.array([alone.argmax()]), alone.max()
    share = np.ones(1)
    if p.shape[1] > 1:
        pi, most = proportions(n, p)
        order = np.argsort(-pi, kind="stable")
        for k in range(2, p.shape[1] + 1):
            if most - (k - 1) * step <= value:
                break
            own, found = proportions(n, p[:, order[:k]])
            if found - (k - 1) * step > value:
                value, best, share = found - (k - 1) * step, order[:k], own
    order = np.argsort(-share, kind="stable")
    return best[order], share[order]


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray], penalty: float = PENALTY, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, lang_pred, score, languages for every row of docs, from its whole text alone.

    lang_pred is the language of the largest proportion, score that proportion, languages the
    set as a map.  Texts that are null or have no letter get und and 0; so does every text if
    the model knows no language.  Rows stay as they are, repeated and null ids too; an empty table
    gives no rows; only doc_id and text (and the carried columns) are read.
    """
    ship(docs.sparkSession)
    langs, table = model
    shared = docs.sparkSession.sparkContext.broadcast((langs, table))  # languages x FEATURES numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, p = shared.value
        for batch in slices(batches):
            pred, score, sets = [], [], []
            for text in batch.column(2).to_pylist():
                counts = trigram_counts(text) if names else None
                if counts is None:
                    pred.append(UNKNOWN)
                    score.append(0.0)
                    sets.append([])
                    continue
                at = np.flatnonzero(counts)
                best, share = language_set(counts[at].astype(float), p[at], penalty)
                pred.append(names[best[0]])
                score.append(min(1.0, float(share[0])))
                sets.append([(names[b], float(s)) for b, s in zip(best, share, strict=True)])
            cols = [batch.column(0), batch.column(1), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(sets, pa.map_(pa.string(), pa.float64())), *[batch.column(c) for c in carry]]
            yield pa.record_batch(cols, names=["doc_id", "held_out", "lang_pred", "score", "languages", *carry])

    kinds = dict(docs.dtypes)
    more = "".join(f", `{c}` {kinds[c]}" for c in carry)
    return docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text", *[c for c in carry if c != "text"]).mapInArrow(run, f"doc_id {kinds['doc_id']}, held_out boolean, lang_pred string, score double, languages map<string,double>{more}")


def identify(docs: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    """fit() on the labelled rows of docs, then predict() for all of them."""
    return predict(docs, fit(docs, fit_rows)).drop("languages")
