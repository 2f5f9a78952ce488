"""Toxicity: a chain of linear models, each fed the probabilities of the categories before it."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from arrank.llm import kernels as K
from arrank.llm.common import give_back, texts
from arrank.llm.labelled import labelled_sample
from arrank.llm.linear import fit_logistic, predict

#: The label columns, in the order of the chain; the last is the verdict. The given table has one of toxicity, and the
#: documents' quality, a verdict of its own that a judgement of toxicity can learn from. A table with finer categories
#: (insult, threat, ..) names them here, before the verdict.
CATEGORIES = ("quality", "toxic")


@dataclass
class Chain:
    vocabulary: np.ndarray  # sorted hashes of words and of words' beginnings
    weights: list[np.ndarray]  # one model per category, in order

    def features(self, cue: np.ndarray, row: np.ndarray, rows: int) -> np.ndarray:
        """Presence of each cue of the vocabulary, one row per document."""
        x = np.zeros((rows, len(self.vocabulary)), np.float32)
        if len(cue) and len(self.vocabulary):
            at = np.minimum(np.searchsorted(self.vocabulary, cue), len(self.vocabulary) - 1)
            hit = np.flatnonzero(self.vocabulary[at] == cue)
            x[row[hit], at[hit]] = 1
        return x

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        out = np.empty((len(x), len(self.weights)))
        for j, w in enumerate(self.weights):
            out[:, j] = predict(w, np.hstack([x, out[:, :j]]))
        return out


def telling_words(sets: list[np.ndarray], y: np.ndarray, most: int) -> np.ndarray:
    """Hashes of the words whose presence tells the classes apart best, by log odds times the root of their count."""
    # A class at a time, and no inverse: the driver holds one sorted copy of half the words.
    each = [np.unique(np.concatenate([np.empty(0, np.uint64), *(s for s, own in zip(sets, y) if (own > 0) == toxic)]), return_counts=True) for toxic in (True, False)]
    words = np.union1d(each[0][0], each[1][0])
    bad, good = np.zeros(len(words)), np.zeros(len(words))
    for total, (own, count) in zip((bad, good), each):
        total[np.searchsorted(words, own)] = count
    odds = np.log((bad + 0.5) / (y.sum() + 1)) - np.log((good + 0.5) / ((1 - y).sum() + 1))
    score = np.abs(odds) * np.sqrt(bad + good)
    best = np.lexsort((words, -score))[:most]
    return np.sort(words[best[bad[best] + good[best] > 1]])


def fit_chain(x: np.ndarray, targets: np.ndarray, folds: np.ndarray, l2: float) -> list[np.ndarray]:
    """One model per column of targets, fitted on the rows in which it is known (not NaN). Where a model learns from earlier probabilities, these come from models that did not see the row."""
    weights, earlier = [], np.empty((len(x), 0), np.float32)
    for j in range(targets.shape[1]):
        own, y = np.hstack([x, earlier]).astype(np.float32, copy=False), targets[:, j]
        known = ~np.isnan(y)
        weights.append(fit_logistic(own[known], y[known], l2))
        if j + 1 < targets.shape[1]:
            held_out = np.zeros(len(x), np.float32)
            for f in np.unique(folds):
                seen = known & (folds != f)
                held_out[folds == f] = predict(fit_logistic(own[seen], y[seen], l2), own[folds == f])
            earlier = np.hstack([earlier, held_out[:, None]])
    return weights


#: Bytes of a word's beginning that are a cue of their own: inflected and compounded words share it. Documents of the sample whose features are set at once.
BEGINNING, SLICE = 6, 512


def cues(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash and document row of each word and each word's beginning."""
    start, end, first = K.spans(buf, offs)
    row = K.owner(first)
    return np.concatenate([K.token_hashes(buf, start, end), K.prefix_hashes(buf, start, end, BEGINNING)]), np.concatenate([row, row])


def _token_sets(batches):
    for rows, buf, offs in K.text_chunks(batches):
        cue, row = cues(buf, offs)
        order = np.argsort(row, kind="stable")
        cue, cuts = cue[order], np.searchsorted(row[order], np.arange(len(offs)))
        sets = [np.unique(cue[a:b]).tobytes() for a, b in zip(cuts[:-1], cuts[1:])]
        yield pa.RecordBatch.from_arrays([rows.column(0), *rows.columns[2:], pa.array(sets, pa.binary())], names=["doc_id", *rows.schema.names[2:], "words"])


def train_chain(docs: DataFrame, labels: DataFrame, max_per_class: int = 4000, n_words: int = 1024, folds: int = 4, l2: float = 1e-4, categories: tuple[str, ...] = CATEGORIES) -> Chain:
    """Fitted on at most ``max_per_class`` labelled documents of each verdict, with the ``n_words`` cues (words and beginnings of BEGINNING bytes) that tell the verdict best."""
    before = categories[:-1]
    sample = labelled_sample(docs, labels, categories[-1], max_per_class, True, before).select("doc_id", "text", "label", *(f"more_{i}" for i in range(len(before))))
    got = sample.mapInArrow(_token_sets, "doc_id bigint, label int, " + "".join(f"more_{i} int, " for i in range(len(before))) + "words binary").toArrow().sort_by("doc_id")
    numbers = lambda c: np.array(got[c].to_pylist(), dtype=np.float64).reshape(-1)
    y = numbers("label")
    targets = np.column_stack([*(numbers(f"more_{i}") for i in range(len(before))), y])
    ids = got["doc_id"].to_numpy().astype(np.uint64)
    sets = [np.frombuffer(w, np.uint64) for w in got["words"].to_pylist()]
    del got
    chain = Chain(telling_words(sets, y, n_words), [])
    # A slice of the sample at a time: places and hits of all its words would be more than the words.
    x = np.zeros((len(sets), len(chain.vocabulary)), np.float32)
    for i in range(0, len(sets), SLICE):
        own = sets[i : i + SLICE]
        x[i : i + SLICE] = chain.features(np.concatenate(own), np.repeat(np.arange(len(own)), [len(s) for s in own]), len(own))
    del sets
    chain.weights = fit_chain(x, targets, (K.mix(ids) % np.uint64(folds)).astype(int), l2)
    return chain


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, chain: Chain | None = None, categories: tuple[str, ...] = CATEGORIES, **fit) -> DataFrame:
    """doc_id, the probability of each category (p_quality, p_toxic) and the verdict toxic, for every document.

    The chain is fitted on a bounded sample of the labelled documents (see train_chain) unless given: linear models of
    the presence of the cues that tell the verdict best, each with the probabilities of the categories before it.
    Whole texts are read, however long. A null or empty text has no words and gets the intercepts' probabilities,
    never a verdict; rows without doc_id are left out; repeated rows come out as often as they came in
    with the same figures; other columns are ignored; no rows, no verdicts. A probability at the threshold is a verdict.
    A null label is unknown to its own model alone. With no labels, or of one class, nothing is toxic unless all labels are.
    """
    spark = docs.sparkSession
    if not chain:
        chain = train_chain(docs, labels, categories=categories, **fit)
        # What comes after has the driver's memory to itself.
        give_back()
    shared = spark.sparkContext.broadcast(chain)

    def judge(batches):
        model = shared.value
        for rows, buf, offs in K.text_chunks(batches):
            cue, row = cues(buf, offs)
            p = model.probabilities(model.features(cue, row, len(offs) - 1))
            verdict = (p[:, -1] >= threshold) & (np.bincount(row, minlength=len(offs) - 1) > 0)
            yield pa.RecordBatch.from_arrays([rows.column(0), *(pa.array(p[:, j]) for j in range(p.shape[1])), pa.array(verdict)], names=["doc_id", *(f"p_{c}" for c in categories), "toxic"])

    return texts(docs).mapInArrow(judge, "doc_id bigint, " + "".join(f"p_{c} double, " for c in categories) + "toxic boolean")
