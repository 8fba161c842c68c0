"""Toxicity by cumulative-link ordinal regression.

Severity grades are ordered: P(grade <= k) = sigmoid(threshold_k - w.x), with one weight
vector w for all thresholds. Features are sparse: words (ASCII lower case) and their first
four to six bytes, with value log(1 + count). The labels say only toxic or not, so a toxic
training row's grade (1 to 3) comes from the share of its words that are markers, features
that the toxic rows hold far more often; see ``CUTS``.

The model is fitted on the driver, on at most ``SAMPLE`` labelled rows and ``FEATURES``
features, both of them parameters; scoring reads every whole text. A document is
rejected (toxic) when P(grade >= 1) is at least one half.

Null and empty texts have no features and get the model's base severity, which is never
a rejection. If there are no labelled rows of both kinds, nothing is toxic and severity is 0.
Ties in the sample's order fall to the smaller doc_id; repeated rows are scored as they are.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from uniqwin.llm import rolling
from uniqwin.llm.common import doc_texts, lean, table

SAMPLE = 8000
FEATURES = 2048
GRADES = 3
#: Shares of marker words from which a toxic row has grade 2 and 3.
CUTS = (0.012, 0.024)
PREFIXES = (4, 5, 6)


def features(buf: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row and 64-bit id of every feature occurrence, and the words of each row."""
    buf = rolling.LOWER[buf]
    starts, stops, rows = rolling.words(buf, offsets, rolling.NON_WORD)
    ids, owner = [rolling.names(buf, starts, stops)], [rows]
    for k in PREFIXES:
        long = stops - starts > k
        ids.append(rolling.short_ranges(buf, starts[long], starts[long] + k) ^ rolling.U64(k))
        owner.append(rows[long])
    return np.concatenate(owner), np.concatenate(ids), np.bincount(rows, minlength=len(offsets) - 1)


def counted(owner: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct (row, id) with their counts."""
    order = np.lexsort((ids, owner))
    owner, ids = owner[order], ids[order]
    new = np.ones(len(ids), dtype=bool)
    new[1:] = (owner[1:] != owner[:-1]) | (ids[1:] != ids[:-1])
    at = np.flatnonzero(new)
    return owner[at], ids[at], np.diff(np.append(at, len(ids)))


@dataclass
class Ordinal:
    """A fitted model: sorted feature ids, their weights, and increasing thresholds."""

    ids: np.ndarray
    weights: np.ndarray
    thresholds: np.ndarray

    def find(self, ids: np.ndarray) -> np.ndarray:
        """Place of each id among the model's features, or -1; a bitmap of 2**20 places turns most away."""
        low = np.zeros(1 << 20, dtype=bool)
        low[(self.ids & rolling.U64((1 << 20) - 1)).astype(np.int64)] = True
        out = np.full(len(ids), -1, dtype=np.int64)
        if len(self.ids):
            may = np.flatnonzero(low[(ids & rolling.U64((1 << 20) - 1)).astype(np.int64)])
            at = np.minimum(np.searchsorted(self.ids, ids[may]), len(self.ids) - 1)
            hit = self.ids[at] == ids[may]
            out[may[hit]] = at[hit]
        return out

    def score(self, buf: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        n = len(offsets) - 1
        owner, ids, _ = features(buf, offsets)
        at = self.find(ids)
        owner, at = owner[at >= 0], at[at >= 0]
        row, place, count = counted(owner, at.astype(rolling.U64))
        return np.bincount(row, weights=self.weights[place.astype(np.int64)] * np.log1p(count), minlength=n) if len(row) else np.zeros(n)

    def at_least(self, score: np.ndarray) -> np.ndarray:
        """P(grade >= k) for k = 1, 2, ...: one column each."""
        return 1 / (1 + np.exp(np.clip(self.thresholds[None, :] - score[:, None], -60, 60)))


def fit(rows: np.ndarray, places: np.ndarray, values: np.ndarray, grades: np.ndarray, n_features: int, steps: int = 300, ridge: float = 1e-4) -> tuple[np.ndarray, np.ndarray]:
    """Weights and thresholds that maximise the penalised likelihood, by Adam on the whole sample.

    The thresholds are the first plus positive gaps, which keeps them in order.
    """
    n, k = len(grades), int(max(GRADES, grades.max(initial=1)))
    w, raw = np.zeros(n_features), np.concatenate([[1.0], np.zeros(k - 1)])
    state = [np.zeros_like(w), np.zeros_like(w), np.zeros_like(raw), np.zeros_like(raw)]
    at = np.arange(n)
    for t in range(1, steps + 1):
        score = np.bincount(rows, weights=values * w[places], minlength=n)
        gaps = np.exp(raw[1:])
        theta = raw[0] + np.concatenate([[0], np.cumsum(gaps)])
        below = 1 / (1 + np.exp(np.clip(score[:, None] - theta[None, :], -40, 40)))  # P(grade <= j)
        cdf = np.hstack([np.zeros((n, 1)), below, np.ones((n, 1))])
        p = np.maximum(cdf[at, grades + 1] - cdf[at, grades], 1e-9)
        slope = np.hstack([np.zeros((n, 1)), below * (1 - below), np.zeros((n, 1))])
        up, down = slope[at, grades + 1] / p, slope[at, grades] / p
        g_score = (up - down) / n  # of the negative log likelihood
        g_w = np.bincount(places, weights=values * g_score[rows], minlength=n_features) + ridge * w
        g_theta = np.zeros(k + 2)
        np.add.at(g_theta, grades + 1, -up / n)
        np.add.at(g_theta, grades, down / n)
        g_theta = g_theta[1:-1]
        tails = np.cumsum(g_theta[::-1])[::-1]
        g_raw = np.concatenate([[tails[0]], tails[1:] * gaps])
        for x, g, m, v in ((w, g_w, *state[:2]), (raw, g_raw, *state[2:])):
            m += 0.1 * (g - m)
            v += 0.01 * (g * g - v)
            x -= 0.05 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.99**t)) + 1e-9)
    return w, raw[0] + np.concatenate([[0], np.cumsum(np.exp(raw[1:]))])


def _labelled(docs: DataFrame, labels: DataFrame, sample: int) -> DataFrame:
    known = labels.filter("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    return doc_texts(docs).join(F.broadcast(chosen), "doc_id")  # at most ``sample`` rows


def train(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, n_features: int = FEATURES) -> Ordinal:
    """Fit on the ``sample`` labelled documents whose hashed doc_id is smallest."""
    nothing = Ordinal(np.zeros(0, dtype=rolling.U64), np.zeros(0), np.full(GRADES, 60.0))

    def presence(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column(2).to_numpy()
            for at, buf, offsets in rolling.slices(batch.column(1)):
                row, ids, _ = counted(*features(buf, offsets)[:2])
                kind = (toxic[at + row] > 0).astype(np.int64)
                id_, place = np.unique(ids, return_inverse=True)
                bad = np.bincount(place, weights=kind, minlength=len(id_)).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(rolling.signed(id_)), pa.array(np.bincount(place, minlength=len(id_))), pa.array(bad)], ["id", "n", "bad"])

    rows = _labelled(docs, labels, sample)
    sizes = {bool(r["toxic"]): r["n"] for r in labels.sparkSession.createDataFrame([], "toxic int, n long").union(rows.groupBy((F.col("toxic") > 0).cast("int").alias("toxic")).agg(F.count(F.lit(1)).alias("n"))).collect()}
    n_bad, n_good = sizes.get(True, 0), sizes.get(False, 0)
    if not n_bad or not n_good:
        return nothing
    stats = rows.mapInArrow(lean(presence), "id long, n long, bad long").groupBy("id").agg(F.sum("n").alias("n"), F.sum("bad").alias("bad")).filter("n >= 4")
    share = F.lit(n_bad / (n_bad + n_good))
    chi = F.pow(F.col("bad") - F.col("n") * share, 2) / (F.col("n") * share * (1 - share))
    lift = F.log(((F.col("bad") + 0.5) / (n_bad + 1)) / ((F.col("n") - F.col("bad") + 0.5) / (n_good + 1)))
    best = stats.select("id", chi.alias("chi"), lift.alias("lift")).orderBy(F.desc("chi"), "id").limit(n_features).collect()
    if not best:
        return nothing
    model = Ordinal(np.array([r["id"] for r in best], dtype=np.int64).view(rolling.U64), np.array([r["lift"] for r in best]), np.zeros(GRADES))
    order = np.argsort(model.ids)
    model = Ordinal(model.ids[order], model.weights[order], model.thresholds)
    lifts = model.weights

    def chosen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column(2).to_numpy()
            for at, buf, offsets in rolling.slices(batch.column(1)):
                owner, ids, n_words = features(buf, offsets)
                place = model.find(ids)
                owner, place = owner[place >= 0], place[place >= 0]
                marks = np.bincount(owner, weights=lifts[place] > 3, minlength=len(n_words)) / np.maximum(n_words, 1) / (1 + len(PREFIXES))
                grade = np.where(toxic[at : at + len(n_words)] > 0, 1 + np.searchsorted(CUTS, marks, side="right"), 0)
                row, place, count = counted(owner, place.astype(rolling.U64))
                cut = rolling.ends(row, len(n_words))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(grade), pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(place.astype(np.int32))), pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(count.astype(np.int32)))],
                    ["grade", "places", "counts"],
                )

    sampled = rows.mapInArrow(lean(chosen), "grade long, places array<int>, counts array<int>").collect()  # at most ``sample`` rows
    lengths = np.array([len(r["places"]) for r in sampled])
    owner = np.repeat(np.arange(len(sampled)), lengths)
    places = np.fromiter((p for r in sampled for p in r["places"]), dtype=np.int64, count=int(lengths.sum()))
    values = np.log1p(np.fromiter((c for r in sampled for c in r["counts"]), dtype=np.float64, count=int(lengths.sum())))
    weights, thresholds = fit(owner, places, values, np.array([r["grade"] for r in sampled], dtype=np.int64), len(model.ids))
    return Ordinal(model.ids, weights, thresholds)


def grade(docs: DataFrame, model: Ordinal) -> DataFrame:
    """Per row: doc_id, expected_severity, severity (the likeliest grade), p_toxic, toxic."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, buf, offsets in rolling.slices(batch.column(1)):
                above = model.at_least(model.score(buf, offsets))
                cells = np.hstack([np.ones((len(above), 1)), above]) - np.hstack([above, np.zeros((len(above), 1))])
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(at, len(above)), pa.array(above.sum(axis=1)), pa.array(cells.argmax(axis=1).astype(np.int64)), pa.array(above[:, 0]), pa.array(above[:, 0] >= 0.5)],
                    ["doc_id", "expected_severity", "severity", "p_toxic", "toxic"],
                )

    return doc_texts(docs).mapInArrow(lean(run), "doc_id long, expected_severity double, severity long, p_toxic double, toxic boolean")


def drop_toxic(docs: DataFrame, model: Ordinal) -> DataFrame:
    """The rows of ``docs``, all columns, that the model doesn't reject; no shuffle."""
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = [model.at_least(model.score(buf, offsets))[:, 0] >= 0.5 for _, buf, offsets in rolling.slices(batch.column(place))]
            yield batch.filter(pa.array(~np.concatenate(toxic))) if toxic else batch

    return docs.mapInArrow(lean(run), docs.schema)


def op5_ordinal_toxicity(spark, sf_dir):
    """Severity of every document, and whether it is rejected."""
    docs = table(spark, sf_dir, "documents")
    return grade(docs, train(docs, table(spark, sf_dir, "labels"))).withColumn("kept", ~F.col("toxic"))
