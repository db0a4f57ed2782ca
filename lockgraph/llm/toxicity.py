"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic texts are the positives; the unlabelled sample is drawn from
all texts, and some of it is toxic.  With the class prior p, the risk of a scorer g is

    p * E_pos[loss(g)] + max(0, E_unl[loss(-g)] - p * E_pos[loss(-g)])

whose second part is the risk on the negatives, estimated without one.  Where
a batch makes that part negative it is held at zero, which stops the scorer from
telling the positives of its sample apart by heart.  The scorer is linear over
hashed words and word beginnings, in numpy.

The prior is the share of toxic rows among the labelled ones.  Fitting reads a
bounded sample (``MOST_POSITIVE``, ``MOST_UNLABELLED`` rows in the order of a
hash of the id, so reruns agree); scoring reads every row in full.

Defined cases: null and empty texts get the score of no words; without a
positive row all scores are 0; repeated rows are scored alike; labels without a
document and null labels are passed over; an empty table gives no rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.llm.common import text_or_empty

MOST_POSITIVE, MOST_UNLABELLED = 4_000, 16_000
FEATURES, EPOCHS, BATCH, RATE, DECAY, SEED = 1 << 20, 100, 4096, 0.3, 1e-4, 42
PREFIXES = (4, 5, 6)  # lengths of the beginnings, for words that share a stem
LEAST_LIFT = 6.0  # standard errors between a word's shares of the two samples, for it to get a weight
CHUNK_ROWS = 256
WORD = re.compile(r"[^\W\d_]+")


def features(text: str) -> np.ndarray:
    """Distinct hashed words and word beginnings (one counts once however long the text)."""
    import xxhash

    h, words = xxhash.xxh32_intdigest, set(WORD.findall(text.lower()))
    found = words | {f"{w[:n]}-" for n in PREFIXES for w in words if len(w) > n}
    return np.unique(np.fromiter((h(w) % FEATURES for w in found), dtype=np.int64, count=len(found)))


@dataclass
class Scorer:
    weights: np.ndarray
    bias: float

    def margins(self, rows: list[np.ndarray]) -> np.ndarray:
        """Sum of the weights of each row's words."""
        if not rows:
            return np.zeros(0)
        flat = np.concatenate(rows) if rows else np.zeros(0, dtype=np.int64)
        owner = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
        return np.bincount(owner, weights=self.weights[flat], minlength=len(rows)) + self.bias


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(x / 2))


def fit(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float) -> Scorer:
    """Minimise the non-negative risk with the logistic loss by Adagrad over mini-batches."""
    scorer = Scorer(np.zeros(FEATURES), float(np.log(max(prior, 1e-4) / (1 - min(prior, 0.9999)))))
    if not positive or not unlabelled:
        scorer.bias = -1e3
        return scorer
    # Only words that stand out between the two samples get a weight; others would be learnt by heart.
    in_pos, in_unl = (np.bincount(np.concatenate(rows), minlength=FEATURES) for rows in (positive, unlabelled))
    share = (in_pos + in_unl) / (len(positive) + len(unlabelled))
    spread = np.sqrt(share * (1 - share) * (1 / len(positive) + 1 / len(unlabelled))) + 1e-12
    lift = np.abs(in_pos / len(positive) - in_unl / len(unlabelled)) / spread
    usable = np.flatnonzero((lift >= LEAST_LIFT) & (in_pos >= 2))
    number = np.full(FEATURES, -1)
    number[usable] = np.arange(len(usable))
    positive, unlabelled = ([m[m >= 0] for m in (number[r] for r in rows)] for rows in (positive, unlabelled))
    scorer.weights = np.zeros(len(usable))
    rng, seen, bias_seen = np.random.default_rng(SEED), np.full(len(usable), 1e-3), 1e-3
    steps = max(1, -(-len(unlabelled) // BATCH))
    per = max(1, min(len(positive), BATCH // 2))
    for _ in range(EPOCHS):
        order = rng.permutation(len(unlabelled))
        for s in range(steps):
            unl = [unlabelled[i] for i in order[s::steps]]
            pos = [positive[i] for i in rng.choice(len(positive), per, replace=False)]
            gp, gu = scorer.margins(pos), scorer.margins(unl)
            # loss(g) = log(1 + exp(-g)); of negatives: log(1 + exp(g))
            negative_part = np.logaddexp(0, gu).mean() - prior * np.logaddexp(0, gp).mean()
            if negative_part >= 0:
                dp = prior * (-_sigmoid(-gp) - _sigmoid(gp)) / len(pos)
                du = _sigmoid(gu) / len(unl)
            else:  # that part is held at zero: what is left is the risk on the positives
                dp = prior * -_sigmoid(-gp) / len(pos)
                du = np.zeros(len(unl))
            flat = np.concatenate([*pos, *unl])
            each = np.repeat(np.concatenate([dp, du]), [len(r) for r in [*pos, *unl]])
            grad = np.bincount(flat, weights=each, minlength=len(usable)) + DECAY * scorer.weights
            seen += grad**2
            scorer.weights -= RATE * grad / np.sqrt(seen)
            total = dp.sum() + du.sum()
            bias_seen += total**2
            scorer.bias -= RATE * total / np.sqrt(bias_seen)
    learnt, scorer.weights = scorer.weights, np.zeros(FEATURES)
    scorer.weights[usable] = learnt
    return scorer


def held_out(doc_id: str = "doc_id") -> Column:
    return F.coalesce(F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(5)) == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame) -> Scorer:
    """Fit on rows that are not held out."""
    toxic = (
        labels.filter("toxic IS NOT NULL AND doc_id IS NOT NULL")
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
        .filter(~held_out())
    )
    texts = docs.filter("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).filter(~held_out())
    sums = toxic.agg(F.count(F.lit(1)).alias("n"), F.sum("toxic").alias("t")).first()
    if not sums["n"] or not sums["t"]:
        return fit([], [], 0.0)
    prior = sums["t"] / sums["n"]
    chance = F.xxhash64(F.lit(SEED), "doc_id")
    # Choose ids first: only the chosen texts move.
    chosen_pos = toxic.filter("toxic = 1").orderBy(chance, "doc_id").limit(MOST_POSITIVE).select("doc_id", F.lit(1).alias("y"))
    # The unlabelled sample is of all rows, as the prior is: confirmed ones may be among them.
    chosen_unl = texts.select("doc_id").orderBy(chance, "doc_id").limit(MOST_UNLABELLED).select("doc_id", F.lit(0).alias("y"))
    chosen = F.broadcast(chosen_pos.union(chosen_unl))  # at most MOST_POSITIVE + MOST_UNLABELLED ids

    def hashed(batches):
        for batch in batches:
            rows = [features(t.as_py()).astype("<i4").tobytes() for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(rows, pa.binary())], ["doc_id", "y", "f"])

    sample = texts.join(chosen, "doc_id").select("doc_id", "y", "text").mapInArrow(hashed, "doc_id long, y int, f binary")
    # Four bytes for each distinct word of a bounded number of texts, fetched partition by partition.
    rows = sorted((r["doc_id"], r["y"], bytes(r["f"])) for r in sample.toLocalIterator())
    pos, unl = ([np.frombuffer(f, dtype="<i4") for _, y, f in rows if y == want] for want in (1, 0))
    return fit(pos, unl, prior)


def score(docs: DataFrame, scorer: Scorer) -> DataFrame:
    """``docs`` with score and predicted added; reads whole texts, moves no row."""
    spark = docs.sparkSession
    # float32: one fixed-size table of FEATURES weights (4 MB)
    model = spark.sparkContext.broadcast((scorer.weights.astype(np.float32), scorer.bias))

    @F.arrow_udf("double")
    def run(texts: pa.Array) -> pa.Array:
        weights, bias = model.value
        own, scores = Scorer(weights, bias), []
        for at in range(0, len(texts), CHUNK_ROWS):  # so few texts are Python objects at a time
            rows = [features(t) for t in texts.slice(at, CHUNK_ROWS).to_pylist()]
            scores.append(_sigmoid(np.clip(own.margins(rows), -500, 500)))
        return pa.array(np.concatenate(scores) if scores else np.zeros(0))

    return docs.withColumn("score", run(text_or_empty())).withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def toxicity_scores(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document."""
    scored = score(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), train(docs, labels))
    return scored.select("doc_id", held_out().alias("held_out"), "score", "predicted")


def drop_toxic(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """``docs`` without the rows that are predicted toxic; columns as given."""
    columns = docs.columns
    kept = docs.select(F.struct(*columns).alias("row"), F.col("text"))
    return score(kept, train(docs, labels)).filter("predicted = 0").select("row.*")
