"""Toxicity by classifier chains: linear models that predict categories one after the other.

Each link of the chain sees the words of a text (and the beginnings of its words) and the probabilities of the categories
before it. In training those probabilities come from models that have not seen the row (out-of-fold), so a link learns how far
its predecessors can be trusted. The last link is the decision.

The features of the sampled texts are made where the texts are: their support is counted by a shuffle, and the task that fits
the links receives numbers only, a bounded row for each sampled text, however long the texts are.
"""

from __future__ import annotations

import pickle
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.llm._common import discard, lay_out, mix64, picked, slices, stored, thinned, word_hashes

CATEGORIES = ("low_quality", "toxic_english", "toxic_other", "toxic")
SAMPLE = 4000  # labelled texts that the chain learns from, at most
FOLDS = 4
LIMIT_EACH = 1  # texts learned from of an id that rows repeat
PICKED = 60  # features that a chain keeps for each category
SUPPORT = 5  # texts that must hold a feature
STEMS = (4, 5, 6)  # bytes of a word's beginning that count as features of their own
RATE = 200.0
RIDGE = 2.0


@dataclass
class Chain:
    """features: sorted hashes; links: for each category weights over features and earlier probabilities, then the bias."""

    features: np.ndarray
    links: list[np.ndarray]
    threshold: float


def text_features(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes of all words and word beginnings, the text each belongs to, and the words of each text."""
    buffer, starts = lay_out(texts)
    words, first, last, counts = word_hashes(buffer, starts)
    owner = np.repeat(np.arange(len(texts)), counts)
    found, owners = [words], [owner]
    for size in STEMS:
        long = (last - first) >= size
        begin, stem = first[long], np.full(int(long.sum()), size, np.uint64)
        for k in range(size):
            stem = stem * np.uint64(0x100000001B3) + buffer[begin + k].astype(np.uint64) + np.uint64(1)
        found.append(mix64(stem ^ np.uint64(0x5DEECE66D)))
        owners.append(owner[long])
    return np.concatenate(found), np.concatenate(owners), counts


def design(texts: list[str | None], features: np.ndarray) -> np.ndarray:
    """Logarithms of one plus occurrences, then of one plus occurrences in RATE words, for each kept feature."""
    hashes, owner, words = text_features(texts)
    if not len(features):
        return np.zeros((len(texts), 0))
    at = np.minimum(np.searchsorted(features, hashes), len(features) - 1)
    hit = features[at] == hashes
    flat = np.bincount(owner[hit] * len(features) + at[hit], minlength=len(texts) * len(features))
    flat = flat.reshape(len(texts), len(features)).astype(float)
    return np.hstack([np.log1p(flat), np.log1p(RATE * flat / np.maximum(words, 1)[:, None])])


def logistic(x: np.ndarray, y: np.ndarray, steps: int = 25) -> np.ndarray:
    """Ridge logistic regression by Newton steps; the last weight is the bias."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(x.shape[1])
    ridge = np.full(len(w), RIDGE)
    ridge[-1] = 1e-3
    for _ in range(steps):
        p = _sigmoid(x @ w)
        s = np.maximum(p * (1 - p), 1e-5)
        step = np.linalg.solve((x * s[:, None]).T @ x + np.diag(ridge), x.T @ (p - y) + ridge * w)
        w -= step
        if np.abs(step).max() < 1e-4:
            break
    return w


def _sigmoid(v: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(v, -30, 30)))


def _apply(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return _sigmoid(x @ w[:-1] + w[-1])


def _held(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct features of each text, and the text's number."""
    hashes, owner, _ = text_features(texts)
    order = np.lexsort((owner, hashes))
    hashes, owner = hashes[order], owner[order]
    first = np.ones(len(hashes), bool)
    first[1:] = (hashes[1:] != hashes[:-1]) | (owner[1:] != owner[:-1])
    return hashes[first], owner[first]


def fit(x: np.ndarray, labels: np.ndarray, features: np.ndarray) -> Chain:
    """x: design() of the texts; labels: one 0/1 column for each of CATEGORIES."""
    fold = np.arange(len(x)) % FOLDS
    links, held = [], np.zeros((len(x), 0))
    for c in range(labels.shape[1]):
        full, out = np.hstack([x, held]), np.zeros(len(x))
        for k in range(FOLDS):
            out[fold == k] = _apply(full[fold == k], logistic(full[fold != k], labels[fold != k, c]))
        links.append(logistic(full, labels[:, c]))
        held = np.hstack([held, out[:, None]])
    return Chain(features, links, _threshold(held[:, -1], labels[:, -1]))


def _threshold(p: np.ndarray, y: np.ndarray) -> float:
    """Middle of the probabilities of best F1 on out-of-fold predictions, within 0.3 and 0.9."""
    grid = np.linspace(0.3, 0.9, 61)
    hit = np.array([(y[p >= t]).sum() for t in grid])
    f1 = 2 * hit / np.maximum(np.array([(p >= t).sum() for t in grid]) + y.sum(), 1)
    return float(np.median(grid[f1 >= f1.max() - 1e-9]))


def predict(chain: Chain, texts: list[str | None]) -> np.ndarray:
    x = design(texts, chain.features)
    for w in chain.links:
        x = np.hstack([x, _apply(x, w)[:, None]])
    return x[:, 2 * len(chain.features) :]


def _labels(toxic: np.ndarray, english: np.ndarray, low_quality: np.ndarray) -> np.ndarray:
    return np.stack([low_quality, toxic * english, toxic * (1 - english), toxic], 1)


def _marks(batch: pa.RecordBatch) -> np.ndarray:
    return _labels(*(batch.column(n).to_numpy(zero_copy_only=False).astype(float) for n in ("toxic", "english", "low_quality")))


def _features(batches):
    """Distinct features of a part's texts, with the number of texts that hold each, in all and in each category."""
    for batch in batches:
        for part in slices(batch, size=2 << 20):
            hashes, owner = _held(part.column("text").to_pylist())
            name, at = np.unique(hashes, return_inverse=True)
            marks = _marks(part)
            sums = [np.bincount(at, minlength=len(name))] + [np.bincount(at, marks[owner, c], len(name)) for c in range(len(CATEGORIES))]
            yield pa.RecordBatch.from_arrays([pa.array(name.view(np.int64)), *(pa.array(x.astype(np.int64)) for x in sums)], ["feature", "n", *CATEGORIES])


def _designed(features: np.ndarray):
    def run(batches):
        for batch in batches:
            for part in slices(batch, size=2 << 20):
                x = design(part.column("text").to_pylist(), features).astype(np.float32)
                yield pa.RecordBatch.from_arrays([part.column("deal"), part.column("doc_id"), *(part.column(n) for n in ("toxic", "english", "low_quality")), pa.array([v.tobytes() for v in x], pa.binary())], ["deal", "doc_id", "toxic", "english", "low_quality", "x"])

    return run


def _learn(features: np.ndarray):
    def run(rows: pa.Table) -> pa.Table:
        rows = rows.sort_by([("deal", "ascending"), ("doc_id", "ascending"), ("x", "ascending")])
        get = lambda name: np.array(rows.column(name).to_pylist(), float)
        x = np.frombuffer(b"".join(rows.column("x").to_pylist()), np.float32).reshape(rows.num_rows, 2 * len(features)).astype(float)
        return pa.table({"model": pa.array([pickle.dumps(fit(x, _labels(get("toxic"), get("english"), get("low_quality")), features), 5)], pa.binary())})

    return run


def _chosen_features(held: DataFrame, rows: int, positives: dict[str, int]) -> np.ndarray:
    """For each category the PICKED features that its texts hold most beyond expectation."""
    kept: set[int] = set()
    for c in CATEGORIES:
        rate = positives[c] / max(rows, 1)
        z = (F.col(c) - F.col("n") * rate) / F.sqrt(F.col("n") * rate * (1 - rate) + 1.0)
        best = held.where(F.col("n") >= SUPPORT).select("feature", z.alias("z")).where("z > 2.5").orderBy(F.desc("z"), "feature").limit(PICKED)
        kept |= {r.feature for r in best.collect()}
    return np.sort(np.array(sorted(kept), np.int64).view(np.uint64))


def learned(docs: DataFrame, labels: DataFrame, limit: int = SAMPLE) -> Chain | None:
    """Chain fitted in one task on at most `limit` labelled rows, dealt by a hash of the id; None without labelled rows.

    A row of labels(doc_id, toxic, quality) counts if toxic is not null; of repeated ids the greatest label counts. If rows of
    docs repeat a chosen id, those of the first LIMIT_EACH by the hash of the text are learned from.
    """
    deal = F.xxhash64("doc_id", F.lit(17))
    dealt = picked(labels, doc_id="long", toxic="int", quality="int").where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic"), F.max((F.coalesce("quality", F.lit(1)) == 0).cast("int")).alias("low_quality"))
    chosen = thinned(dealt, deal, limit).withColumn("deal", deal).orderBy("deal", "doc_id").limit(limit)  # at most `limit` narrow rows are broadcast
    texts = picked(docs, doc_id="long", text="string", lang="string").select("doc_id", "text", F.coalesce((F.col("lang") == "en").cast("int"), F.lit(0)).alias("english")).where("text is not null")
    sample = stored(texts.join(F.broadcast(chosen), "doc_id").select("deal", "doc_id", "toxic", "english", "low_quality", "text"))
    if sample.count() > limit:  # rows that repeat an id
        order = Window.partitionBy("doc_id").orderBy(F.xxhash64("text"), "english")
        sample = stored(sample.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= LIMIT_EACH).drop("nth").orderBy("deal", "doc_id").limit(limit))
    toxic, english, low = F.col("toxic"), F.col("english"), F.col("low_quality")
    one = sample.agg(F.count("*").alias("rows"), *(F.coalesce(F.sum(e), F.lit(0)).alias(c) for c, e in zip(CATEGORIES, (low, toxic * english, toxic * (1 - english), toxic)))).first()
    if not one.rows:
        return None
    counted = "feature long, n long, " + ", ".join(f"{c} long" for c in CATEGORIES)
    held = stored(sample.mapInArrow(_features, counted).groupBy("feature").agg(*(F.sum(c).alias(c) for c in ("n", *CATEGORIES))).where(F.col("n") >= SUPPORT))
    features = _chosen_features(held, one.rows, one.asDict())
    designed = sample.mapInArrow(_designed(features), "deal long, doc_id long, toxic int, english int, low_quality int, x binary")
    model = designed.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(_learn(features), "model binary").collect()
    discard(held)
    discard(sample)
    return pickle.loads(model[0].model)


SCHEMA = "doc_id long, " + ", ".join(f"p_{c} double" for c in CATEGORIES) + ", toxic boolean"


def _score(chain: Chain | None):
    def run(batches):
        for batch in batches:
            for part in slices(batch, size=2 << 20):
                p, toxic = judged(chain, part.column("text").to_pylist())
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), *(pa.array(p[:, k]) for k in range(len(CATEGORIES))), pa.array(toxic)], [x.split()[0] for x in SCHEMA.split(", ")])

    return run


def judged(chain: Chain | None, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    p = predict(chain, texts) if chain else np.zeros((len(texts), len(CATEGORIES)))
    empty = np.array([not t for t in texts], bool)
    p[empty] = 0
    return p, p[:, -1] >= chain.threshold if chain else np.zeros(len(texts), bool)


def toxicity(docs: DataFrame, chain: Chain | None) -> DataFrame:
    """docs(doc_id, text, ...) -> one row for each row: a probability for each category, and whether the text is toxic.

    Null and empty texts have probability 0 and are not toxic, as has every text if chain is None (nothing labelled). Whole
    texts are read; null and repeated ids stay; other columns are ignored; an empty table gives no rows.
    """
    return picked(docs, doc_id="long", text="string").mapInArrow(_score(chain), SCHEMA)


def without_toxic(docs: DataFrame, chain: Chain | None) -> DataFrame:
    """The rows of docs, all columns, whose text is not toxic."""

    def run(batches):
        for batch in batches:
            for part in slices(batch, size=2 << 20):
                yield part.filter(pa.array(~judged(chain, part.column("text").to_pylist())[1]))

    return docs.mapInArrow(run, docs.schema)
