"""Toxicity by subword-bag embeddings averaged into a linear softmax, trained jointly in numpy.

A word is the bag of its character n-grams and itself, hashed into BUCKETS embeddings, so an unseen misspelling shares
most of its vectors with the word it comes from. A linear softmax reads the average of a word's subword embeddings. Embeddings and
softmax are trained together on the distinct words of the training texts: a word counts as often as texts of each class have it, so what
a single text repeats, or has alone, teaches nothing. A text is read in three ways, its worst word, the mean of its WORST worst ones and the average of
all, and a small logistic layer over these and the length gives its score. That layer is fitted on scores of texts that the embeddings
were not trained on (FOLDS parts in turn), so it does not trust what was learned by heart, and length dilutes no insult.

The model is fitted on labelled texts only: at most SAMPLE of each class, those with the smallest hash of doc_id, and of these as many
as SAMPLE_BYTES hold (documented bounds; every text is scored whole). Labels, lang, source and doc_id are no inputs of a score.

Defined results: null and empty texts, and those without words, score as a bag without words does; a text of any length is read whole, runs of
characters above LONGEST in overlapping pieces; labels that repeat count as toxic if one says so; null labels and null doc_ids are left out of
training; without labels of both classes every score is the share of toxic ones; ties of the sample's hash go by doc_id, and rows that share
a doc_id are training texts of the same label; repeated documents each get a row, a null doc_id is not held out; an empty
table gives no rows; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, replace
from heapq import nlargest
from math import log1p
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SAMPLE, SAMPLE_BYTES = 1500, 48 << 20
BUCKETS, DIM = 1 << 19, 8
NGRAMS = (3, 4, 5)
#: Texts of the sample that a word, and subwords (summed over their words), must be in to be trained on.
WORD_TEXTS, SUBWORD_TEXTS = 2, 3
#: Passes over the words, words of a step, and the first rate; rates fall linearly and adapt to each embedding.
PASSES, BATCH, RATE = 25, 256, 0.3
WORST, FOLDS = 3, 3
#: A reading that hardly varies in the sample is not scaled up to look as if it did.
LEAST_SPREAD = 0.5
CACHE = 200_000
WORD = re.compile(r"\w+").findall
#: A run of characters longer than LONGEST is cut into pieces of that length, OVERLAP of it shared with the piece before; each counts as a word.
LONGEST, OVERLAP = 64, 16


def words_of(text: str | None) -> list[str]:
    """Lower-case words of a text in order, long runs in pieces."""
    found = WORD((text or "").lower())
    if all(len(w) <= LONGEST for w in found):
        return found
    return [w[i : i + LONGEST] for w in found for i in range(0, max(1, len(w) - OVERLAP), LONGEST - OVERLAP)]


def subwords(word: str) -> list[int]:
    """Buckets of a word: the whole and its character n-grams, with word ends marked."""
    marked = f"<{word}>"
    raw = marked.encode()
    if len(raw) == len(marked):  # pure ASCII: n-grams are slices of bytes
        grams = [raw, *(raw[i : i + n] for n in NGRAMS for i in range(len(raw) - n + 1))]
    else:
        grams = [raw, *(marked[i : i + n].encode() for n in NGRAMS for i in range(len(marked) - n + 1))]
    return [crc32(g) & (BUCKETS - 1) for g in grams]


@dataclass
class Model:
    """What scoring needs of a trained model: each bucket's share in the logit of a word, and the layer over a text's readings."""

    logits: np.ndarray | list[float]
    weights: np.ndarray
    shift: float

    def readings(self, text: str | None, cache: dict) -> list[float]:
        """Logit of the worst word, mean of the WORST worst ones, mean of all, and the length; cache holds the logits of words."""
        words = words_of(text)
        if not words:
            return [0.0] * 4
        found, whole = [], 0.0
        for w, n in Counter(words).items():
            if (known := cache.get(w)) is None:
                if len(cache) >= CACHE:
                    cache.clear()
                ids = subwords(w)
                known = cache[w] = float(sum(map(self.logits.__getitem__, ids))) / len(ids)
            found.append(known)
            whole += n * known
        worst = nlargest(WORST, found)
        return [worst[0], sum(worst) / WORST, whole / len(words), log1p(len(words))]

    def score(self, text: str | None, cache: dict) -> float:
        return float(_sigmoid(sum(w * x for w, x in zip(self.weights, self.readings(text, cache), strict=True)) + self.shift))

    def quick(self) -> Model:
        """The same with logits as a list, from which single ones are read faster."""
        return replace(self, logits=np.asarray(self.logits).tolist())


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def train(texts: Iterable[str], labels: Iterable[int], share: float | None = None, seed: int = 7) -> Model:
    """Embeddings and softmax on all texts, and the layer over readings on those that the folds left out.

    share: the toxic part of all labelled rows, to which scores are calibrated (default: that of the sample). Equal texts of a label count once.
    """
    known = sorted({(t or "", int(bool(y))) for t, y in zip(texts, labels, strict=True)})
    y = np.array([label for _, label in known], float)
    prior = float(y.mean()) if len(y) else 0.0
    if not 0 < prior < 1:
        return Model(np.zeros(BUCKETS, np.float32), np.zeros(4), float(np.log((prior + 1e-3) / (1 - prior + 1e-3))))
    rng = np.random.default_rng(seed)
    fold = np.empty(len(y), int)
    for label in (0, 1):  # each class is spread over all folds
        of = rng.permutation(np.flatnonzero(y == label))
        fold[of] = np.arange(len(of)) % FOLDS
    readings = np.zeros((len(y), 4))
    for f in range(FOLDS):
        model, cache = _embed([known[i] for i in np.flatnonzero(fold != f)], rng).quick(), {}
        for i in np.flatnonzero(fold == f):
            readings[i] = model.readings(known[i][0], cache)
    model = _embed(known, rng)
    model.weights, model.shift = _logistic(readings, y, share or prior)
    return model


def _embed(known: list[tuple[str, int]], rng: np.random.Generator) -> Model:
    """Embeddings and softmax trained on the words of labelled texts; each class weighs one half."""
    counts: dict[str, list[int]] = {}
    for text, label in known:
        for w in dict.fromkeys(words_of(text)):
            counts.setdefault(w, [0, 0])[label] += 1
    words = sorted(w for w, c in counts.items() if sum(c) >= WORD_TEXTS)
    if not words:
        return Model(np.zeros(BUCKETS, np.float32), np.zeros(4), 0.0)
    clean, toxic = np.array([counts[w] for w in words], float).T
    del counts
    bags = [np.array(subwords(w), np.int32) for w in words]
    sizes = np.array([len(b) for b in bags])
    flat, starts = np.concatenate(bags), np.concatenate([[0], np.cumsum(sizes)[:-1]])
    learned = np.bincount(flat, weights=np.repeat(clean + toxic, sizes), minlength=BUCKETS) >= SUBWORD_TEXTS
    scale = 2.0 * len(words) / BATCH
    clean, toxic = scale * clean / max(1.0, clean.sum()), scale * toxic / max(1.0, toxic.sum())
    table = (rng.normal(0, 0.1, (BUCKETS, DIM)) * learned[:, None]).astype(np.float32)
    top = rng.normal(0, 1, DIM).astype(np.float32)  # the difference of the two softmax rows
    moved, moved_top = np.full(BUCKETS, 1e-12), 1e-12
    steps = -(-len(words) // BATCH)
    for turn in range(PASSES):
        order = rng.permutation(len(words))
        for step in range(steps):
            rate = RATE * (1 - (turn * steps + step) / (PASSES * steps))
            chosen = order[step * BATCH : (step + 1) * BATCH]
            n = sizes[chosen]
            owner = np.repeat(np.arange(len(chosen)), n)
            entry = flat[np.repeat(starts[chosen] - np.cumsum(n) + n, n) + np.arange(n.sum())]
            entry, owner = entry[learned[entry]], owner[learned[entry]]  # the others count in the average only
            rows = table[entry]
            mean = np.stack([np.bincount(owner, weights=rows[:, d], minlength=len(chosen)) for d in range(DIM)], 1) / n[:, None]
            p = _sigmoid(mean @ top)
            delta = clean[chosen] * p - toxic[chosen] * (1 - p)
            used, place = np.unique(entry, return_inverse=True)
            pull = np.bincount(place, weights=(delta / n)[owner], minlength=len(used))
            moved[used] += pull * pull
            table[used] -= ((rate * pull / np.sqrt(moved[used]))[:, None] * top).astype(np.float32)
            lean = delta @ mean
            moved_top += float(lean @ lean)
            top -= (0.1 * rate * lean / np.sqrt(moved_top)).astype(np.float32)
    return Model((table @ top).astype(np.float32), np.zeros(4), 0.0)


def _logistic(x: np.ndarray, y: np.ndarray, share: float) -> tuple[np.ndarray, float]:
    """Weights and shift of a ridge logistic regression, by Newton steps on standardised readings; classes weigh as in all rows."""
    weight = np.where(y > 0, share / y.mean(), (1 - share) / (1 - y.mean()))
    centre, spread = x.mean(0), np.maximum(x.std(0), LEAST_SPREAD)
    design = np.c_[(x - centre) / spread, np.ones(len(x))]
    w, ridge = np.zeros(design.shape[1]), np.diag([1.0] * x.shape[1] + [1e-6])
    for _ in range(30):
        p = _sigmoid(design @ w)
        h = design.T @ (design * (weight * p * (1 - p))[:, None]) + ridge
        w -= np.linalg.solve(h, design.T @ (weight * (p - y)) + ridge @ w)
    return w[:-1] / spread, float(w[-1] - (w[:-1] / spread) @ centre)


def held_out():
    """Rows that are never trained on."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))


def training_sample(docs: DataFrame, labels: DataFrame, per_class: int = SAMPLE, max_bytes: int = SAMPLE_BYTES) -> tuple[list[str], list[int], float | None]:
    """At most per_class labelled doc_ids of each class, by the smallest hash of doc_id, and of their texts as many as max_bytes hold; and the toxic share of all. Held-out rows are left out."""
    known = labels.where("toxic is not null and doc_id is not null").groupBy("doc_id").agg(F.max("toxic").alias("toxic")).where(~held_out())
    order = F.xxhash64("doc_id")
    picked = [known.where(F.col("toxic") == c).orderBy(order, "doc_id").limit(per_class) for c in (0, 1)]
    ids = picked[0].unionByName(picked[1])
    rows = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").select("doc_id", "text", "toxic")
    # per_class bounds the ids; copies of an id count once for each text, and the byte bound holds for all of them
    so_far = F.sum(F.coalesce(F.octet_length("text"), F.lit(0)).cast("bigint")).over(Window.partitionBy("toxic").orderBy(order, "doc_id", F.xxhash64("text")).rowsBetween(Window.unboundedPreceding, 0))
    rows = rows.groupBy("doc_id", "toxic", "text").count().withColumn("so_far", so_far).where(F.col("so_far") <= max_bytes).select("doc_id", "text", "toxic").collect()
    share = known.agg(F.avg("toxic")).first()[0]
    return [r["text"] for r in rows], [r["toxic"] for r in rows], share


def score_documents(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every whole text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache: dict = {}
        quick = model.quick()
        for batch in batches:
            scores = [quick.score(t.as_py(), cache) for t in batch.column("text")]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(scores, pa.float64()), pa.array([int(s >= 0.5) for s in scores], pa.int32())], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), held_out().alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id bigint, held_out boolean, score double, predicted int")


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score_documents(docs, train(*training_sample(docs, labels)))
