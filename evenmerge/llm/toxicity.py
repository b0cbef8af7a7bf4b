"""Toxicity by subword-bag embeddings averaged into a linear softmax.

A word's vector is the mean of the vectors of its character n-grams (3 to 5, with
word-end marks), a bag's vector is the mean over its words, and a two-class
softmax reads it; n-gram vectors and softmax are trained jointly in numpy.  A
misspelt or inflected word that training never saw thus gets most of the vectors
of the word it comes from.  A bag is a window of ``WINDOW`` words (a shorter one
is filled with zero words); a document is as toxic as its most toxic window, so
a few words in a long text are not averaged away.  Training starts with means
over whole documents and goes on with the highest window of each document.

Since all is linear up to the softmax, scoring needs one number an n-gram bucket
(``BUCKETS`` floats, fixed size, broadcast), and reads whole texts in one
row-local pass.

Training rows: about ``SAMPLE`` labelled documents of each class and about
``CHARS`` characters of their whole texts, whichever is less, by a hash of the id;
no document is left out for its length.  They are trained on in one task of an
executor.

Defined cases: null and empty texts get the score of an empty bag; a null label
is no label; a document with several labels is toxic if one says so, one with
several texts is read in the one that sorts first; without
training rows of both classes the score is the smoothed share of toxic labels
for all; repeated rows are scored each; extra columns are ignored or kept.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmerge.llm.common import fraction_hash, id_remainder, stage_table

SAMPLE = 3000
CHARS = 30_000_000
BUCKETS = 1 << 17
DIM = 8
WINDOW = 6
SIZES = (3, 4, 5)
THRESHOLD = 0.7
#: Windows of a document that is not toxic which a round corrects.
HARD = 4
TABLE_RATE = 3e4
HEAD_RATE = 1e-3
EDGE = ".,;:!?\"'()[]{}<>|*#$%&-_=+/\\~`«»“”„…–—"
CACHE = 400_000
#: Words whose n-grams training reads at once, and elements of a portion of a step.
WORDS = 20_000
CELLS = 500_000


def words_of(text: str | None) -> list[str]:
    """Lower-cased words without punctuation at their ends."""
    return [w for w in (t.strip(EDGE) for t in (text or "").lower().split()) if w]


def ngrams(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(index of the word, bucket) of every character n-gram of ``words``."""
    points = np.frombuffer("".join(f"<{w}>" for w in words).encode("utf-32-le", "replace"), dtype=np.uint32).astype(np.uint64)
    owner = np.repeat(np.arange(len(words)), [len(w) + 2 for w in words])
    owners, codes = [], []
    for n in SIZES:
        if len(points) < n:
            continue
        h = np.full(len(points) - n + 1, n, dtype=np.uint64)
        for k in range(n):
            h = h * np.uint64(0x100000001B3) + points[k : len(points) - n + 1 + k]
        inside = owner[: len(h)] == owner[n - 1 :]
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15)
        owners.append(owner[: len(h)][inside])
        codes.append((h[inside] >> np.uint64(64 - 17)).astype(np.int64))
    if not owners:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate(owners), np.concatenate(codes)


@dataclass
class Model:
    """Log odds an n-gram bucket adds, and those of an empty bag."""

    gain: np.ndarray
    bias: float

    def word_gains(self, words: list[str]) -> np.ndarray:
        owner, code = ngrams(words)
        n = np.bincount(owner, minlength=len(words))
        return np.bincount(owner, weights=self.gain[code], minlength=len(words)) / np.maximum(n, 1)


def _window_sums(values: np.ndarray) -> np.ndarray:
    """Sums over consecutive windows, and over those shifted by half a window."""
    if not len(values):
        return np.zeros(1)
    full = np.add.reduceat(values, np.arange(0, len(values), WINDOW))
    if len(values) <= WINDOW:
        return full
    shifted = values[WINDOW // 2 :]
    return np.concatenate([full, np.add.reduceat(shifted, np.arange(0, len(shifted), WINDOW))])


def _spans(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """All integers of the ranges [lo, hi), one range after the other."""
    sizes = hi - lo
    return np.repeat(lo - np.concatenate([[0], np.cumsum(sizes)[:-1]]), sizes) + np.arange(sizes.sum())


def _by_word(texts: Iterable[str]) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """(word numbers of all documents, words a document, vocabulary); text by text, to hold few strings."""
    place: dict[str, int] = {}
    parts = [np.array([place.setdefault(w, len(place)) for w in words_of(t) or ["_"]], dtype=np.int32) for t in texts]
    return np.concatenate(parts or [np.zeros(0, np.int32)]), np.array([len(p) for p in parts], dtype=np.int64), list(place)


def _codes(vocabulary: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(buckets of all words' n-grams, word after word; n-grams a word), some words at a time."""
    codes, counts = [np.zeros(0, np.int32)], [np.zeros(0, np.int64)]
    for at in range(0, len(vocabulary), WORDS):
        some = vocabulary[at : at + WORDS]
        owner, code = ngrams(some)
        codes.append(code[np.argsort(owner, kind="stable")].astype(np.int32))
        counts.append(np.bincount(owner, minlength=len(some)))
    return np.concatenate(codes), np.concatenate(counts)


def _portions(sizes: np.ndarray, most: int) -> list[tuple[slice, slice]]:
    """(groups, elements) of neighbouring groups of about ``most`` elements."""
    ends = np.cumsum(sizes)
    cuts = np.unique(np.concatenate([[0], np.searchsorted(ends, np.arange(most, ends[-1], most)), [len(sizes)]]))
    return [(slice(a, b), slice(ends[a - 1] if a else 0, ends[b - 1])) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def _sums(values: np.ndarray, index: np.ndarray, sizes: np.ndarray, portions: list[tuple[slice, slice]]) -> np.ndarray:
    """Sum of ``values[index]`` over each group."""
    out = np.empty(len(sizes), np.float64)
    for g, e in portions:
        out[g] = np.add.reduceat(values[index[e]], np.cumsum(sizes[g]) - sizes[g])
    return out


def _spread(shares: np.ndarray, index: np.ndarray, sizes: np.ndarray, portions: list[tuple[slice, slice]], length: int) -> np.ndarray:
    """Each group's share added to all its elements' places."""
    out = np.zeros(length)
    for g, e in portions:
        out += np.bincount(index[e], weights=np.repeat(shares[g], sizes[g]), minlength=length)
    return out


def train(texts: list[str], labels: list[int], seed: int = 7, warm: int = 130, rounds: int = 130) -> Model:
    """Fit on documents; bounded by the caller's sample."""
    return _train(*_by_word(texts), labels, seed, warm, rounds) if len(set(labels)) > 1 else _share(labels)


def _share(labels: list[int]) -> Model:
    """The smoothed share of toxic labels for all."""
    rate = (sum(labels) + 1) / (len(labels) + 2)
    return Model(np.zeros(BUCKETS, np.float32), float(np.log(rate / (1 - rate))))


def _train(flat: np.ndarray, lengths: np.ndarray, vocabulary: list[str], labels: list[int], seed: int = 7, warm: int = 130, rounds: int = 130) -> Model:
    """Fit on documents given as word numbers, by passes over portions of bounded size.

    With two classes the softmax error of a bag is one number times the
    difference of the two heads, so the gradient of every n-gram vector is one
    number times that difference, and that of the heads is the same numbers
    times the vectors.  A joint step therefore costs a pass of scalars.  The
    first ``warm`` steps read each document as one bag, the others correct the
    highest window of each toxic document and the ``HARD`` highest of the rest.
    """
    y = np.asarray(labels, dtype=np.int64)
    code, counts = _codes(vocabulary)
    vocabulary.clear()
    by_word, by_doc = _portions(counts, CELLS), _portions(lengths, CELLS)
    doc_start, per_doc = np.cumsum(lengths) - lengths, -(-lengths // WINDOW)
    window_doc = np.repeat(np.arange(len(y)), per_doc)
    rank = np.arange(len(window_doc)) - (np.cumsum(per_doc) - per_doc)[window_doc]
    windows = rank * WINDOW + doc_start[window_doc]
    window_end = np.minimum(windows + WINDOW, (doc_start + lengths)[window_doc])
    window_size = window_end - windows
    by_window = _portions(window_size, CELLS)
    span = np.maximum(lengths, 24)

    rng = np.random.default_rng(seed)
    table = rng.normal(0, 0.05, (BUCKETS, DIM)).astype(np.float32)
    head = rng.normal(0, 1, (DIM, 2)).astype(np.float32)
    head /= np.linalg.norm(head[:, 1] - head[:, 0])
    bias, table_speed, head_speed = 0.0, np.zeros(BUCKETS, np.float32), np.zeros(DIM, np.float32)

    def balanced(error: np.ndarray, of: np.ndarray) -> np.ndarray:
        return error * np.where(of == 1, 0.5 / max(1, (of == 1).sum()), 0.5 / max(1, (of == 0).sum()))

    for step in range(warm + rounds):
        lean = head[:, 1] - head[:, 0]
        gain = table @ lean
        word = _sums(gain, code, counts, by_word) / counts
        if step < warm:
            logit = _sums(word, flat, lengths, by_doc) / span
            error = balanced(1 / (1 + np.exp(-np.clip(logit + bias, -30, 30))) - y, y)
            pull = _spread(error / span, flat, lengths, by_doc, len(counts))
            speed = TABLE_RATE
        else:
            if step == warm:  # from means over documents to windows
                table *= WINDOW / 24
                table_speed *= 0
                word *= WINDOW / 24
            logit = _sums(word, flat, window_size, by_window) / WINDOW
            chosen = np.lexsort((-logit, window_doc))[rank < np.where(y[window_doc] == 1, 1, HARD)]
            if step == warm:
                bias = -float(np.median(logit[chosen]))
            of, sizes = y[window_doc[chosen]], window_size[chosen]
            error = balanced(1 / (1 + np.exp(-np.clip(logit[chosen] + bias, -30, 30))) - of, of)
            pull = np.bincount(flat[_spans(windows[chosen], window_end[chosen])], weights=np.repeat(error / WINDOW, sizes), minlength=len(counts))
            speed = TABLE_RATE * (WINDOW / 24) ** 2
        blame = _spread(pull / counts, code, counts, by_word, BUCKETS).astype(np.float32)
        table_speed = 0.9 * table_speed + blame
        head_speed = 0.9 * head_speed + blame @ table
        table -= speed * table_speed[:, None] * lean
        head[:, 1] -= HEAD_RATE * head_speed
        head[:, 0] += HEAD_RATE * head_speed
        bias -= float(error.sum()) * (2.0 if step < warm else 0.5)
    return Model((table @ (head[:, 1] - head[:, 0])).astype(np.float32), bias)


def training_rows(docs: DataFrame, labels: DataFrame, usable: Column, sample: int = SAMPLE, chars: int = CHARS) -> DataFrame:
    """doc_id, text, toxic of the bounded sample: about ``sample`` documents and ``chars`` characters a class.

    Only ids and lengths are shuffled; the bounds are met in expectation.
    """
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & usable).groupBy("doc_id").agg((F.max("toxic") > 0).cast("int").alias("toxic"))
    texts = docs.where(F.col("text").isNotNull()).select("doc_id", F.col("text").cast("string").alias("text"))
    sizes = texts.select("doc_id", F.length("text").alias("size")).groupBy("doc_id").agg(F.max("size").alias("size"))
    held = stage_table(known.join(sizes, "doc_id"), "toxicity-labelled")
    shares = {r["toxic"]: min(1.0, sample / r["n"], chars / max(1, r["all"])) for r in held.groupBy("toxic").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("all")).collect()}
    if not shares:
        return texts.select("doc_id", "text", F.lit(0).alias("toxic")).limit(0)
    share = F.create_map(*[F.lit(x) for pair in sorted(shares.items()) for x in pair])[F.col("toxic")]
    taken = held.where(fraction_hash("doc_id", seed=10) < share).select("doc_id", "toxic")
    # about 2 * sample ids: the broadcast is bounded by the parameter
    return texts.join(F.broadcast(taken), "doc_id").groupBy("doc_id", "toxic").agg(F.min("text").alias("text"))


def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(gain, bias) of the model of all rows; holds few texts and else the numbers of their words."""
    found: list[int] = []

    def texts() -> Iterator[str]:
        for batch in batches:
            for text, toxic in zip(batch.column("text"), batch.column("toxic").to_pylist(), strict=True):
                found.append(toxic)
                yield text.as_py()

    words = _by_word(texts())
    model = _train(*words, found) if len(set(found)) > 1 else _share(found)
    yield pa.RecordBatch.from_arrays([pa.array([model.gain.tobytes()], pa.binary()), pa.array([model.bias], pa.float64())], ["gain", "bias"])


def fit(docs: DataFrame, labels: DataFrame, usable: Column | None = None, sample: int = SAMPLE) -> Model:
    """Model from labelled documents; ``usable`` restricts the label rows.

    One task of an executor reads the bounded sample by id and trains; the driver
    gets the model's ``BUCKETS`` numbers and no text.
    """
    rows = training_rows(docs, labels, F.lit(True) if usable is None else usable, sample).select("doc_id", "text", "toxic")
    got = rows.repartition(1).sortWithinPartitions("doc_id").mapInArrow(learn, "gain binary, bias double").collect()
    return Model(np.frombuffer(got[0]["gain"], np.float32), got[0]["bias"]) if got else _share([])


def scorer(spark: SparkSession, model: Model):
    """Pandas UDF: text -> probability of toxic."""
    shared = spark.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        m = shared.value
        cache: dict[str, float] = {}
        for texts in batches:
            out = np.empty(len(texts))
            for i, text in enumerate(texts):
                words = words_of(text)
                fresh = [w for w in dict.fromkeys(words) if w not in cache]
                if fresh:
                    cache.update(zip(fresh, m.word_gains(fresh).tolist(), strict=True))
                gains = np.fromiter((cache[w] for w in words), dtype=np.float64, count=len(words))
                out[i] = m.bias + _window_sums(gains).max() / WINDOW
                if len(cache) > CACHE:
                    cache.clear()
            yield pd.Series(1 / (1 + np.exp(-np.clip(out, -40, 40))))

    return score


def op10_toxicity(spark, sf_dir):
    """Toxicity of every document, learnt from label rows whose id remainder by 3 is not 1."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = fit(docs, labels, id_remainder("doc_id", 3) != 1)
    scored = docs.select("doc_id", (id_remainder("doc_id", 3) == 1).alias("held_out"), scorer(spark, model)("text").alias("score"))
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
