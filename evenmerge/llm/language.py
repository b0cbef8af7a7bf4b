"""Language identification by language-bitmask n-gram filters.

Every language has a Bloom filter of its character n-grams; the filters share
their hash positions and are stored bit-sliced: a position holds a bitmask of the
languages that set it.  The AND of the masks at an n-gram's positions is the set
of languages that (probably) contain it, for all languages in one look-up.  A
document's hits a language are popcounts over all its n-grams; each is corrected
by the false-positive rate of that language's filter,

    true = (hits - n * rate) / (1 - rate),

and the language with most corrected hits wins.  A language's filter holds the
n-grams that are at least ``RATIO`` times as frequent in it as in any language on
average, so common n-grams of others do not fill it.

Training: about ``SAMPLE`` documents a language (by a hash of id and length;
documented bound of the labelled rows), whose whole texts are counted in one
pass, pre-aggregated by batch; at most ``GRAMS`` n-grams a language are kept, so
the filters have a fixed size.  Prediction reads whole texts, row by row.

Defined cases: null text, or text without a letter, gives ``und`` with score 0;
without any learnable row all is ``und``; ties go to the language that sorts
first; repeated rows are judged each; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from evenmerge.llm.common import id_remainder, stage_table

SIZES = (2, 3, 4)
SAMPLE = 2000
GRAMS = 20_000
LEAST = 3
RATIO = 1.5
#: Positions of a filter and hash functions: 20,000 n-grams fill about a ninth of it.
POSITIONS = 1 << 19
HASHES = 3
UNDETERMINED = "und"
#: Languages that are named in one expression; more meet their rows in a join.
LANGUAGES = 4096
#: Characters whose n-grams are sorted at once.
PART = 2_000_000
#: Languages of one bitmask word; more languages take more words.
WORD = 64


def ngram_hashes(text: str) -> np.ndarray:
    """64-bit hashes of the n-grams of a lower-cased text; runs of non-letters are one blank."""
    points = np.frombuffer((" " + text.lower() + " ").encode("utf-32-le", "replace"), dtype=np.uint32)
    letter = _letters(points)
    keep = letter | np.concatenate([[True], letter[:-1]])
    points = np.where(letter, points, 32)[keep].astype(np.uint64)
    out = []
    for n in SIZES:
        if len(points) >= n:
            h = np.full(len(points) - n + 1, n, dtype=np.uint64)
            for k in range(n):
                h = (h ^ points[k : len(points) - n + 1 + k]) * np.uint64(0x9E3779B97F4A7C15)
                h ^= h >> np.uint64(29)
            out.append(h)
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


_TABLE: dict[str, np.ndarray] = {}


def _letters(points: np.ndarray) -> np.ndarray:
    """Mask of code points that are letters."""
    if "letters" not in _TABLE:
        _TABLE["letters"] = np.array([chr(c).isalpha() for c in range(0x3400)], dtype=bool)
    low = _TABLE["letters"]
    known = points < len(low)
    mask = low[np.where(known, points, 0)]
    if not known.all():
        far = np.flatnonzero(~known)
        mask[far] = [chr(c).isalpha() for c in points[far].tolist()]
    return mask


def has_letter(text: str | None) -> bool:
    return bool(text) and any(c.isalpha() for c in text)


@dataclass
class Filters:
    """Bit-sliced filters: masks[word][position], false-positive rates, names."""

    names: list[str]
    masks: np.ndarray
    rates: np.ndarray

    @staticmethod
    def build(grams: dict[str, np.ndarray]) -> Filters:
        names = sorted(grams)
        words = max(1, -(-len(names) // WORD))
        masks = np.zeros((words, POSITIONS), np.uint64)
        rates = np.zeros(len(names))
        for k, name in enumerate(names):
            bit = np.uint64(1 << (k % WORD))
            at = np.unique(np.concatenate([_position(grams[name], j) for j in range(HASHES)]))
            masks[k // WORD, at] |= bit
            rates[k] = (len(at) / POSITIONS) ** HASHES
        return Filters(names, masks, rates)

    def scores(self, text: str) -> np.ndarray:
        """Corrected hits of each language as shares of the text's n-grams."""
        h = ngram_hashes(text)
        at = [_position(h, j) for j in range(HASHES)]
        hits = np.zeros(len(self.names))
        for word, masks in enumerate(self.masks):
            both = masks[at[0]] & masks[at[1]] & masks[at[2]]
            mine = self.names[word * WORD : (word + 1) * WORD]
            if len(mine) <= 8:
                # popcounts a language by way of the counts of the few distinct masks
                seen = np.bincount(both.astype(np.int64), minlength=1 << len(mine))
                values = np.arange(len(seen))
                hits[word * WORD : word * WORD + len(mine)] = [seen[(values >> b) & 1 == 1].sum() for b in range(len(mine))]
            else:
                for b in range(len(mine)):
                    hits[word * WORD + b] = np.count_nonzero((both >> np.uint64(b)) & np.uint64(1))
        n = max(1, len(h))
        return np.clip((hits - n * self.rates) / (1 - self.rates), 0, None) / n

    def predict(self, text: str | None) -> tuple[str, float]:
        if not self.names or not has_letter(text):
            return UNDETERMINED, 0.0
        s = self.scores(text)
        best = int(np.argmax(s))
        total = s.sum()
        return (self.names[best], float(s[best] / total)) if total > 0 else (self.names[0], 0.0)


def _position(h: np.ndarray, j: int) -> np.ndarray:
    """Position of hash function j; mixed again for each, so that the functions are independent."""
    x = (h ^ np.uint64((j + 1) * 0xD6E8FEB86659FD93 & 0xFFFFFFFFFFFFFFFF)) * np.uint64(0xC2B2AE3D27D4EB4F)
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return (x >> np.uint64(64 - 19)).astype(np.int64)


def sample_rows(docs: DataFrame, usable: Column, sample: int = SAMPLE) -> DataFrame:
    """lang, text of at most about ``sample`` usable documents a language.

    A language's share of its rows is kept by a hash, row by row: no text is
    shuffled for it and no language gathered in one task; the bound is met in
    expectation.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & usable).select("doc_id", "lang", "text")
    counted = stage_table(rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")), "language-rows")
    counts = counted.limit(LANGUAGES + 1).collect()
    if not counts:
        return rows.select("lang", "text").limit(0)
    if len(counts) <= LANGUAGES:
        share = F.create_map(*[F.lit(x) for lang, n in sorted(counts) for x in (lang, min(1.0, sample / n))])[F.col("lang")]
    else:
        rows = rows.join(counted.withColumnRenamed("lang", "of"), F.col("lang") == F.col("of"))
        share = F.lit(float(sample)) / F.col("n")
    luck = F.shiftrightunsigned(F.xxhash64(F.lit(8), "doc_id", F.length("text")), 11).cast("double") / F.lit(float(1 << 53))
    return rows.where(luck < share).select("lang", "text")


def _parts(texts: Iterator[str]) -> Iterator[np.ndarray]:
    """N-gram hashes of the texts, in arrays of bounded size but for a longer text."""
    held, size = [], 0
    for t in texts:
        held.append(ngram_hashes(t))
        size += len(t)
        if size > PART:
            yield np.concatenate(held)
            held, size = [], 0
    if held:
        yield np.concatenate(held)


def fit(docs: DataFrame, usable: Column | None = None, sample: int = SAMPLE) -> Filters:
    """Filters of every language of the usable documents."""

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for lang, rows in batch.groupby("lang"):
                for hashes in _parts(rows["text"]):
                    value, n = np.unique(hashes, return_counts=True)
                    yield pd.DataFrame({"lang": lang, "g": value.view(np.int64), "n": n})

    rows = sample_rows(docs, F.lit(True) if usable is None else usable, sample)
    counted = rows.mapInPandas(count, "lang string, g bigint, n bigint").groupBy("lang", "g").agg(F.sum("n").alias("n"))
    counted = stage_table(counted, "language-grams")
    totals = counted.groupBy("lang").agg(F.sum("n").alias("all"))
    names = sorted(r[0] for r in totals.select("lang").collect())  # one row a language
    if not names:
        return Filters([], np.zeros((1, POSITIONS), np.uint64), np.zeros(0))
    rate = counted.join(totals, "lang").withColumn("rate", F.col("n") / F.col("all"))
    mean = rate.groupBy("g").agg((F.sum("rate") / len(names)).alias("mean"))
    own = rate.where(F.col("n") >= LEAST).join(mean, "g").where(F.col("rate") >= RATIO * F.col("mean") if len(names) > 1 else F.lit(True))
    # Spark keeps the first GRAMS of each partition before it shuffles them
    place = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "g"))
    top = own.withColumn("place", place).where(F.col("place") <= GRAMS).select("lang", "g").toPandas()  # GRAMS rows a language
    held = {lang: rows["g"].to_numpy(dtype=np.int64).view(np.uint64) for lang, rows in top.groupby("lang")}
    return Filters.build({name: held.get(name, np.zeros(0, np.uint64)) for name in names})


def predict(docs: DataFrame, filters: Filters) -> DataFrame:
    """doc_id, lang_pred, score of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(filters)

    @F.pandas_udf("lang string, score double")
    def judge(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        known = shared.value
        for texts in batches:
            rows = [known.predict(t) for t in texts]
            yield pd.DataFrame({"lang": [r[0] for r in rows], "score": [r[1] for r in rows]})

    return docs.select("doc_id", judge(F.col("text").cast("string")).alias("j")).select("doc_id", F.col("j.lang").alias("lang_pred"), F.col("j.score").alias("score"))


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Language of every document, learnt from those whose id remainder by 5 is not 0."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = predict(docs, fit(docs, id_remainder("doc_id", 5) != 0))
    return found.select("doc_id", (id_remainder("doc_id", 5) == 0).alias("held_out"), "lang_pred", "score")
