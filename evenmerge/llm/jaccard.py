"""N-gram Jaccard join with Bayesian pruning of MinHash candidates.

Documents are sets of five-word shingles.  The join runs in these steps:

1. One pass gives each document a key of its word sequence and ``HASHES``
   MinHash values (16 bits each).  Documents with one key are a class; all
   further work is on classes.
2. Classes that share a band of ``ROWS`` values are candidates.  Buckets are
   split into blocks and pairs of blocks, so no task sees more than two blocks
   and a hot bucket is spread.  Blocks are compared within themselves first;
   pairs of blocks follow only in buckets that this leaves in several components,
   and there only pairs of classes from different ones, as all that is sought
   here is components.  Classes of the bucket's largest component, which need no
   comparison with each other, meet the blocks of the others alone.
3. In a block pair the MinHash values are compared ``STEP`` at a time.  With a
   uniform prior, the posterior of the similarity after m of n matches is
   Beta(m + 1, n - m + 1); a pair goes as soon as the posterior probability of
   reaching the threshold falls below ``TOLERANCE``.  Survivors are reported as a
   spanning forest, never as all pairs.
4. Components of the forests gather classes that may be linked.  Their shingle
   sets meet, again in block pairs, where pairs are pruned as before and the
   survivors are verified exactly: by set intersection, or, where nearly all
   survive, by a product of incidence matrices in column slabs.
5. Verified links are summed to a count a class and a spanning forest; its
   components are the result's.  A class has a row in each of its block pairs,
   but only one link a class, to the smallest, and what still joins two
   components go through the rounds of components.

Links between all classes found are counted, but no list of pairs is made, so a
group of thousands of near copies costs its comparisons and no rows.

Words are the whitespace-free runs of the lower-cased text.  A text of one to
four words is one shingle of all its words.  Defined cases: null and empty texts
(no word) link with nothing; repeated rows are copies of each other; rows with a
null id take part, and a component's id is its smallest non-null one; extra
columns are ignored; empty tables give no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from evenmerge.llm.common import stage_table
from evenmerge.llm.graph import joined, united

SHINGLE = 5
THRESHOLD = 0.8
ROWS = 5
BANDS = 32
HASHES = ROWS * BANDS
STEP = 32
TOLERANCE = 1e-6
BLOCK = 192
#: Share of surviving pairs above which a block pair is verified by matrix product.
DENSE = 0.2
CACHE = 500_000

_RNG = np.random.default_rng(20)
_MULT = _RNG.integers(1, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _RNG.integers(0, 1 << 63, HASHES, dtype=np.uint64)
_STEPS = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xFF51AFD7ED558CCD)]


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(32))


class Words:
    """64-bit hash of each word, cached."""

    def __init__(self) -> None:
        self.cache: dict[str, int] = {}

    def hashes(self, words: list[str]) -> np.ndarray:
        cache = self.cache
        try:
            return np.fromiter((cache[w] for w in words), dtype=np.uint64, count=len(words))
        except KeyError:
            if len(cache) > CACHE:
                cache.clear()
            for w in words:
                if w not in cache:
                    cache[w] = int.from_bytes(hashlib.blake2b(w.encode("utf-8", "replace"), digest_size=8).digest(), "little")
            return np.fromiter((cache[w] for w in words), dtype=np.uint64, count=len(words))


def shingles(text: str | None, words: Words, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes of a text."""
    tokens = (text or "").lower().split()
    if not tokens:
        return np.zeros(0, np.uint64)
    h = words.hashes(tokens)
    size = min(size, len(h))
    n = len(h) - size + 1
    out = np.full(n, size, dtype=np.uint64)
    for k in range(size):
        out = _mixed(out + h[k : k + n] * _STEPS[k % len(_STEPS)])
    return np.unique(out)


def signature(found: np.ndarray) -> np.ndarray:
    """HASHES MinHash values, the top 16 bits of each minimum."""
    least = np.full(HASHES, np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(found), 2048):
        part = found[at : at + 2048]
        for k in range(0, HASHES, 16):
            block = part[None, :] * _MULT[k : k + 16, None] + _ADD[k : k + 16, None]
            np.minimum(least[k : k + 16], block.min(axis=1), out=least[k : k + 16])
    # the multiplier is odd, so low bits of the minimum are as good as random; its top ones are near 0
    return (_mixed(least) >> np.uint64(48)).astype(np.uint16)


def least_matches(threshold: float, tolerance: float, n: int) -> int:
    """Smallest m for which P(similarity >= threshold | m of n match) reaches the tolerance."""
    # 1 - I_t(m + 1, n - m + 1) = P(Binomial(n + 1, t) <= m)
    total = 0.0
    for m in range(n + 1):
        total += comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        if total >= tolerance:
            return m
    return n


def survivors(sigs: np.ndarray, i: np.ndarray, j: np.ndarray, threshold: float, tolerance: float) -> np.ndarray:
    """Mask of the pairs (i, j) whose posterior never falls below the tolerance."""
    alive = np.arange(len(i))
    matched = np.zeros(len(i), np.int32)
    for at in range(0, HASHES, STEP):
        bound = least_matches(threshold, tolerance, at + STEP)
        kept = []
        for k in range(0, len(alive), 16384):
            p = alive[k : k + 16384]
            matched[p] += (sigs[i[p], at : at + STEP] == sigs[j[p], at : at + STEP]).sum(1, dtype=np.int32)
            kept.append(p[matched[p] >= bound])
        alive = np.concatenate(kept) if kept else alive
        if not len(alive):
            break
    mask = np.zeros(len(i), bool)
    mask[alive] = True
    return mask


def forest(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest connected index of each of n nodes."""
    label = np.arange(n)
    while len(i):
        before = label.copy()
        np.minimum.at(label, i, label[j])
        np.minimum.at(label, j, label[i])
        label = label[label]
        if (label == before).all():
            break
    return label


def _pair_index(side: np.ndarray, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of a group: within its one block, or across its two."""
    if same:
        return np.triu_indices(len(side), 1)
    a, b = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    return np.repeat(a, len(b)), np.tile(b, len(a))


def _in_own_block(df: DataFrame, key: str, count: Column, block: int) -> DataFrame:
    """Rows with the number of blocks of their group and their own one."""
    return df.withColumn("_blocks", F.ceil(count / block).cast("int")).withColumn("_own", F.pmod(F.xxhash64(key), F.col("_blocks")).cast("int"))


def in_blocks(df: DataFrame, key: str, count: Column, block: int = BLOCK) -> DataFrame:
    """Rows dealt to their own block alone: the pairs bi = bj of ``in_block_pairs``."""
    return _in_own_block(df, key, count, block).select("*", F.col("_own").alias("bi"), F.col("_own").alias("bj"), F.lit(0).alias("side")).drop("_blocks", "_own")


def in_block_pairs(df: DataFrame, group: list[str], key: str, count: Column, block: int = BLOCK) -> DataFrame:
    """Rows dealt to pairs of blocks: columns bi, bj and side (0 or 1) are added."""
    df = _in_own_block(df, key, count, block)
    df = df.withColumn("_other", F.explode(F.sequence(F.lit(0), F.col("_blocks") - 1)))
    return df.select("*", F.least("_own", "_other").alias("bi"), F.greatest("_own", "_other").alias("bj"), (F.col("_own") > F.col("_other")).cast("int").alias("side")).drop("_blocks", "_own", "_other")


def between_blocks(left: DataFrame, right: DataFrame, key: str, count: Column, other: Column, block: int = BLOCK) -> DataFrame:
    """Rows of two parts of each group dealt to pairs of a block of either; ``count`` and ``other``: rows of the parts. bj is negative."""

    def dealt(df: DataFrame, own: Column, many: Column) -> DataFrame:
        return _in_own_block(df, key, own, block).withColumn("_other", F.explode(F.sequence(F.lit(0), F.ceil(many / block).cast("int") - 1)))

    a = dealt(left, count, other).select("*", F.col("_own").alias("bi"), (-1 - F.col("_other")).alias("bj"), F.lit(0).alias("side"))
    b = dealt(right, other, count).select("*", F.col("_other").alias("bi"), (-1 - F.col("_own")).alias("bj"), F.lit(1).alias("side"))
    return a.unionByName(b).drop("_blocks", "_own", "_other")


def grouped(df: DataFrame, group: list[str]) -> DataFrame:
    """Whole groups, one after the other, in the partitions of the result."""
    return df.repartition(*group).sortWithinPartitions(*group)


def whole_groups(batches: Iterator[pd.DataFrame], group: list[str], least: int = 4096) -> Iterator[tuple[pd.DataFrame, np.ndarray]]:
    """Frames of whole groups and the starts of the groups in them; input sorted by group."""
    held: list[pd.DataFrame] = []
    rows = 0
    for batch in batches:
        if not len(batch):
            continue
        held.append(batch)
        rows += len(batch)
        if rows < least:
            continue
        frame = pd.concat(held, ignore_index=True)
        starts = _starts(frame, group)
        if len(starts) > 1:
            cut = starts[-1]
            yield frame.iloc[:cut], starts[:-1]
            frame = frame.iloc[cut:].reset_index(drop=True)
        held, rows = [frame], len(frame)
    if held:
        frame = pd.concat(held, ignore_index=True)
        yield frame, _starts(frame, group)


def _starts(frame: pd.DataFrame, group: list[str]) -> np.ndarray:
    change = np.zeros(len(frame), bool)
    change[0] = True
    for c in group:
        v = frame[c].to_numpy()
        change[1:] |= v[1:] != v[:-1]
    return np.flatnonzero(change)


def _pairs_of(frame: pd.DataFrame, starts: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs of rows of all groups, at most about a million at once."""
    side, same = frame["side"].to_numpy(), (frame["bi"] == frame["bj"]).to_numpy()
    left, right, n = [], [], 0
    for s, e in zip(starts, [*starts[1:], len(frame)], strict=True):
        i, j = _pair_index(side[s:e], bool(same[s]))
        left.append(i + s)
        right.append(j + s)
        n += len(i)
        if n > 1_000_000:
            yield np.concatenate(left), np.concatenate(right)
            left, right, n = [], [], 0
    if n:
        yield np.concatenate(left), np.concatenate(right)


def _sigs(frame: pd.DataFrame) -> np.ndarray:
    return np.frombuffer(b"".join(frame["sig"]), dtype=np.uint16).reshape(len(frame), HASHES)


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id, th (hash of the raw text), key, n (shingles), sig; key is null without a word."""

    def scan(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = Words()
        for batch in batches:
            keys, sizes, sigs = [], [], []
            for text in batch["text"]:
                found = shingles(text, words)
                sizes.append(len(found))
                if len(found):
                    keys.append(hashlib.blake2b(" ".join(text.lower().split()).encode("utf-8", "replace"), digest_size=16).digest())
                    sigs.append(signature(found).tobytes())
                else:
                    keys.append(None)
                    sigs.append(None)
            yield pd.DataFrame({"doc_id": batch["doc_id"], "th": batch["th"], "key": keys, "n": sizes, "sig": sigs})

    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"), F.xxhash64("text").alias("th"))
    return rows.mapInPandas(scan, "doc_id bigint, th bigint, key binary, n bigint, sig binary")


def _survivor_forest(dealt: DataFrame, threshold: float, tolerance: float) -> DataFrame:
    """Forest edges (a, b) between the roots of pairs of rows (h, bi, bj, side, root, sig) that differ in root and survive the pruning."""

    def prune(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, starts in whole_groups(batches, ["h", "bi", "bj"]):
            sigs = _sigs(frame)
            node, roots = pd.factorize(frame["root"], sort=True)
            every = np.arange(len(roots))
            label = every
            for i, j in _pairs_of(frame, starts):
                apart = label[node[i]] != label[node[j]]
                i, j = i[apart], j[apart]
                alive = survivors(sigs, i, j, threshold, tolerance)
                label = forest(len(roots), np.concatenate([every, node[i[alive]]]), np.concatenate([label, node[j[alive]]]))
            linked = np.flatnonzero(label != every)
            roots = np.asarray(roots)
            yield pd.DataFrame({"a": roots[linked], "b": roots[label[linked]]})

    return grouped(dealt.select("h", "bi", "bj", "side", "root", "sig"), ["h", "bi", "bj"]).mapInPandas(prune, "a binary, b binary")


def _candidates(classes: DataFrame, threshold: float, tolerance: float) -> DataFrame:
    """(node, root): components of the classes that share a band and survive the pruning, written."""
    bands = F.array(*[F.xxhash64(F.lit(b), F.substring("sig", b * ROWS * 2 + 1, ROWS * 2)) for b in range(BANDS)])
    banded = classes.select("key", F.explode(bands).alias("h"))
    shared = banded.groupBy("h").agg(F.count(F.lit(1)).alias("c")).where("c > 1")
    buckets = stage_table(banded.join(shared, "h"), "jaccard-buckets")
    sigs = classes.select("key", "sig")
    within = in_blocks(buckets.join(sigs, "key"), "key", F.col("c")).withColumn("root", F.col("key"))
    found = stage_table(united(_survivor_forest(within, threshold, tolerance)), "jaccard-maybe")
    placed = buckets.where(F.col("c") > BLOCK).join(found.withColumnRenamed("node", "key"), "key", "left").withColumn("root", F.coalesce("root", "key"))
    parts = placed.groupBy("h", "root").agg(F.count(F.lit(1)).alias("n"))
    largest = parts.groupBy("h").agg(F.max(F.struct("n", "root")).alias("most"), F.count(F.lit(1)).alias("k")).where("k > 1")
    apart = stage_table(placed.join(largest, "h").select("h", "key", "root", (F.col("c") - F.col("most.n")).alias("few"), F.col("most.n").alias("many"), (F.col("root") == F.col("most.root")).alias("main")), "jaccard-apart")
    if apart.isEmpty():
        return found
    few, many = apart.where("not main"), apart.where("main")
    dealt = in_block_pairs(few, ["h"], "key", F.col("few")).unionByName(between_blocks(few, many, "key", F.col("few"), F.col("many")))
    more = stage_table(_survivor_forest(dealt.join(sigs, "key"), threshold, tolerance).distinct(), "jaccard-across")
    return stage_table(joined(found, more), "jaccard-maybe")


def _exact(sets: list[np.ndarray], i: np.ndarray, j: np.ndarray, threshold: float) -> np.ndarray:
    """Mask of the pairs whose Jaccard similarity reaches the threshold."""
    sizes = np.array([len(s) for s in sets])
    rows = np.unique(np.concatenate([i, j]))
    if len(rows) > 24 and len(i) > DENSE * len(rows) ** 2 / 4:
        place = np.full(len(sets), -1)
        place[rows] = np.arange(len(rows))
        value, owner = np.concatenate([sets[r] for r in rows]), np.repeat(np.arange(len(rows)), sizes[rows])
        _, column, df = np.unique(value, return_inverse=True, return_counts=True)
        often = df[column] > 1
        column, owner = np.unique(column[often], return_inverse=True)[1], owner[often]
        order = np.argsort(column, kind="stable")
        column, owner = column[order], owner[order]
        inter = np.zeros((len(rows), len(rows)), np.float32)
        width = column[-1] + 1 if len(column) else 0
        for at in range(0, width, 4096):
            lo, hi = np.searchsorted(column, [at, at + 4096])
            slab = np.zeros((len(rows), 4096), np.float32)
            slab[owner[lo:hi], column[lo:hi] - at] = 1
            inter += slab @ slab.T
        shared = inter[place[i], place[j]].astype(np.int64)
    else:
        shared = np.array([len(np.intersect1d(sets[a], sets[b], assume_unique=True)) if min(sizes[a], sizes[b]) >= threshold * max(sizes[a], sizes[b]) else 0 for a, b in zip(i, j, strict=True)], dtype=np.int64)
    return shared >= threshold * (sizes[i] + sizes[j] - shared) - 1e-9


def _verified(docs: DataFrame, classes: DataFrame, maybe: DataFrame, threshold: float, tolerance: float) -> DataFrame:
    """(key, links, root): verified links of each class in one block pair, and its forest root there."""
    sizes = maybe.groupBy("root").agg(F.count(F.lit(1)).alias("c"))
    members = classes.join(maybe.join(sizes, "root"), F.col("key") == F.col("node")).select("key", "doc_id", "th", "m", "sig", "root", "c")
    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"), F.xxhash64("text").alias("th"))
    # one document a class: its first id and text hash name it
    same = (texts["th"] == members["th"]) & (F.coalesce(texts["doc_id"], F.lit(0)) == F.coalesce(members["doc_id"], F.lit(0))) & (texts["doc_id"].isNull() == members["doc_id"].isNull())
    found = texts.join(members, same).select("root", "c", "key", "m", "sig", "text")

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        words = Words()
        for batch in batches:
            batch["sh"] = [shingles(t, words).tobytes() for t in batch["text"]]
            yield batch[["root", "c", "key", "m", "sig", "sh"]]

    sets = found.mapInPandas(cut, "root binary, c bigint, key binary, m bigint, sig binary, sh binary")
    dealt = in_block_pairs(sets, ["root"], "key", F.col("c")).select("root", "bi", "bj", "side", "key", "m", "sig", "sh")

    def verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame, starts in whole_groups(batches, ["root", "bi", "bj"], 512):
            # rows of one key are copies of one document (repeated rows): the first stands for them
            keys = frame["key"].to_numpy()
            sigs, weight = _sigs(frame), frame["m"].to_numpy()
            sets_ = [np.frombuffer(b, dtype=np.uint64) for b in frame["sh"]]
            links, label = np.zeros(len(frame), np.int64), np.arange(len(frame))
            ends = [*starts[1:], len(frame)]
            side, same_block = frame["side"].to_numpy(), (frame["bi"] == frame["bj"]).to_numpy()
            for s, e in zip(starts, ends, strict=True):
                _, once = np.unique(np.array([bytes(k).hex() for k in keys[s:e]]), return_index=True)
                once = np.sort(once)
                i, j = _pair_index(side[s:e][once], bool(same_block[s]))
                i, j = once[i] + s, once[j] + s
                alive = survivors(sigs, i, j, threshold, tolerance)
                i, j = i[alive], j[alive]
                if not len(i):
                    continue
                real = _exact(sets_[s:e], i - s, j - s, threshold)
                i, j = i[real], j[real]
                np.add.at(links, i, weight[j])
                np.add.at(links, j, weight[i])
                label[s:e] = forest(e - s, i - s, j - s) + s
            some = np.flatnonzero(links)
            yield pd.DataFrame({"key": keys[some], "links": links[some], "root": keys[label[some]]})

    return grouped(dealt, ["root", "bi", "bj"]).mapInPandas(verify, "key binary, links bigint, root binary")


def labelled(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """doc_id, th, key, n_links, component_id, chosen (doc_id, th of the one document that stands for the group)."""
    marks = stage_table(fingerprint(docs), "jaccard-marks")
    some = marks.where(F.col("key").isNotNull())
    first = F.min(F.struct(F.col("doc_id").isNull().alias("no"), "doc_id", "th"))
    classes = some.groupBy("key").agg(first.alias("f"), F.count(F.lit(1)).alias("m"), F.first("sig").alias("sig"))
    classes = stage_table(classes.select("key", F.col("f.doc_id").alias("doc_id"), F.col("f.th").alias("th"), "m", "sig", "f"), "jaccard-classes")
    maybe = _candidates(classes, threshold, tolerance)
    parts = stage_table(_verified(docs, classes, maybe, threshold, tolerance), "jaccard-links")
    linked = united(parts.select(F.col("key").alias("a"), F.col("root").alias("b")))
    counts = parts.groupBy("key").agg(F.sum("links").alias("links"))
    members = classes.select("key", "f").join(linked, F.col("key") == F.col("node"))
    chosen = members.groupBy("root").agg(F.min("f").alias("chosen"))
    found = members.join(chosen, "root").join(counts, "key").select("key", "chosen", "links")
    per_class = classes.select("key", "f", "m").join(found, "key", "left").select(
        F.col("key").alias("of"), F.coalesce("chosen", "f").alias("chosen"), (F.coalesce("links", F.lit(0)) + F.col("m") - 1).alias("n_links")
    )
    placed = marks.select("doc_id", "th", "key").join(per_class, F.col("key") == F.col("of"), "left")
    component = F.when(F.col("key").isNull(), F.col("doc_id")).otherwise(F.col("chosen.doc_id"))
    return placed.select("doc_id", "th", "key", F.coalesce("n_links", F.lit(0)).cast("bigint").alias("n_links"), component.alias("component_id"), "chosen")


def join(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """One row per document: doc_id, n_links, component_id, kept.

    ``n_links`` counts the other documents at least as similar as the threshold,
    copies included; ``component_id`` is the smallest id reachable by links;
    ``kept`` marks the document of each component that has it.
    """
    rows = labelled(docs, threshold, tolerance)
    return rows.select("doc_id", "n_links", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(False)).alias("kept"))


def one_of_each(docs: DataFrame, threshold: float = THRESHOLD, tolerance: float = TOLERANCE) -> DataFrame:
    """One document of each group of near copies and all others, with their columns as they are.

    Rows without a word stay.  Rows that repeat the chosen id and text count as one.
    """
    rows = labelled(docs, threshold, tolerance)
    free = F.col("key").isNull()
    chosen = rows.where(free | ((F.col("th") == F.col("chosen.th")) & F.col("doc_id").eqNullSafe(F.col("chosen.doc_id"))))
    names = chosen.select(F.coalesce("doc_id", F.lit(0)).alias("_id"), F.col("doc_id").isNull().alias("_no"), F.col("th").alias("_th"), free.alias("_free")).distinct()
    doc_id = F.col("doc_id").cast("bigint")
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.coalesce(doc_id, F.lit(0)).alias("_id"), doc_id.isNull().alias("_no"), F.xxhash64(F.col("text").cast("string")).alias("_th"))
    same = ["_id", "_no", "_th"]
    kept = packed.join(names, same).withColumn("_n", F.row_number().over(Window.partitionBy(*same).orderBy("_free"))).where("_free or _n = 1")
    return kept.select(*[F.col("row")[c].alias(c) for c in docs.columns])


def op2_jaccard_join(spark, sf_dir):
    """Near-duplicate links of all documents."""
    return join(spark.read.parquet(f"{sf_dir}/documents.parquet"))
