"""Benchmark decontamination by template windows.

Texts are canonicalised to templates: numbers become <num>, units after a number
<unit>, title-case words inside a sentence and common given names <name> (a run
of names is one), all else lower case without punctuation.  Windows of
``WINDOW`` template tokens with at least ``LITERALS`` literal ones are hashed and
joined with those of the benchmark items.  Matching windows of a document are
chained to occurrences of an item, rising in the document and in the item, so an
item may repeat its own windows; an occurrence counts when it covers
``COVERAGE`` of the item's windows and its slots are consistent: a value of the
item always stands where one value stands in the document.  A question whose
numbers and names were exchanged is thus caught, one that merely has its shape
is not.

The item index is broadcast in blocks of at most ``BLOCK_WINDOWS`` windows; a
larger benchmark takes one pass over the documents a block, so what is broadcast
never grows with the data.  Documents are read whole, row by row, unshuffled.

An item of a single window is indexed as it reads at the start of a sentence and
inside one.  An item without a window of ``LITERALS`` literal tokens (short, or
mostly numbers and names) says too little as a template: it is matched by its
exact words, values included, if it has ``EXACT`` of them or more.

Defined cases: null and empty texts match nothing, on either side; an item too
short for a window is one window of all its tokens; items of fewer than
``EXACT`` words that are no window match nothing; repeated rows are judged each;
repeated items match each; null item ids stay null; empty tables give no rows;
extra columns are ignored or kept.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WINDOW = 8
LITERALS = 4
COVERAGE = 0.5
CONSISTENT = 0.8
EXACT = 3
BLOCK_WINDOWS = 1_000_000
CACHE = 500_000

#: Units that may follow a number.
UNITS = frozenset("mm cm m km in inch inches ft foot feet yd yard yards mi mile miles mg g kg t lb lbs oz pound pounds ml l liter liters litre litres gallon gallons s sec second seconds min minute minutes h hour hours day days week weeks month months year years % percent degrees celsius fahrenheit usd eur gbp dollar dollars euro euros cent cents kmh mph kwh watt watts volt volts".split())
#: Number words.
NUMBER_WORDS = frozenset("zero one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty thirty forty fifty sixty seventy eighty ninety hundred thousand million".split())
#: Common given names, taken as names also at the start of a sentence.
GIVEN = frozenset("alice anna bob carl carlos carol charlie david diana emma eric eve frank george grace hannah henry ivan jack james jane john julia karen kate laura linda lisa lucas lucy maria mark mary michael mike nina olivia oscar paul peter rachel robert sam samuel sara sarah sofia sophie steve susan thomas tim tom victor william".split())

_NUMBER = re.compile(r"[+-]?\d+(?:[.,:/]\d+)*")
_GLUED = re.compile(r"(\d)([A-Za-z%]+)(?![A-Za-z0-9])")
_EDGE = ".,;:!?\"'()[]{}<>|*#$€£&_=+/\\~`«»“”„…–—-"
_ENDS = frozenset(".!?:")
_UNKNOWN = 0x3D4D51C2D82B14B1
_NUM, _UNIT, _NAME = np.uint64(0x51ED270B9F1B3A01), np.uint64(0x7C3A1F0E44D2B903), np.uint64(0x2B8E1C5D90A7F605)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))


def _word_hash(word: str) -> int:
    return int.from_bytes(hashlib.blake2b(word.encode("utf-8", "replace"), digest_size=8).digest(), "little")


class Plain:
    """Raw token -> hash of its lower-cased core; cached."""

    def __init__(self) -> None:
        self.cache: dict[str, int] = {}

    def codes(self, tokens: list[str]) -> np.ndarray:
        """Codes of the tokens; 0 for those without a core."""
        if len(self.cache) > CACHE:
            self.cache.clear()
        for t in set(tokens).difference(self.cache):
            core = t.strip(_EDGE).lower()
            self.cache[t] = (_word_hash(core) | 1) if core else 0
        return np.fromiter((self.cache[t] for t in tokens), dtype=np.uint64, count=len(tokens))


def exact_hashes(codes: np.ndarray, size: int) -> np.ndarray:
    """Hash of every run of ``size`` codes, from prefix sums whatever the size."""
    if len(codes) < size:
        return np.zeros(0, np.uint64)
    place = np.arange(len(codes), dtype=np.uint64)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(codes * _BASE**place, dtype=np.uint64)])
    return (total[size:] - total[:-size]) * _INVERSE ** place[: len(codes) - size + 1]


class Canon:
    """Raw token -> (code in a sentence, code at its start, code after a number, ends a sentence); cached."""

    def __init__(self, known: dict[str, int] | None = None) -> None:
        """``known``: the items' words; any other word stands as one unknown that no window holds."""
        self.cache: dict[str, int] = {}
        self.table = np.zeros((1024, 3), np.uint64)
        self.ends = np.zeros(1024, bool)
        self.known = known
        self.words: dict[str, int] = {}
        self.plain = Plain()

    def row(self, token: str) -> tuple[int, int, int, bool]:
        if token.isalpha():
            core, ends = token, False
        else:
            ends = token.rstrip("\"')]*#$%&»”")[-1:] in _ENDS
            core = token.strip(_EDGE)
            if not core:
                return (0, 0, int(_UNIT), False) if token == "%" else (0, 0, 0, ends)
            if not core.isalpha() and _NUMBER.fullmatch(core.rstrip("%")):
                return int(_NUM), int(_NUM), int(_NUM), ends
        low = core.lower()
        if low in NUMBER_WORDS:
            return int(_NUM), int(_NUM), int(_NUM), ends
        if self.known is None:
            plain = self.words[low] = _word_hash(low)
        else:
            plain = self.known.get(low, _UNKNOWN)
        titled = core is not low and core[0].isupper() and len(core) > 1 and core[1:].islower()
        if titled and low in GIVEN:
            return int(_NAME), int(_NAME), int(_NAME), ends
        inside = int(_NAME) if titled else plain
        return inside, plain, int(_UNIT) if low in UNITS else inside, ends

    def ids(self, tokens: list[str]) -> np.ndarray:
        cache = self.cache
        try:
            return np.fromiter((cache[t] for t in tokens), dtype=np.int64, count=len(tokens))
        except KeyError:
            if len(cache) > CACHE:
                cache.clear()
            for t in tokens:
                if t not in cache:
                    n = len(cache)
                    if n == len(self.ends):
                        self.table = np.concatenate([self.table, np.zeros_like(self.table)])
                        self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
                    inside, first, after, self.ends[n] = self.row(t)
                    self.table[n] = inside, first, after
                    cache[t] = n
            return np.fromiter((cache[t] for t in tokens), dtype=np.int64, count=len(tokens))


def template(text: str | None, canon: Canon, begins: bool = True) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """(codes, index of the raw token, raw tokens) of the canonical text; ``begins``: its first token starts a sentence."""
    text = text or ""
    if _GLUED.search(text):
        text = _GLUED.sub(r"\1 \2", text)
    tokens = text.split()
    if not tokens:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), tokens
    ids = canon.ids(tokens)
    three, ends = canon.table[ids], canon.ends[ids]
    start = np.concatenate([[begins], ends[:-1]])
    codes = np.where(start, three[:, 1], three[:, 0])
    number = codes == _NUM
    follows = np.concatenate([[False], number[:-1]])
    codes = np.where(follows, three[:, 2], codes)
    again = (codes == _NAME) & np.concatenate([[False], codes[:-1] == _NAME])
    keep = np.flatnonzero((codes != 0) & ~again)
    return codes[keep], keep, tokens


def window_hashes(codes: np.ndarray, size: int) -> np.ndarray:
    """Hash of every window of ``size`` tokens; 0 where too few are literal."""
    n = len(codes) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    h = np.full(n, size, dtype=np.uint64)
    for k in range(size):
        h = (h ^ (h >> np.uint64(31))) * _BASE + codes[k : n + k]
    h ^= h >> np.uint64(32)
    literal = ((codes != _NUM) & (codes != _UNIT) & (codes != _NAME)).astype(np.int32)
    total = np.concatenate([[0], np.cumsum(literal)])
    h[total[size:] - total[:-size] < LITERALS] = 0
    return h


def chains(pairs: list[tuple[int, int]], gap: int) -> tuple[np.ndarray, np.ndarray]:
    """(length, hit before or -1) of the longest chain that ends in each hit.

    ``pairs``: (document position, item window), sorted.  A chain rises in both,
    steps over at most ``gap`` positions and, of equal lengths, takes the nearest
    window before; an item window that repeats thus stays in its alignment.
    """
    score, before = np.ones(len(pairs), np.int64), np.full(len(pairs), -1, np.int64)
    if all(a[0] < b[0] and a[1] < b[1] for a, b in zip(pairs, pairs[1:])):
        return np.arange(1, len(pairs) + 1), np.arange(-1, len(pairs) - 1)
    # slot k + 1: the latest hit of window k; slot 0: none
    slots = max(k for _, k in pairs) + 2
    place, best, last, hit = np.arange(slots), np.zeros(slots, np.int64), np.full(slots, -gap - 1), np.full(slots, -1, np.int64)
    begin = 0
    while begin < len(pairs):
        i, end = pairs[begin][0], begin + 1
        while end < len(pairs) and pairs[end][0] == i:
            end += 1
        live = np.where(last >= i - gap, best, 0)
        most = np.maximum.accumulate(live)
        source = np.maximum.accumulate(np.where((live == most) & (live > 0), place, 0))
        ks = np.fromiter((k for _, k in pairs[begin:end]), np.int64, end - begin)
        score[begin:end] = most[ks] + 1
        before[begin:end] = np.where(most[ks] > 0, hit[source[ks]], -1)
        best[ks + 1], last[ks + 1], hit[ks + 1] = score[begin:end], i, np.arange(begin, end)
        begin = end
    return score, before


@dataclass
class Index:
    """Windows of one block of items."""

    places: dict[int, list[tuple[int, int]]] = field(default_factory=lambda: defaultdict(list))
    items: list[tuple[int | None, int, int]] = field(default_factory=list)  # id, windows, size
    codes: list[np.ndarray] = field(default_factory=list)
    values: list[list[str]] = field(default_factory=list)
    sizes: set[int] = field(default_factory=set)
    windows: int = 0

    exact: dict[int, list[int]] = field(default_factory=lambda: defaultdict(list))
    exact_codes: dict[int, np.ndarray] = field(default_factory=dict)

    def add(self, item_id: int | None, text: str | None, canon: Canon) -> None:
        codes, at, raw = template(text, canon)
        found = self._add(item_id, codes, at, raw)
        if found == 1:
            inside, at, raw = template(text, canon, begins=False)
            if not np.array_equal(inside, codes):
                self._add(item_id, inside, at, raw)
        if not found:
            plain = canon.plain.codes(raw)
            plain = plain[plain != 0]
            if len(plain) >= EXACT:
                self.exact[int(exact_hashes(plain, len(plain))[0])].append(len(self.items))
                self.exact_codes[len(self.items)] = plain
                self.items.append((item_id, 1, len(plain)))
                self.codes.append(codes)
                self.values.append([])
                self.windows += 1

    def _add(self, item_id: int | None, codes: np.ndarray, at: np.ndarray, raw: list[str]) -> int:
        """Index the windows of a template; returns how many there are."""
        size = min(WINDOW, len(codes))
        hashes = window_hashes(codes, size) if size >= LITERALS else []
        found = [(int(h), k) for k, h in enumerate(hashes) if h]
        if found:
            n = len(self.items)
            self.items.append((item_id, len(found), size))
            self.codes.append(codes)
            self.values.append([raw[i].strip(_EDGE).lower() for i in at])
            self.sizes.add(size)
            for h, k in found:
                self.places[h].append((n, k))
            self.windows += len(found)
        return len(found)

    def sealed(self, known: dict[str, int]) -> Index:
        bits = max(16, (max(1, len(self.places)) * 16).bit_length())
        self.shift = np.uint64(64 - bits)
        self.filter = np.zeros(1 << bits, bool)
        keys = np.fromiter(self.places, dtype=np.uint64, count=len(self.places))
        self.filter[(keys * _BASE) >> self.shift] = True
        self.places = dict(self.places)
        self.exact = dict(self.exact)
        self.exact_keys = np.fromiter(self.exact, dtype=np.uint64, count=len(self.exact))
        self.known = dict(known)
        return self

    def matches(self, text: str | None, canon: Canon) -> list[tuple[int, int, int, int, int]]:
        """(item number, windows matched, first raw token, last raw token + 1, slots) of accepted occurrences."""
        codes, at, raw = template(text, canon)
        hits: dict[int, list[tuple[int, int]]] = defaultdict(list)
        for size in self.sizes:
            h = window_hashes(codes, size)
            for i in np.flatnonzero(self.filter[(h * _BASE) >> self.shift]).tolist():
                for item, k in self.places.get(int(h[i]), ()):
                    if self.items[item][2] == size:
                        hits[item].append((i, k))
        found = [got for item, pairs in hits.items() for got in self._occurrences(item, pairs, codes, at, raw)]
        return found + self._verbatim(raw, canon) if self.exact else found

    def _verbatim(self, raw: list[str], canon: Canon) -> list[tuple[int, int, int, int, int]]:
        """Occurrences of the items that are matched word by word; those of one item do not overlap."""
        plain, out, done = canon.plain.codes(raw), [], {}
        at = np.flatnonzero(plain)
        plain = plain[at]
        for size in {len(c) for c in self.exact_codes.values()}:
            h = exact_hashes(plain, size)
            for i in np.flatnonzero(np.isin(h, self.exact_keys)).tolist():
                for item in self.exact[int(h[i])]:
                    if i >= done.get(item, 0) and np.array_equal(self.exact_codes[item], plain[i : i + size]):
                        done[item] = i + size
                        out.append((item, 1, int(at[i]), int(at[i + size - 1]) + 1, 0))
        return out

    def _occurrences(self, item: int, pairs: list[tuple[int, int]], codes: np.ndarray, at: np.ndarray, raw: list[str]) -> list[tuple[int, int, int, int, int]]:
        """Accepted occurrences of one item, by place; ``pairs``: its (document position, item window) hits."""
        need, gap = COVERAGE * self.items[item][1], len(self.codes[item])
        pairs.sort()
        out, begin = [], 0
        for end in range(1, len(pairs) + 1):
            # a gap longer than the item starts a new occurrence
            if end < len(pairs) and pairs[end][0] - pairs[end - 1][0] <= gap:
                continue
            part, begin = pairs[begin:end], end
            if len({k for _, k in part}) < need:
                continue
            zero = part[0][0]
            taken = np.zeros(part[-1][0] - zero + 1, bool)

            def take(chain: list[tuple[int, int]]) -> None:
                got = self._accept(item, chain, codes, at, raw)
                if got:
                    out.append(got)
                    taken[chain[0][0] - zero : chain[-1][0] - zero + 1] = True  # noqa: B023

            score, before = chains(part, gap)
            tried = np.zeros(len(part), bool)
            for n in np.argsort(-score, kind="stable").tolist():
                if score[n] < need:
                    break
                if tried[n] or taken[part[n][0] - zero]:
                    continue
                chain = []
                while n >= 0 and not taken[part[n][0] - zero]:
                    chain.append(part[n])
                    tried[n] = True
                    n = before[n]
                take(chain[::-1])
            # a chain of inconsistent slots may hide a consistent one of a single alignment
            lines: dict[int, list[tuple[int, int]]] = defaultdict(list)
            for i, k in part:
                if not taken[i - zero]:
                    lines[i - k].append((i, k))
            for line in sorted(lines.values(), key=len, reverse=True):
                if len(line) < need:
                    break
                if not taken[line[0][0] - zero : line[-1][0] - zero + 1].any():
                    take(line)
        return sorted(out, key=lambda got: got[2])

    def _accept(self, item: int, pairs: list[tuple[int, int]], codes: np.ndarray, at: np.ndarray, raw: list[str]):
        _, windows, size = self.items[item]
        covered = len({k for _, k in pairs})
        if covered < COVERAGE * windows:
            return None
        stands: dict[tuple[int, str], set[str]] = defaultdict(set)
        for i, k in pairs:
            for d in range(size):
                kind = self.codes[item][k + d]
                if kind == _NUM or kind == _NAME or kind == _UNIT:
                    stands[int(kind), self.values[item][k + d]].add(raw[at[i + d]].strip(_EDGE).lower())
        if stands and sum(len(v) == 1 for v in stands.values()) < CONSISTENT * len(stands):
            return None
        return item, covered, int(at[pairs[0][0]]), int(at[pairs[-1][0] + size - 1]) + 1, len(stands)


def indexes(benchmark: DataFrame) -> Iterator[Index]:
    """Blocks of the item index, streamed over the driver."""
    canon, block = Canon(), Index()
    for row in benchmark.select("item_id", "text").toLocalIterator():
        block.add(row[0], row[1], canon)
        if block.windows >= BLOCK_WINDOWS:
            yield block.sealed(canon.words)
            canon, block = Canon(), Index()  # the words of a block are its own
    yield block.sealed(canon.words)


def matches(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """doc_id, item_id, windows, matched, coverage, slots, start, end (raw tokens) of every occurrence."""
    spark, out = docs.sparkSession, None
    for index in indexes(benchmark):
        shared = spark.sparkContext.broadcast(index)

        def find(batches: Iterator[pd.DataFrame], shared=shared) -> Iterator[pd.DataFrame]:
            block, canon = shared.value, Canon(shared.value.known)
            for batch in batches:
                rows = [(doc, block.items[item][0], block.items[item][1], covered, slots, start, end) for doc, text in zip(batch["doc_id"], batch["text"], strict=True) for item, covered, start, end, slots in block.matches(text, canon)]
                frame = pd.DataFrame(rows, columns=["doc_id", "item_id", "windows", "matched", "slots", "start", "end"])
                yield frame.astype({"doc_id": "Int64", "item_id": "Int64", "windows": "int64", "matched": "int64", "slots": "int64", "start": "int64", "end": "int64"})

        part = docs.select(F.col("doc_id").cast("bigint"), "text").mapInPandas(find, "doc_id bigint, item_id bigint, windows bigint, matched bigint, slots bigint, start bigint, end bigint")
        out = part if out is None else out.unionByName(part)
    return out.withColumn("coverage", F.col("matched") / F.col("windows"))


def _clear(shared):
    """Pandas UDF: text -> holds no item of the shared index."""

    @F.pandas_udf("boolean")
    def clear(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        block, canon = shared.value, Canon(shared.value.known)
        for texts in batches:
            yield pd.Series([not block.matches(t, canon) for t in texts], dtype=bool)

    return clear


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents without an occurrence of any item, all columns as they are."""
    for index in indexes(benchmark):
        docs = docs.where(_clear(docs.sparkSession.sparkContext.broadcast(index))("text"))
    return docs


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Contaminated documents: one row for each (document, benchmark item)."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet")
    found = matches(docs, benchmark).groupBy("doc_id", "item_id")
    return found.agg(F.count(F.lit(1)).alias("occurrences"), F.max("matched").alias("matched"), F.max("coverage").alias("coverage"))
