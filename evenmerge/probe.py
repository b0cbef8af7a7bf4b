"""Direct access to the i-th row of a run.  Each key asked for is one look-up."""

from __future__ import annotations

from collections.abc import Iterable
from typing import Protocol

from pyspark import StorageLevel
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from evenmerge.counters import CostCounters
from evenmerge.runs import FENCE, RunSet

#: Requests of one job at most; more take several jobs, so the broadcast stays bounded.
REQUESTS = 200_000
#: Rows that :meth:`MemoryProbe.of` brings to the driver at most, and keys of a list where they stay spread.
COLLECTED, PACK = 200_000, 1024
#: Rows of the level that a search reads whole: so many of each run, within these ends.
LEAST_ROWS, ROWS_OF_A_RUN, MOST_ROWS = 8_000, 64, 50_000


class Probe(Protocol):
    counters: CostCounters

    def fetch(self, wanted: Iterable[tuple[int, int]]) -> dict[tuple[int, int], tuple]: ...


class MemoryProbe:
    """Runs held as lists of comparable keys."""

    def __init__(self, runs: dict[int, list]) -> None:
        self.runs, self.counters = runs, CostCounters()

    @staticmethod
    def of(runs: RunSet, most: int = COLLECTED) -> MemoryProbe | SpreadMemoryProbe:
        """Collect a small run set; the lists of a larger one stay in the executors' memory."""
        if runs.total > most:
            return SpreadMemoryProbe(runs)
        lists: dict[int, list] = {r: [None] * n for r, n in runs.sizes.items()}
        for row in runs.keyed().collect():
            lists[row["run_id"]][row["pos"] - 1] = runs.key.value(row)
        return MemoryProbe(lists)

    def fetch(self, wanted: Iterable[tuple[int, int]]) -> dict[tuple[int, int], tuple]:
        wanted = set(wanted)
        self.counters.jobs += 1
        return {(r, p): self.runs[r][p - 1] for r, p in wanted}


class SpreadMemoryProbe:
    """Runs held as lists of ``PACK`` keys each, in the memory of the executors.

    Every ``top``-th key, ``MOST_ROWS`` at most, comes to the driver once.  Look-ups
    between those bring single keys, and look-ups inside a list the whole list.
    """

    def __init__(self, runs: RunSet, pack: int = PACK) -> None:
        self.runs, self.counters, self.known, self.pack, self.top = runs, CostCounters(), {}, pack, pack
        while runs.total // self.top > MOST_ROWS:
            self.top *= 2
        place = F.struct("pos", *runs.key.names)
        block = F.floor((F.col("pos") - 1) / pack).cast("bigint")
        self.lists = runs.keyed().groupBy("run_id", block.alias("block")).agg(F.sort_array(F.collect_list(place)).alias("keys")).persist(StorageLevel.MEMORY_AND_DISK)
        self.whole = False

    def _take(self, rows) -> None:
        self.counters.jobs += 1
        for row in rows.collect():
            for x in row["keys"]:
                self.known[(row["run_id"], x["pos"])] = self.runs.key.value(x)

    def fetch(self, wanted: Iterable[tuple[int, int]]) -> dict[tuple[int, int], tuple]:
        wanted, last = set(wanted), F.slice("keys", -1, 1).alias("keys")
        if not self.whole:
            self._take(self.lists.where((F.col("block") + 1) * self.pack % self.top == 0).where(F.size("keys") == self.pack).select("run_id", last))
            self.whole = True
        for ends in (True, False):
            new = sorted({(r, (p - 1) // self.pack) for r, p in wanted if (r, p) not in self.known and (p % self.pack == 0) == ends})
            for at in range(0, len(new), REQUESTS):
                asked = self.runs.spark.createDataFrame(new[at : at + REQUESTS], "run_id int, block bigint")
                found = self.lists.join(F.broadcast(asked), ["run_id", "block"])  # at most REQUESTS rows
                self._take(found.select("run_id", last if ends else "keys"))
        return {w: self.known[w] for w in wanted}

    def release(self) -> None:
        self.lists.unpersist()


class TableProbe:
    """Look-ups by a join of the requests with the runs; only key columns are read."""

    def __init__(self, runs: RunSet) -> None:
        self.runs, self.counters, self.known = runs, CostCounters(), {}

    def rows(self):
        return self.runs.keyed()

    def fetch(self, wanted: Iterable[tuple[int, int]]) -> dict[tuple[int, int], tuple]:
        wanted = set(wanted)
        new = sorted(w for w in wanted if w not in self.known)
        spark = self.runs.spark
        for at in range(0, len(new), REQUESTS):
            asked = spark.createDataFrame(new[at : at + REQUESTS], "run_id int, pos bigint")
            found = self.rows().join(F.broadcast(asked), ["run_id", "pos"])  # at most REQUESTS rows
            self.counters.jobs += 1
            for row in found.collect():
                self.known[(row["run_id"], row["pos"])] = self.runs.key.value(row)
        return {w: self.known[w] for w in wanted}


class BlockProbe(TableProbe):
    """Look-ups by stride levels: a coarse level is read whole once, finer ones in blocks around what is asked.

    The coarsest level is the finest one of at most ``budget`` rows (by default some of
    each run); each level after it is ``every`` times finer.  Stored runs have the powers of ``every`` as fences
    and levels.  A position is found in the coarsest level that has it.  The
    coarsest level is one job; in others a job reads the rows within ``REACH``
    strides of the asked ones, by ranges of (run, position) that prune files, row
    groups and pages.  A search takes about a job a level, and one more where a
    correction leaves its blocks.
    """

    REACH = 192
    #: Ranges of one filter; more ranges meet the rows in a join of blocks.
    RANGES = 256
    #: Ranges that are named one by one to the scan.
    PRUNED = 12

    def __init__(self, runs: RunSet, every: int = FENCE, budget: int | None = None) -> None:
        super().__init__(runs)
        self.every, self.whole = every, False
        budget = budget or min(MOST_ROWS, max(LEAST_ROWS, ROWS_OF_A_RUN * len(runs.sizes)))
        first, step = 1, every if self.by_powers() else 2
        while runs.total // first > budget:
            first *= step
        self.levels = [first]
        while self.levels[-1] > 1:
            self.levels.append(max(1, self.levels[-1] // every))

    def by_powers(self) -> bool:
        """Whether levels are the powers of ``every``."""
        return self.runs.path is not None

    def _stride(self, pos: int) -> int:
        return next(s for s in self.levels if pos % s == 0)

    def rows_of(self, stride: int):
        return self.runs.level(stride)

    def fetch(self, wanted: Iterable[tuple[int, int]]) -> dict[tuple[int, int], tuple]:
        wanted = set(wanted)
        levels: dict[int, list[tuple[int, int]]] = {}
        for w in wanted:
            if w not in self.known:
                levels.setdefault(self._stride(w[1]), []).append(w)
        for stride, asked in levels.items():
            if stride == self.levels[0]:
                if not self.whole:
                    self._take(self.rows_of(stride))
                    self.whole = True
            else:
                self._near(stride, asked)
        return {w: self.known[w] for w in wanted}

    def _near(self, stride: int, asked: list[tuple[int, int]]) -> None:
        ranges: list[list[int]] = []
        for run, pos in sorted(asked):
            low, high = pos - self.REACH * stride, pos + self.REACH * stride
            if ranges and ranges[-1][0] == run and low <= ranges[-1][2]:
                ranges[-1][2] = max(high, ranges[-1][2])
            else:
                ranges.append([run, low, high])
        rows = self.rows_of(stride)
        if len(ranges) <= self.RANGES:
            held: dict[int, list] = {}
            for run, low, high in ranges:
                held.setdefault(run, []).append(F.struct(F.lit(low).cast("bigint").alias("low"), F.lit(high).cast("bigint").alias("high")))
            own = F.create_map(*[x for run, spans in held.items() for x in (F.lit(run), F.array(*spans))])[F.col("run_id")]
            near = F.exists(own, lambda s: (F.col("pos") >= s["low"]) & (F.col("pos") <= s["high"]))
            self._take(rows.where(self._coarse(ranges)).where(near))
            return
        width = self.REACH * stride
        blocks = sorted({(run, b) for run, low, high in ranges for b in range(max(0, low) // width, high // width + 1)})
        for at in range(0, len(blocks), REQUESTS):
            wanted = self.runs.spark.createDataFrame(blocks[at : at + REQUESTS], "run_id int, block bigint")
            numbered = rows.withColumn("block", F.floor(F.col("pos") / width).cast("bigint"))
            self._take(numbered.join(F.broadcast(wanted), ["run_id", "block"]))  # at most REQUESTS rows

    def _coarse(self, ranges: list[list[int]]):
        """A filter of a few literals that files, row groups and pages are pruned by: neighbouring ranges as one."""
        wide = [list(r) for r in ranges]
        while len(wide) > self.PRUNED and any(a[0] == b[0] for a, b in zip(wide, wide[1:])):
            k = min((k for k in range(len(wide) - 1) if wide[k][0] == wide[k + 1][0]), key=lambda k: wide[k + 1][1] - wide[k][2])
            wide[k : k + 2] = [[wide[k][0], wide[k][1], wide[k + 1][2]]]
        if len(wide) > self.PRUNED:
            return F.col("run_id").isin(sorted({r[0] for r in ranges}))
        out = F.lit(False)
        for run, low, high in wide:
            out = out | ((F.col("run_id") == run) & (F.col("pos") >= low) & (F.col("pos") <= high))
        return out

    def _take(self, rows) -> None:
        self.counters.jobs += 1
        for row in rows.collect():
            self.known[(row["run_id"], row["pos"])] = self.runs.key.value(row)


class RowIndexProbe(BlockProbe):
    """Addresses rows of stored runs by the files' row index; one file a run."""

    def __init__(self, runs: RunSet, **more) -> None:
        super().__init__(runs, **more)
        if not runs.path:
            raise ValueError("row index look-ups need stored runs")
        files = runs.df.select("run_id", F.input_file_name().alias("f")).distinct().groupBy("run_id").count().where("count > 1").count()
        if files:
            raise ValueError("a run is spread over several files")

    def rows_of(self, stride: int):
        base = self.runs.df.select("run_id", "_metadata.row_index", *self.runs.key.names)
        rows = base.withColumn("pos", F.col("row_index") + 1).drop("row_index")
        return rows if stride == 1 else rows.where(F.col("pos") % stride == 0)


class FenceIndexProbe(BlockProbe):
    """A table of every ``every``-th row is kept; other rows are found in the block around the nearest fence."""

    def __init__(self, runs: RunSet, every: int = 64, budget: int | None = None) -> None:
        super().__init__(runs, every, budget)
        self.fences = runs.keyed().where(F.col("pos") % every == 0).persist()

    def by_powers(self) -> bool:
        return True

    def rows_of(self, stride: int):
        return self.runs.level(1) if stride == 1 else self.fences.where(F.col("pos") % stride == 0)

    def release(self) -> None:
        self.fences.unpersist()


class AverageSizeProbe(TableProbe):
    """Variable-length rows, in pages: the page of a position is estimated from the run's average row size.

    Rows are kept with the page they begin in.  A look-up reads the estimated page
    and its neighbours; where the row is not there (``misses``) the bounds of the
    page that was read say which way to go, in steps that double.
    """

    def __init__(self, runs: RunSet, size_col: str, page_bytes: int = 8192) -> None:
        super().__init__(runs)
        self.page_bytes, self.misses = page_bytes, 0
        before = W.partitionBy("run_id").orderBy("pos").rowsBetween(W.unboundedPreceding, -1)
        begin = F.coalesce(F.sum(F.coalesce(F.col(size_col), F.lit(0))).over(before), F.lit(0))
        self.paged = runs.df.select("run_id", "pos", *runs.key.names, F.floor(begin / page_bytes).cast("bigint").alias("page")).persist()
        self.average = {r["run_id"]: float(r["a"] or 0) for r in runs.df.groupBy("run_id").agg(F.avg(size_col).alias("a")).collect()}

    def fetch(self, wanted: Iterable[tuple[int, int]]) -> dict[tuple[int, int], tuple]:
        wanted = set(wanted)
        guess = {w: int((w[1] - 1) * self.average[w[0]] // self.page_bytes) for w in wanted if w not in self.known}
        reach = dict.fromkeys(guess, 1)
        while guess:
            asked = [(r, page) for (r, p), at in guess.items() for page in range(max(0, at - reach[(r, p)]), at + reach[(r, p)] + 1)]
            pages = self.runs.spark.createDataFrame(sorted(set(asked)), "run_id int, page bigint")
            self.counters.jobs += 1
            held: dict[int, list[tuple[int, int]]] = {}
            for row in self.paged.join(F.broadcast(pages), ["run_id", "page"]).collect():
                self.known[(row["run_id"], row["pos"])] = self.runs.key.value(row)
                held.setdefault(row["run_id"], []).append((row["pos"], row["page"]))
            left = [w for w in guess if w not in self.known]
            self.misses += len(left)
            for w in left:
                below = [x for x in held.get(w[0], ()) if x[0] < w[1]]
                above = [x for x in held.get(w[0], ()) if x[0] > w[1]]
                reach[w] *= 2
                if below and (not above or w[1] - max(below)[0] <= min(above)[0] - w[1]):
                    guess[w] = max(below)[1] + reach[w]
                elif above:
                    guess[w] = max(0, min(above)[1] - reach[w])
            guess = {w: guess[w] for w in left}
        return {w: self.known[w] for w in wanted}

    def release(self) -> None:
        self.paged.unpersist()
