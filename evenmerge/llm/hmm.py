"""Hidden Markov language model: distributed Baum-Welch, exact scaled forward scores.

Tokens are the words of a text and one end.  The ``HEAD`` most frequent training
tokens are symbols of their own, all others fall into ``TAILS`` buckets by their
last two characters.  A hidden state emits a symbol; a bucket symbol then emits
its token with probability (c + 0.1) / (C + 0.1 (V + 1)), c the token's count, C
and V the count and the number of the bucket's training tokens.  The second step
does not depend on the state, so a text's probability is the forward recursion
over symbols times the product of the second steps, exactly.

Training: token counts over all training texts (summed within batches, then by a
shuffle); a start from the counts, with states set apart at random; then ``PASSES``
Baum-Welch passes over every whole training text, each partition adding up
expected counts that are summed by symbol.  A long text is not cut: the transfer
matrices of its blocks of ``BLOCK`` symbols, multiplied up, give each block the
exact state probabilities that enter and leave it, so blocks run in lockstep
with other texts and memory does not grow with the text's length.  Texts in lockstep
lie step after step, so that what a step reads and writes lies together; emissions are
shares of the likeliest state's, so that sums are scaled every ``SCALED`` steps only.
What a pass returns has HEAD + TAILS rows whatever the data, and so has the broadcast
model.  Scores read whole texts; tail tokens meet their counts in a shuffle join.

Defined cases: null text is empty and has the end only; without training texts
all counts are 0 and the symbols equally likely; repeated rows are scored each;
null ids count as training rows; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmerge.llm.common import id_remainder, stage_table

STATES = 8
HEAD = 40_000
TAILS = 256
PASSES = 4
#: Symbols of a text that one recursion runs through.
BLOCK = 2048
#: Bytes of texts that are split into tokens at once.
PORTION = 4 << 20
#: Steps from one scaling to the next in training and in transfer matrices.
SCALED = 4
ADD = 0.1
END = ""


def portions(texts: pa.Array) -> Iterator[tuple[int, int]]:
    """(first row, number of rows) of neighbouring texts with about ``PORTION`` bytes in all, one text at least."""
    sizes = pc.binary_length(texts).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
    cuts = np.flatnonzero(np.diff((np.cumsum(sizes) - sizes) // PORTION, prepend=-1, append=-1))
    yield from zip(cuts[:-1].tolist(), np.diff(cuts).tolist())


def tokens_in(texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(distinct words, place among them of each word of the texts in turn, row of each), A-Z in lower case; the ends are not among them."""
    # Arrow's ascii functions know just these blanks and capitals; a blank at either end of a text gives an empty word
    lists = pc.ascii_split_whitespace(pc.ascii_lower(texts.cast(pa.string()).fill_null("")))
    found = lists.flatten().dictionary_encode()
    names, at = found.dictionary, found.indices.to_numpy()
    rows = np.repeat(np.arange(len(texts)), pc.list_value_length(lists).to_numpy())
    empty = pc.index(names, "").as_py()
    if empty >= 0:
        words = at != empty
        at, rows = at[words], rows[words]
    return names, at, rows


def bucket_of(token: str) -> int:
    return zlib.crc32(token[-2:].encode("utf-8", "replace")) % TAILS


def counted(texts: pa.Array) -> pa.Table:
    """(t, c): occurrences of each token of the texts."""
    names, at, _ = tokens_in(texts)
    counts = np.bincount(at, minlength=len(names))
    seen = np.flatnonzero(counts)
    return pa.table({"t": pa.concat_arrays([names.take(pa.array(seen)), pa.array([END])]), "c": np.append(counts[seen], len(texts))})


def merged(counts: list[pa.Table]) -> pa.Table:
    """One row a token of several counts."""
    return pa.concat_tables(counts).group_by("t", use_threads=False).aggregate([("c", "sum")]).rename_columns(["t", "c"])


def token_counts(docs: DataFrame) -> DataFrame:
    """(t, c): occurrences of each token, the end as empty string."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = []
        for batch in batches:
            texts = batch.column(0)
            for first, n in portions(texts):
                seen.append(counted(texts.slice(first, n)))
                if sum(map(len, seen)) > 800_000:
                    seen = [merged(seen)]
                    if len(seen[0]) > 400_000:
                        yield from seen.pop().to_batches()
        if seen:
            yield from merged(seen).to_batches()
        seen.clear()
        pa.default_memory_pool().release_unused()

    return docs.select(F.col("text").cast("string").alias("text")).mapInArrow(run, "t string, c bigint").groupBy("t").agg(F.sum("c").alias("c"))


@dataclass
class Vocabulary:
    """Bounded part of the counts: head tokens, bucket totals, corpus totals."""

    head: dict[str, int]
    head_count: np.ndarray
    tail_count: np.ndarray
    tail_types: np.ndarray
    tokens: int
    types: int

    @property
    def symbols(self) -> int:
        return len(self.head_count) + TAILS

    def unigram(self) -> np.ndarray:
        """Smoothed probability of each symbol."""
        mass = np.concatenate([self.head_count + ADD, self.tail_count + ADD * (self.tail_types + 1)])
        return mass / mass.sum()

    def base_divisor(self) -> float:
        return self.tokens + ADD * (self.types + 1)

    def tail_divisors(self) -> np.ndarray:
        return self.tail_count + ADD * (self.tail_types + 1)


def vocabulary(counts: DataFrame, head: int = HEAD) -> Vocabulary:
    # a threshold from a histogram of the counts' logarithms keeps the head bounded without a global sort
    steps = counts.groupBy(F.floor(F.log(F.col("c").cast("double")) * 40).alias("s")).agg(F.count(F.lit(1)).alias("n"), F.min("c").alias("least")).orderBy(F.desc("s")).collect()
    least, taken = None, 0
    for row in steps:
        if taken + row["n"] > head - 1:
            break
        taken, least = taken + row["n"], row["least"]
    in_head = (F.col("t") == END) | (F.col("c") >= (least if least is not None else (1 << 62)))
    rows = counts.where(in_head).select("t", "c").collect()  # head rows at most
    rows.sort(key=lambda r: (-r["c"], r["t"]))
    tail = F.pmod(F.crc32(F.substring("t", -2, 2)), F.lit(TAILS)).cast("int")
    totals = counts.where(~in_head).groupBy(tail.alias("b")).agg(F.sum("c").alias("c"), F.count(F.lit(1)).alias("v")).collect()
    count, types = np.zeros(TAILS), np.zeros(TAILS)
    for b, c, v in totals:
        count[b], types[b] = c, v
    names = [r["t"] for r in rows]
    known = [r["c"] for r in rows]
    if END not in names:  # no training text
        names, known = [END, *names], [0, *known]
    return Vocabulary({t: k for k, t in enumerate(names)}, np.array(known, dtype=float), count, types, int(sum(known) + count.sum()), len(rows) + int(types.sum()))


@dataclass
class Model:
    start: np.ndarray
    move: np.ndarray
    emit: np.ndarray  # symbols x states

    @cached_property
    def scaled(self) -> tuple[np.ndarray, np.ndarray]:
        """Probability of each symbol in its likeliest state, and its emissions as shares of that in single precision."""
        most = self.emit.max(1)
        return most, (self.emit / most[:, None]).astype(np.float32)

    @staticmethod
    def initial(words: Vocabulary, states: int = STATES, seed: int = 11) -> Model:
        rng = np.random.default_rng(seed)
        emit = words.unigram()[:, None] * np.exp(rng.normal(0, 0.5, (words.symbols, states)))
        move = np.full((states, states), 0.02 / max(1, states - 1))
        np.fill_diagonal(move, 0.98)
        return Model(np.full(states, 1 / states), move / move.sum(1, keepdims=True), emit / emit.sum(0))

    @staticmethod
    def from_counts(start: np.ndarray, move: np.ndarray, emit: np.ndarray, words: Vocabulary, weight: float = 20.0) -> Model:
        """Maximisation step; every token adds a tenth of an occurrence to each state, as in the base, besides a pull to the unigrams."""
        tokens = np.concatenate([np.ones(len(words.head_count)), words.tail_types + 1])
        emit = emit + (weight * words.unigram() + ADD * tokens)[:, None]
        move = move + 0.05
        start = start + 0.05
        return Model(start / start.sum(), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def _lockstep(seqs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sequences by falling length: (order, first index of each in the concatenation, active at each step)."""
    lengths = np.array([len(s) for s in seqs])
    order = np.argsort(-lengths, kind="stable")
    lengths = lengths[order]
    first = np.cumsum(lengths) - lengths
    active = np.searchsorted(-lengths, -np.arange(1, lengths[0] + 1), side="right")
    return order, first, active


def _by_step(seqs: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Sequences in lockstep: (order, place of each symbol's sequence in it, symbols, first symbol of each step and the end, active at each step).

    Symbols are laid out step after step, so what a step reads and writes is a slice.
    """
    order, first, active = _lockstep(seqs)
    ends = np.concatenate([[0], np.cumsum(active)])
    place = np.arange(ends[-1]) - np.repeat(ends[:-1], active)
    symbols = np.concatenate([seqs[k] for k in order])[first[place] + np.repeat(np.arange(len(active)), active)].astype(np.intp)
    return order, place, symbols, ends, active


def forward(seqs: list[np.ndarray], model: Model, entries: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(natural log likelihood, last state distribution) of each sequence (none empty), by the scaled recursion in lockstep.

    ``entries``: state distribution of each sequence's first symbol, the model's start by default.
    """
    order, place, symbols, ends, active = _by_step(seqs)
    emission, moves = model.emit.T.copy().take(symbols, 1), model.move.T.copy()
    alpha = np.repeat(model.start[:, None], len(seqs), 1) if entries is None else entries[order].T
    last, scales = np.empty((len(model.start), len(seqs))), np.empty(len(symbols))
    for t, n in enumerate(active.tolist()):
        at = slice(ends[t], ends[t + 1])
        alpha = (alpha if t == 0 else moves @ alpha[:, :n]) * emission[:, at]
        scale = np.add.reduce(alpha, 0, out=scales[at])
        alpha /= scale
        last[:, :n] = alpha
    out, states = np.zeros(len(seqs)), np.empty(last.T.shape)
    out[order], states[order] = np.bincount(place, weights=np.log(scales), minlength=len(seqs)), last.T
    return out, states


def transfers(blocks: list[np.ndarray], model: Model, kind: type = np.float64) -> tuple[np.ndarray, np.ndarray]:
    """(matrix, log scale) of each block: state before it -> state at its end, times the probability of its symbols."""
    order, place, symbols, ends, active = _by_step(blocks)
    states, steps, ends = len(model.start), active.tolist(), ends.tolist()
    most = model.scaled[0]
    near, moves = (model.emit / most[:, None]).T.astype(kind, order="C").take(symbols, 1), model.move.T.astype(kind, order="C")
    held = np.empty((states, states, len(blocks)))
    # rows are the states at the end, then those before, so that every step works on long rows
    now = np.repeat(np.eye(states, dtype=kind)[:, :, None], len(blocks), 2)
    scales = np.bincount(place, weights=np.log(most)[symbols], minlength=len(blocks))
    for t, n in enumerate(steps):
        left = steps[t + 1] if t + 1 < len(steps) else 0
        now = (moves @ now.reshape(states, -1)).reshape(now.shape)
        now *= near[:, None, ends[t] : ends[t + 1]]
        if t % SCALED == SCALED - 1 or left < n:
            size = now.max((0, 1))
            if kind is np.float32 and size.min() < 1e-15:  # too small a number between two scalings
                return transfers(blocks, model)
            now /= size
            scales[:n] += np.log(size)
            if left < n:
                held[:, :, left:n] = now[:, :, left:]
                now = now[:, :, :left].copy()
    matrix, scale = np.empty((len(blocks), states, states)), np.empty_like(scales)
    matrix[order], scale[order] = held.transpose(2, 1, 0), scales
    return matrix, scale


@dataclass
class Part:
    """A whole text, or one block of it with the states around it."""

    codes: np.ndarray
    before: np.ndarray | None = None  # state distribution at the end of the block before
    after: np.ndarray | None = None  # likelihood of what follows, by the state at the end


def parts(seqs: list[np.ndarray], model: Model, block: int | None = None) -> list[Part]:
    """Texts as they are, long ones as blocks that know what enters and leaves them."""
    block = BLOCK if block is None else block
    out = [Part(s) for s in seqs if len(s) <= block]
    cut = [[s[k : k + block] for k in range(0, len(s), block)] for s in seqs if len(s) > block]
    for at in range(0, len(cut), 64):
        some = cut[at : at + 64]
        _, ends = forward([c[0] for c in some], model)
        matrices, _ = transfers([b for c in some for b in c[1:]], model, np.float32)
        k = 0
        for c, alpha in zip(some, ends, strict=True):
            own = matrices[k : k + len(c) - 1]
            k += len(c) - 1
            befores, afters = [None, alpha], [None]
            for m in own[:-1]:
                alpha = alpha @ m
                alpha = alpha / alpha.sum()
                befores.append(alpha)
            beta = np.ones(len(alpha))
            for m in own[::-1]:
                beta = m @ beta
                beta = beta / beta.max()
                afters.append(beta)
            out += [Part(b, x, y) for b, x, y in zip(c, befores, afters[::-1], strict=True)]
    return out


def likelihoods(seqs: list[np.ndarray], model: Model, block: int | None = None) -> np.ndarray:
    """Natural log likelihood of each whole sequence (none empty), long ones by the transfer matrices of their blocks."""
    block = BLOCK if block is None else block
    out = np.zeros(len(seqs))
    short, long = [k for k, s in enumerate(seqs) if len(s) <= block], [k for k, s in enumerate(seqs) if len(s) > block]
    for group in _batches([seqs[k] for k in short]):
        out[[short[k] for k in group]] = forward([seqs[short[k]] for k in group], model)[0]
    for at in range(0, len(long), 64):
        some = long[at : at + 64]
        total, ends = forward([seqs[k][:block] for k in some], model)
        matrices, scales = transfers([seqs[k][b : b + block] for k in some for b in range(block, len(seqs[k]), block)], model)
        n = 0
        for i, k in enumerate(some):
            alpha = ends[i]
            for _ in range(block, len(seqs[k]), block):
                alpha = alpha @ matrices[n]
                total[i] += scales[n] + np.log(alpha.sum())
                alpha = alpha / alpha.sum()
                n += 1
            out[k] = total[i]
    return out


def expected(texts: list[Part], model: Model, emit: np.ndarray, move: np.ndarray, start: np.ndarray) -> float:
    """Add the expected counts of the parts (none empty), in single precision a part; returns their log likelihood."""
    order, _, symbols, ends, active = _by_step([p.codes for p in texts])
    texts = [texts[k] for k in order]
    states, steps, ends = len(model.start), active.tolist(), ends.tolist()
    most, table = model.scaled
    moves, ones = model.move.astype(np.float32), np.ones((states, states), np.float32)
    back = moves.T.copy()
    # rows are symbols, step after step, so that what a step reads and writes lies together
    near = table.take(symbols, 0)
    alphas, scales = np.empty_like(near), {}
    first = np.stack([model.start if p.before is None else p.before @ model.move for p in texts]).astype(np.float32)
    lengths = np.array([len(p.codes) for p in texts])
    # of each part its last symbol: of step t those beyond the next step's
    at_end = np.array(ends)[lengths - 1] + np.arange(len(texts))
    for every in (SCALED, 1):
        for t, n in enumerate(steps):
            before, alpha = alphas[ends[t - 1] : ends[t - 1] + n] if t else first, alphas[ends[t] : ends[t + 1]]
            np.multiply(before @ moves if t else before, near[ends[t] : ends[t + 1]], out=alpha)
            if t % every == 0:
                scales[t] = alpha @ ones  # the sum in each column
                alpha /= scales[t]
        last = alphas[at_end].sum(1)
        if min(last.min(), *(x.min() for x in scales.values())) > 1e-15:  # else too small a number between two scalings
            break
    for t, scale in scales.items():
        near[ends[t] : ends[t + 1]] /= scale
    beta = np.stack([np.ones(states) if p.after is None else p.after for p in texts])
    betas = np.empty_like(alphas)
    betas[at_end] = beta / (beta * alphas[at_end]).sum(1)[:, None]
    moved = np.zeros((states, states))
    for t in range(len(steps) - 2, -1, -1):
        here, nxt = slice(ends[t], ends[t] + steps[t + 1]), slice(ends[t + 1], ends[t + 2])
        w = np.multiply(near[nxt], betas[nxt], out=near[nxt])
        moved += alphas[here].T @ w
        np.matmul(w, back, out=betas[here])
    n = steps[0]
    joined = np.array([p.before is not None for p in texts])
    if joined.any():  # the step from the block before
        moved += np.stack([p.before for p in texts if p.before is not None], 1) @ (near[:n] * betas[:n])[joined]
    gamma = np.multiply(alphas, betas, out=betas)
    move += moved * model.move
    start += gamma[:n][~joined].sum(0)
    for k, weights in enumerate(gamma.T.astype(np.float64, order="C")):
        emit[:, k] += np.bincount(symbols, weights=weights, minlength=len(emit))
    return float(sum(np.log(x[:, 0], dtype=np.float64).sum() for x in scales.values()) + np.log(last, dtype=np.float64).sum() + np.log(most)[symbols].sum())


def _batches(seqs: list[np.ndarray], tokens: int = 200_000) -> Iterator[list[int]]:
    """Indices of the sequences by falling length, in groups of about so many tokens."""
    order = sorted(range(len(seqs)), key=lambda k: -len(seqs[k]))
    group, n = [], 0
    for k in order:
        group.append(k)
        n += len(seqs[k])
        if n >= tokens:
            yield group
            group, n = [], 0
    if group:
        yield group


def _decoded(codes: list[bytes]) -> list[np.ndarray]:
    return [np.frombuffer(c, dtype=np.int32) for c in codes]


def expectations(seqs: list[np.ndarray], model: Model, emit: np.ndarray, move: np.ndarray, start: np.ndarray) -> None:
    """Add the expected counts of whole sequences."""
    texts = parts(seqs, model)
    for group in _batches([p.codes for p in texts]):
        expected([texts[k] for k in group], model, emit, move, start)


def coded(texts: pa.Array, words: Vocabulary) -> dict[str, pa.Array]:
    """n_tokens, n_known, base and score parts of the head, codes and tail tokens of each text."""
    heads, n = len(words.head_count), len(texts)
    names, at, rows = tokens_in(texts)
    symbol = pc.index_in(names, value_set=pa.array(list(words.head), pa.string())).fill_null(-1).to_numpy().copy()
    rare = np.flatnonzero(symbol < 0)
    suffix = pc.utf8_slice_codeunits(names.take(pa.array(rare)), -2).dictionary_encode()
    symbol[rare] = heads + np.array([bucket_of(t) for t in suffix.dictionary.to_pylist()], np.int32)[suffix.indices.to_numpy()]
    codes = np.full(len(at) + n, words.head[END], np.int32)
    codes[np.arange(len(at)) + rows] = symbol[at]
    stop = np.cumsum(np.bincount(rows, minlength=n) + 1)
    start = np.concatenate([[0], stop[:-1]])
    # of each symbol, what it adds to a text's sums
    known = np.concatenate([words.head_count > 0, np.zeros(TAILS, bool)]).astype(np.int64)
    base = np.concatenate([np.log10(words.head_count + ADD), np.zeros(TAILS)]) - np.log10(words.base_divisor())
    second = np.concatenate([np.zeros(heads), -np.log10(words.tail_divisors())])
    far = np.flatnonzero(symbol[at] >= heads)
    keys, times = np.unique(rows[far] * len(names) + at[far], return_counts=True)
    row, name = np.divmod(keys, max(1, len(names)))
    bounds = np.concatenate([[0], np.cumsum(np.bincount(row, minlength=n))]).astype(np.int32)
    return {
        "n_tokens": pa.array(stop - start),
        "n_known": pa.array(np.add.reduceat(known[codes], start)),
        "base": pa.array(np.add.reduceat(base[codes], start)),
        "second": pa.array(np.add.reduceat(second[codes], start)),
        "codes": pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(np.append(0, 4 * stop).astype(np.int32)), pa.py_buffer(codes)]),
        "tail": pa.ListArray.from_arrays(bounds, names.take(pa.array(name))),
        "tail_n": pa.ListArray.from_arrays(bounds, pa.array(times.astype(np.int32))),
    }


def encode(docs: DataFrame, words: Vocabulary) -> DataFrame:
    """rid, doc_id, train, n_tokens, n_known, base and score parts of the head, codes, tail tokens."""
    shared = docs.sparkSession.sparkContext.broadcast(words)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for first, n in portions(batch.column("text")):  # few documents' tokens in memory at once
                part = batch.slice(first, n)
                yield pa.RecordBatch.from_pydict({k: part.column(k) for k in ("rid", "doc_id", "train")} | coded(part.column("text"), shared.value))
        pa.default_memory_pool().release_unused()

    schema = "rid bigint, doc_id bigint, train boolean, n_tokens bigint, n_known bigint, base double, second double, codes binary, tail array<string>, tail_n array<int>"
    return docs.mapInArrow(run, schema)


def baum_welch(encoded: DataFrame, model: Model, words: Vocabulary) -> Model:
    """One pass over all training rows."""
    shared = encoded.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        m = shared.value
        np.empty(30 << 20, np.uint8)  # once let go, malloc keeps arrays up to this size instead of mapping their pages anew each time
        emit, move, start = np.zeros_like(m.emit), np.zeros_like(m.move), np.zeros_like(m.start)
        for batch in batches:
            expectations(_decoded(batch["codes"].tolist()), m, emit, move, start)
        states = len(start)
        some = np.flatnonzero(emit.sum(1))
        # rows below 0 carry the transitions of each state, and the starts
        keys = np.concatenate([some, -1 - np.arange(states), [-1 - states]])
        values = np.concatenate([emit[some], move, start[None, :]])
        yield pd.DataFrame({"k": keys.astype(np.int64), **{f"s{i}": values[:, i] for i in range(states)}})

    states = len(model.start)
    columns = ", ".join(f"s{i} double" for i in range(states))
    summed = encoded.where("train").select("codes").mapInPandas(run, f"k bigint, {columns}").groupBy("k").agg(*[F.sum(f"s{i}").alias(f"s{i}") for i in range(states)])
    emit, move, start = np.zeros_like(model.emit), np.zeros_like(model.move), np.zeros_like(model.start)
    got = summed.toPandas()  # one row a symbol, bounded
    keys, values = got["k"].to_numpy(), got[[f"s{i}" for i in range(states)]].to_numpy()
    for k, v in zip(keys[keys < 0], values[keys < 0], strict=True):
        if k == -1 - states:
            start = v
        else:
            move[-1 - k] = v
    emit[keys[keys >= 0]] = values[keys >= 0]
    return Model.from_counts(start, move, emit, words)


def train(encoded: DataFrame, words: Vocabulary, passes: int = PASSES) -> Model:
    """Baum-Welch passes over all training rows, from a start that the counts of all of them give."""
    model = Model.initial(words)
    for _ in range(passes):
        model = baum_welch(encoded, model, words)
    return model


def score(docs: DataFrame, train_rows: Column) -> DataFrame:
    """doc_id, train, n_tokens, n_known, train_tokens, base_score, score of every document."""
    rows = docs.select(F.monotonically_increasing_id().alias("rid"), F.col("doc_id").cast("bigint").alias("doc_id"), train_rows.alias("train"), F.col("text").cast("string").alias("text"))
    counts = stage_table(token_counts(rows.where("train")), "hmm-counts")
    words = vocabulary(counts)
    encoded = stage_table(encode(rows, words), "hmm-encoded")
    model = train(encoded, words)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def likelihood(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        m = shared.value
        for codes in batches:
            yield pd.Series(likelihoods(_decoded(codes.tolist()), m) / np.log(10))

    tail = encoded.select("rid", F.explode(F.arrays_zip(F.col("tail").alias("t"), F.col("tail_n").alias("n"))).alias("x")).select("rid", F.col("x.t").alias("t"), F.col("x.n").alias("n"))
    met = tail.join(counts, "t", "left").groupBy("rid").agg(
        F.sum(F.col("n") * F.log10(F.coalesce("c", F.lit(0)) + F.lit(ADD))).alias("rare"), F.sum(F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("rare_known")
    )
    scored = encoded.select("rid", "doc_id", "train", "n_tokens", "n_known", "base", (likelihood("codes") + F.col("second")).alias("score"))
    both = scored.join(met, "rid", "left")
    rare = F.coalesce("rare", F.lit(0.0))
    return both.select(
        "doc_id", "train", "n_tokens", (F.col("n_known") + F.coalesce("rare_known", F.lit(0))).alias("n_known"), F.lit(words.tokens).cast("bigint").alias("train_tokens"),
        (F.col("base") + rare).alias("base_score"), (F.col("score") + rare).alias("score"),
    )


def op7_hmm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score of every document; rows whose id remainder by 10 is not 0 train."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = score(docs, id_remainder("doc_id", 10) != 0)
    return found.select("doc_id", (~F.col("train")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
