"""Embedding near-duplicates by hierarchical navigable small-world graphs per shard.

Vectors are normalised in double precision and dealt to shards by a hash.  A
shard's graph is built in batches (each batch searches the graph so far, links
by the diversity rule, and its members are linked among each other) and audited
against brute force, with vectors of the shard and of the whole table; its beam
is widened until the audited queries' recall of links reaches ``RECALL``.  Every
vector then queries every shard: query blocks meet shard graphs in tasks of
bounded size, and a block walks the graph in lockstep in numpy.  What a beam
holds is verified by cosine in double precision.  Where links crowd a beam, the
walk has found a group rather than its members: the query is then compared with
all members of the groups it met, in blocks of cosines in double precision, so a
group of any size costs products of matrices and never a wider beam.  A task
returns a count a query and a spanning forest of its links, never pairs; the
union of the forests gives the components.

Equal vectors are one vector with a weight; the weights count in the links.

Defined cases: vectors that are null, zero, or hold a null or non-finite
component link with nothing; vectors of different length link with none of
another length; repeated ids are different rows and the component takes the
smallest id; a null id links and counts, and never names a component unless
all its ids are null; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from evenmerge.llm.common import stage_table
from evenmerge.llm.graph import components
from evenmerge.llm.jaccard import forest

THRESHOLD = 0.9
#: Vectors of a shard at most on average (fewer where their bytes pass SHARD_BYTES), and shards at least.
SHARD = 65_536
SHARD_BYTES = 16 << 20
SHARDS = 4
#: Queries of a task: a graph is sent once for so many, fewer bytes than the queries themselves.
QUERIES = 32_768
NEIGHBOURS = 12
BUILD_BEAM = 48
BEAM = 24
#: A query whose beam holds this share of links or more is compared with the whole groups it met.
FULL = 0.25
#: Cells of a block of cosines.
CELLS = 2_000_000
#: Cells of similarities that an audit holds at once.
AUDITED = 8_000_000
#: Audited vectors of a shard, and of the whole table for all shards.
AUDIT = 256
ASKED = 512
RECALL = 0.99
WORST = 0.8
WIDEST = 1536
#: Single precision may err by so much: what is above threshold less this is verified in double.
SLACK = 1e-4


@dataclass
class Graph:
    """Normalised vectors and neighbour tables; level 0 has twice the neighbours, -1 fills."""

    vectors: np.ndarray  # float32
    levels: list[np.ndarray]
    entry: int
    beam: int = BEAM  # 0: every query meets all nodes
    groups: np.ndarray | None = None


def _descend(g: Graph, q: np.ndarray, down_to: int) -> np.ndarray:
    """Greedy walk of each query from the top to the given level; returns its node."""
    at = np.full(len(q), g.entry)
    best = q @ g.vectors[g.entry]
    for level in range(len(g.levels) - 1, down_to, -1):
        live = np.arange(len(q))
        while len(live):
            near = g.levels[level][at[live]]
            sims = np.where(near >= 0, np.einsum("qkd,qd->qk", g.vectors[near], q[live]), -2)
            k = sims.argmax(1)
            top = sims[np.arange(len(live)), k]
            better = top > best[live]
            live, k, top, near = live[better], k[better], top[better], near[better]
            best[live], at[live] = top, near[np.arange(len(live)), k]
    return at


def _beam(g: Graph, q: np.ndarray, start: np.ndarray, beam: int, level: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, similarities), best first, of the beam of each query; -1 fills.  ``start``: one or several nodes a query."""
    n, b = len(q), len(start)
    start = start.reshape(b, -1)
    nodes = np.full((b, beam), -1, dtype=np.int64)
    sims = np.full((b, beam), -2, dtype=np.float32)
    done = np.ones((b, beam), bool)
    have = start.shape[1]
    nodes[:, :have], sims[:, :have], done[:, :have] = start, np.einsum("qkd,qd->qk", g.vectors[start], q), start < 0
    sims[:, :have][start < 0] = -2
    seen = np.zeros((b, len(g.vectors)), bool)
    row, col = np.nonzero(start >= 0)
    seen[row, start[row, col]] = True
    live = np.arange(n)
    while len(live):
        open_sims = np.where(done[live], -3, sims[live])
        k = open_sims.argmax(1)
        still = open_sims[np.arange(len(live)), k] > -2
        live, k = live[still], k[still]
        if not len(live):
            break
        done[live, k] = True
        near = g.levels[level][nodes[live, k]]
        fresh = (near >= 0) & ~seen[live[:, None], near]
        if not fresh.any():
            continue
        row, col = np.nonzero(fresh)
        node, who = near[row, col], live[row]
        seen[who, node] = True
        found = np.full(near.shape, -2, dtype=np.float32)
        found[row, col] = np.einsum("kd,kd->k", g.vectors[node], q[who])
        some = fresh.any(1)
        live_some = live[some]
        all_nodes = np.concatenate([nodes[live_some], near[some]], axis=1)
        all_sims = np.concatenate([sims[live_some], found[some]], axis=1)
        all_done = np.concatenate([done[live_some], found[some] <= -2], axis=1)
        keep = np.argpartition(-all_sims, beam - 1, axis=1)[:, :beam]
        nodes[live_some] = np.take_along_axis(all_nodes, keep, 1)
        sims[live_some] = np.take_along_axis(all_sims, keep, 1)
        done[live_some] = np.take_along_axis(all_done, keep, 1)
    order = np.argsort(-sims, axis=1, kind="stable")
    nodes, sims = np.take_along_axis(nodes, order, 1), np.take_along_axis(sims, order, 1)
    nodes[sims <= -2] = -1
    return nodes, sims


def _diverse(g: Graph, nodes: np.ndarray, sims: np.ndarray, width: int) -> np.ndarray:
    """Neighbours of each row: a candidate stays if nearer to the row than to any kept one; then the nearest fill up."""
    b, c = nodes.shape
    out = np.full((b, width), -1, dtype=np.int64)
    count = np.zeros(b, np.int64)
    dropped = np.zeros((b, c), bool)
    closest = np.full((b, c), -2, dtype=np.float32)  # similarity to the nearest kept candidate
    vec = g.vectors[np.maximum(nodes, 0)]
    for k in range(c):
        ok = (nodes[:, k] >= 0) & (count < width) & (sims[:, k] >= closest[:, k])
        dropped[:, k] = ~ok
        r = np.flatnonzero(ok)
        if len(r):
            out[r, count[r]] = nodes[r, k]
            count[r] += 1
            closest[r] = np.maximum(closest[r], np.einsum("bcd,bd->bc", vec[r], vec[r, k]))
    for k in range(c):
        r = np.flatnonzero(dropped[:, k] & (nodes[:, k] >= 0) & (count < width))
        out[r, count[r]] = nodes[r, k]
        count[r] += 1
    return out


def _link(g: Graph, level: int, new: np.ndarray, chosen: np.ndarray) -> None:
    """Set the links of new nodes and add the reverse ones; full nodes keep a diverse choice."""
    table = g.levels[level]
    table[new] = chosen
    source, target = np.repeat(new, chosen.shape[1]), chosen.ravel()
    source, target = source[target >= 0], target[target >= 0]
    order = np.argsort(target, kind="stable")
    source, target = source[order], target[order]
    nodes, first, counts = np.unique(target, return_index=True, return_counts=True)
    width = table.shape[1]
    # at most as many reverse links as a node has places are weighed at once, the nearest ones
    for at in range(0, len(nodes), 512):
        some, f, c = nodes[at : at + 512], first[at : at + 512], counts[at : at + 512]
        most = int(min(c.max(), 4 * width))
        extra = np.full((len(some), most), -1, dtype=np.int64)
        for i, (v, s, n) in enumerate(zip(some, f, c, strict=True)):
            mine = source[s : s + n]
            if n > most:
                mine = mine[np.argsort(-(g.vectors[mine] @ g.vectors[v]), kind="stable")[:most]]
            extra[i, : len(mine)] = mine
        pool = np.concatenate([table[some], extra], axis=1)
        sims = np.where(pool >= 0, np.einsum("bcd,bd->bc", g.vectors[np.maximum(pool, 0)], g.vectors[some]), -2).astype(np.float32)
        order = np.argsort(-sims, axis=1, kind="stable")
        pool, sims = np.take_along_axis(pool, order, 1), np.take_along_axis(sims, order, 1)
        pool[:, 1:][pool[:, 1:] == pool[:, :-1]] = -1
        table[some] = _diverse(g, pool, np.where(pool >= 0, sims, -2).astype(np.float32), width)


def build(vectors: np.ndarray, seed: int = 5) -> Graph:
    """Graph over normalised vectors."""
    n = len(vectors)
    rng = np.random.default_rng(seed)
    height = np.minimum(np.floor(-np.log(rng.random(n) + 1e-300) / math.log(NEIGHBOURS)).astype(int), 6)
    order = np.argsort(-height, kind="stable")  # high nodes first: the top level is complete from the start
    top = int(height.max()) if n else 0
    g = Graph(np.ascontiguousarray(vectors, np.float32), [np.full((n, NEIGHBOURS * (2 if not lv else 1)), -1, dtype=np.int64) for lv in range(top + 1)], int(order[0]) if n else -1)
    done = 1
    while done < n:
        new = order[done : done + max(1, min(256, done))]
        q = g.vectors[new]
        for level in range(int(height[new].max()), -1, -1):
            on = height[new] >= level
            who = new[on]
            start = _descend(g, q[on], level)
            nodes, sims = _beam(g, q[on], start, BUILD_BEAM, level)
            # members of the batch see each other directly
            among = q[on] @ q[on].T
            np.fill_diagonal(among, -2)
            k = min(len(who), NEIGHBOURS * 2)
            near = np.argpartition(-among, k - 1, axis=1)[:, :k]
            peers, peer_sims = who[near], np.take_along_axis(among, near, 1)
            pool, weight = np.concatenate([nodes, peers], 1), np.concatenate([sims, peer_sims], 1).astype(np.float32)
            pool[weight <= -2] = -1
            rank = np.argsort(-weight, axis=1, kind="stable")
            chosen = _diverse(g, np.take_along_axis(pool, rank, 1), np.take_along_axis(weight, rank, 1), NEIGHBOURS)
            if g.levels[level].shape[1] > NEIGHBOURS:
                chosen = np.concatenate([chosen, np.full((len(who), g.levels[level].shape[1] - NEIGHBOURS), -1)], 1)
            _link(g, level, who, chosen)
        done += len(new)
    return g


def node_groups(g: Graph, threshold: float) -> np.ndarray:
    """Group of each node: components of the neighbour table's edges of at least 2 t^2 - 1.

    Two nodes that one query is linked to are at least so similar.
    """
    loose, n, d = 2 * threshold * threshold - 1 - SLACK, *g.vectors.shape
    left, right = [], []
    step = max(16, 8_000_000 // (max(1, d) * g.levels[0].shape[1]))
    for at in range(0, n, step):
        near = g.levels[0][at : at + step]
        sims = np.einsum("bkd,bd->bk", g.vectors[np.maximum(near, 0)], g.vectors[at : at + step])
        r, c = np.nonzero((near >= 0) & (sims >= loose))
        left.append(r + at)
        right.append(near[r, c])
    return forest(n, np.concatenate(left), np.concatenate(right)) if left else np.zeros(0, np.int64)


def _met(who: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(query, group) once each: a beam holds many nodes of one group."""
    both = np.unique(np.stack([who, group]), axis=1)
    return both[0], both[1]


def walk(g: Graph, q: np.ndarray, threshold: float, beam: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(query, node, crowded) above the threshold less the slack, as the beams hold them; a query is crowded if links fill a share of its beam."""
    block = max(16, min(256, 24_000_000 // max(1, len(g.vectors))))
    width = min(beam, len(g.vectors))
    for at in range(0, len(q) if width else 0, block):
        part = q[at : at + block]
        nodes, sims = _beam(g, part, _descend(g, part, 0), width)
        held = sims >= threshold - SLACK
        rows, cols = np.nonzero(held)
        yield rows + at, nodes[rows, cols], (held.sum(1) >= FULL * beam)[rows]


def crowds(who: np.ndarray, group: np.ndarray, groups: np.ndarray, cells: int = CELLS) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(queries, members) blocks of bounded size, all members of each group that a crowded query met."""
    if not len(who):
        return
    members = np.argsort(groups, kind="stable")
    of = groups[members]
    order = np.lexsort((who, group))
    who, group = who[order], group[order]
    fresh = np.concatenate([[True], (who[1:] != who[:-1]) | (group[1:] != group[:-1])])
    who, group = who[fresh], group[fresh]
    starts = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
    for s, e in zip(starts, [*starts[1:], len(who)], strict=True):
        lo, hi = np.searchsorted(of, [group[s], group[s] + 1])
        step = max(1, cells // (hi - lo))
        for at in range(s, e, step):
            yield who[at : min(e, at + step)], members[lo:hi]


def search(g: Graph, q: np.ndarray, threshold: float, beam: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(query, node) pairs above the threshold less the slack; crowded queries meet the whole groups they touch."""
    crowd, met = [], []
    for who, node, crowded in walk(g, q, threshold, beam):
        yield who[~crowded], node[~crowded]
        w, m = _met(who[crowded], g.groups[node[crowded]])
        crowd.append(w)
        met.append(m)
    for who, members in crowds(np.concatenate(crowd), np.concatenate(met), g.groups) if crowd else ():
        rows, cols = np.nonzero(q[who] @ g.vectors[members].T >= threshold - SLACK)
        yield who[rows], members[cols]


def audited(g: Graph, threshold: float, recall: float = RECALL, asked: np.ndarray | None = None) -> Graph:
    """Widen the beam until the links of a sample are found, query by query.

    The sample is ``AUDIT`` of the shard's own vectors and ``asked``, vectors of
    the whole table; a query's equal is not a link of it.  The mean recall of the
    queries that have links must reach ``recall`` and the least one ``WORST``.
    Past ``WIDEST`` all nodes are one group that every query meets whole.
    """
    g.groups = node_groups(g, threshold)
    n = len(g.vectors)
    pick = np.unique(np.linspace(0, n - 1, min(AUDIT, n)).astype(int)) if n else np.zeros(0, int)
    queries = g.vectors[pick] if asked is None or not len(asked) else np.concatenate([g.vectors[pick], asked])
    if not len(queries):
        return g
    step = max(1, AUDITED // n)
    while True:
        per = []
        for at in range(0, len(queries), step):
            some = queries[at : at + step]
            sims = some @ g.vectors.T
            # what rounding may put on either side of the threshold is no miss
            truth = (sims >= threshold + SLACK) & (sims < 1 - 1e-6)
            del sims
            linked = np.flatnonzero(truth.any(1))
            found = np.zeros((len(linked), n), bool)
            for rows, nodes in search(g, some[linked], threshold, g.beam):
                found[rows, nodes] = True
            per += ((found & truth[linked]).sum(1) / truth[linked].sum(1)).tolist()
        if not per or np.mean(per) >= recall and min(per) >= WORST:
            break
        g.beam *= 2
        if g.beam > WIDEST:
            g.beam, g.groups = 0, np.zeros(n, np.int64)
            break
    return g


def _packed(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        units = []
        for e in batch["e"]:
            v = np.asarray(e, dtype=np.float64)
            v = v / np.abs(v).max()
            units.append((v / np.sqrt(v @ v)).tobytes())
        yield pd.DataFrame({"vid": batch["vid"], "dims": batch["dims"], "weight": batch["weight"], "unit": units})


def _matrix(units: list[bytes]) -> np.ndarray:
    return np.frombuffer(b"".join(units), dtype=np.float64).reshape(len(units), -1)


class _Union:
    """Smallest connected index of n nodes; edges come in portions."""

    def __init__(self, n: int) -> None:
        self.label, self.left, self.right, self.held = np.arange(n), [], [], 0

    def add(self, left: np.ndarray, right: np.ndarray) -> None:
        some = left != right
        self.left.append(left[some])
        self.right.append(right[some])
        self.held += int(some.sum())
        if self.held > 1_000_000:
            self.labels()

    def labels(self) -> np.ndarray:
        n = np.arange(len(self.label))
        self.label = forest(len(n), np.concatenate([n, *self.left]), np.concatenate([self.label, *self.right]))
        self.left, self.right, self.held = [], [], 0
        return self.label


def links(vectors: DataFrame, threshold: float = THRESHOLD, shard: int = SHARD, shards: int = SHARDS) -> DataFrame:
    """(vid, links, root): weights of the links of each vector into one shard, and its forest root there.

    ``vectors``: vid (unique), dims, weight, unit.
    """
    total = vectors.groupBy("dims").agg(F.count(F.lit(1)).alias("n"))
    most = F.least(F.lit(shard), F.greatest(F.lit(1024), F.floor(F.lit(SHARD_BYTES) / (8 * F.col("dims")))))
    plan = total.select(F.col("dims").alias("of"), F.greatest(F.lit(shards), F.ceil(F.col("n") / most)).cast("int").alias("s"), F.ceil(F.col("n") / QUERIES).cast("int").alias("b"))
    placed = vectors.join(plan, F.col("dims") == F.col("of")).select("vid", "dims", "weight", "unit", "s", "b", F.pmod(F.xxhash64(F.lit(1), "vid"), F.col("s")).cast("int").alias("shard"), F.pmod(F.xxhash64(F.lit(2), "vid"), F.col("b")).cast("int").alias("block"))
    placed = stage_table(placed, "hnsw-placed")
    # ASKED rows at most; every shard is audited with them
    asked_rows = placed.select("dims", "unit").orderBy(F.xxhash64(F.lit(3), "vid"), "vid").limit(ASKED).collect()
    audit = {d: _matrix([bytes(r["unit"]) for r in asked_rows if r["dims"] == d]).astype(np.float32) for d in {r["dims"] for r in asked_rows}}
    audit = vectors.sparkSession.sparkContext.broadcast(audit)

    def make(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("vid")
        unit, dims = _matrix(frame["unit"].tolist()), int(frame["dims"].iloc[0])
        g = audited(build(unit.astype(np.float32)), threshold, asked=audit.value.get(dims))
        return pd.DataFrame({
            "dims": [dims], "shard": [int(frame["shard"].iloc[0])], "blocks": [int(frame["b"].iloc[0])], "beam": [g.beam], "entry": [g.entry],
            "vids": [frame["vid"].to_numpy(np.int64).tobytes()], "weights": [frame["weight"].to_numpy(np.int64).tobytes()], "units": [unit.tobytes()],
            "groups": [g.groups.astype(np.int32).tobytes()], "levels": [[lv.astype(np.int32).tobytes() for lv in g.levels]],
        })

    graphs = placed.groupBy("dims", "shard").applyInPandas(make, "dims int, shard int, blocks int, beam int, entry int, vids binary, weights binary, units binary, groups binary, levels array<binary>")
    graphs = stage_table(graphs, "hnsw-graphs")
    # every block of queries meets every shard's graph: one task each, both of bounded size
    sent = graphs.withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    asked = placed.withColumn("to", F.explode(F.sequence(F.lit(0), F.col("s") - 1))).select("dims", F.col("to").alias("shard"), "block", "vid", "unit")

    def ask(graph: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        if not len(graph) or not len(queries):
            return pd.DataFrame({"vid": [], "links": [], "root": []}).astype("int64")
        row = graph.iloc[0]
        vids, weights = np.frombuffer(row["vids"], np.int64), np.frombuffer(row["weights"], np.int64)
        units = np.frombuffer(row["units"], np.float64).reshape(len(vids), -1)
        levels = [np.frombuffer(lv, np.int32).reshape(len(vids), -1).astype(np.int64) for lv in row["levels"]]
        g = Graph(units.astype(np.float32), levels, int(row["entry"]), int(row["beam"]), np.frombuffer(row["groups"], np.int32).astype(np.int64))
        asking, qid = _matrix(queries["unit"].tolist()), queries["vid"].to_numpy(np.int64)
        count = np.zeros(len(qid), np.int64)
        names, place = np.unique(np.concatenate([qid, vids]), return_inverse=True)
        at_q, at_v = place[: len(qid)], place[len(qid) :]
        union = _Union(len(names))
        crowd, met = [], []
        for who, node, crowded in walk(g, asking.astype(np.float32), threshold, g.beam):
            w, m = _met(who[crowded], g.groups[node[crowded]])
            crowd.append(w)
            met.append(m)
            w, v = who[~crowded], node[~crowded]
            real = (np.einsum("kd,kd->k", asking[w], units[v]) >= threshold) & (qid[w] != vids[v])
            w, v = w[real], v[real]
            np.add.at(count, w, weights[v])
            union.add(at_q[w], at_v[v])
        if not g.beam:
            crowd, met = [np.arange(len(qid))], [np.zeros(len(qid), np.int64)]
        for who, members in crowds(np.concatenate(crowd), np.concatenate(met), g.groups) if crowd else ():
            hit = (asking[who] @ units[members].T >= threshold) & (qid[who][:, None] != vids[members])
            count[who] += (hit @ weights[members].astype(np.float64)).astype(np.int64)
            mine, its = at_q[who], at_v[members]
            while True:
                low = np.minimum(mine, np.where(hit, its, len(names)).min(1))
                both = np.minimum(its, np.where(hit, low[:, None], len(names)).min(0))
                if (low == mine).all() and (both == its).all():
                    break
                mine, its = low, both
            union.add(np.concatenate([at_q[who], at_v[members]]), np.concatenate([mine, its]))
        label = union.labels()
        own = np.flatnonzero((label[at_q] != at_q) | (count > 0))
        other = np.flatnonzero(label[at_v] != at_v)
        return pd.DataFrame({
            "vid": np.concatenate([qid[own], vids[other]]), "links": np.concatenate([count[own], np.zeros(len(other), np.int64)]),
            "root": np.concatenate([names[label[at_q[own]]], names[label[at_v[other]]]]),
        })

    return sent.groupBy("dims", "shard", "block").cogroup(asked.groupBy("dims", "shard", "block")).applyInPandas(ask, "vid bigint, links bigint, root bigint")


def near_duplicates(rows: DataFrame, threshold: float = THRESHOLD, shard: int = SHARD, shards: int = SHARDS) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row of (vec_id, embedding)."""
    rows = rows.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.transform("embedding", lambda x: x.cast("double") + 0.0).alias("e"))
    usable = F.coalesce((F.size("e") > 0) & ~F.exists("e", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("e", lambda x: x != 0.0), F.lit(False))
    mark = F.when(usable, F.sha2(F.array_join(F.transform("e", lambda x: x.cast("string")), ","), 256))
    marked = stage_table(rows.select("vec_id", "e", mark.alias("mark")), "hnsw-rows")
    classes = marked.where(F.col("mark").isNotNull()).groupBy("mark").agg(F.min("vec_id").alias("least"), F.count(F.lit(1)).alias("weight"), F.first("e").alias("e"))
    # numbers are fixed once the table is written
    classes = stage_table(classes.select(F.monotonically_increasing_id().alias("vid"), "mark", "least", "weight", F.size("e").alias("dims"), "e"), "hnsw-classes")
    packed = classes.select("vid", "dims", "weight", "e").mapInPandas(_packed, "vid bigint, dims int, weight bigint, unit binary")
    parts = stage_table(links(packed, threshold, shard, shards), "hnsw-links")
    linked = components(parts.select(F.col("vid").alias("a"), F.col("root").alias("b")))
    counts = parts.groupBy("vid").agg(F.sum("links").alias("links"))
    members = classes.select("vid", "least").join(linked, F.col("vid") == F.col("node")).select("vid", "least", "root")
    names = members.groupBy("root").agg(F.min("least").alias("component_id"))
    found = members.join(names, "root").select("vid", "component_id").join(counts, "vid", "left")
    per_class = classes.select("vid", "mark", "least", "weight").join(found, "vid", "left").select(
        F.col("mark").alias("of"), F.coalesce("component_id", "least").alias("component_id"), (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links")
    )
    out = marked.select("vec_id", "mark").join(per_class, F.col("mark") == F.col("of"), "left")
    component = F.when(F.col("mark").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("bigint").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"))


def op1_hnsw_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicate links of all embeddings."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
