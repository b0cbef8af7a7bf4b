"""Connected components of a link table, by large-star and small-star rounds.

Every round re-links each node's larger neighbours, then its smaller ones, to
its smallest neighbour; the rounds needed grow with the logarithm of the number
of nodes.  Edges stay distributed; each round is written to the shared folder,
so neither lineage nor the loss of an executor piles up.  Minima are
pre-aggregated before they are shuffled.  The minima of nodes with a great share
of all links, at most ``SPREAD`` times two by their definition, are broadcast to
the links; only those of other nodes meet their links in a shuffle, where no key
has more than a ``SPREAD``-th of them.  The minima and the links of each star are
written before they are read again, so a plan holds one star's joins and two
broadcasts, whatever the round; a plan of both stars repeats each of its inputs
dozens of times, which fills the driver.

``united`` is for link tables with many more links than nodes, such as the
forests of the block pairs of a large group: only one link a node goes through
the rounds, the others are read once more, between the components found so far.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from evenmerge.llm.common import drop_stage, stage_table


#: Links over this number make a node one of the great; LEAST links at least.
SPREAD = 20_000
LEAST = 256


def _star(pairs: DataFrame, least: DataFrame, links: int) -> DataFrame:
    """Rows (u, v, m): m is the smallest of u and its neighbours v, by ``least``; ``links``: how many pairs there are at most."""
    great = max(LEAST, links // SPREAD)
    few = F.broadcast(least.where(F.col("n") >= great).select(F.col("at").alias("hub"), F.col("m").alias("low")))  # pairs / great rows at most
    marked = pairs.join(few, F.col("u") == F.col("hub"), "left")
    near = marked.where(F.col("hub").isNotNull()).select("u", "v", F.col("low").alias("m"))
    rest = marked.where(F.col("hub").isNull()).select("u", "v")
    return near.unionByName(rest.join(least.where(F.col("n") < great), F.col("u") == F.col("at")).select("u", "v", "m"))


def _least(pairs: DataFrame) -> DataFrame:
    """(at, m, n), written: the smallest of each node u and its neighbours v, and how many these are."""
    return stage_table(pairs.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")).select(F.col("u").alias("at"), F.least("u", "m").alias("m"), "n"), "least")


def _links(*ends: tuple[str, str]) -> Column:
    """Several links (u, v) of one row."""
    return F.inline(F.array(*[F.struct(F.col(a).alias("u"), F.col(b).alias("v")) for a, b in ends]))


def _round(links: DataFrame, n: int) -> DataFrame:
    """The links after a large and a small star, written; ``n``: how many there are before."""
    both = links.select(_links(("u", "v"), ("v", "u")))
    least = _least(both)
    large = stage_table(_star(both, least, 2 * n).where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u != v").distinct(), "links")
    drop_stage(least)
    least = _least(large)
    small = stage_table(_star(large, least, 2 * n).select(_links(("v", "m"), ("u", "m"))).where("u != v").distinct(), "links")
    drop_stage(least)
    drop_stage(large)
    return small


def _ordered(edges: DataFrame, a: str, b: str) -> DataFrame:
    """Distinct links (u, v), u the larger; without null ends and loops."""
    return edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).distinct()


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) of every node with a link; root is the smallest node of its component.

    Links with a null end and loops are no links.
    """
    links, seen = stage_table(_ordered(edges, a, b), "links"), None
    n = links.count()
    while True:
        after = _round(links, n)
        drop_stage(links)
        links = after
        now = tuple(links.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == seen:
            break
        seen, n = now, now[0]
    roots = links.select("v").distinct()
    return links.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots.select(F.col("v").alias("node"), F.col("v").alias("root")))


def united(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """As ``components``; the rounds take each node's link to its smallest neighbour, then what still joins two components."""
    links = stage_table(_ordered(edges, a, b), "links")
    roots = stage_table(components(links.groupBy("u").agg(F.min("v").alias("v")), "u", "v"), "roots")
    return joined(roots, links, "u", "v")


def joined(roots: DataFrame, edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) of the components ``roots``, a written table, after further links; these may name nodes that it has not."""
    left, right = roots.select(F.col("node").alias("u"), F.col("root").alias("top")), roots.select(F.col("node").alias("v"), F.col("root").alias("top"))
    # the first ends meet as roots before the second ones are looked up, so a hot second end is few rows
    half = _ordered(edges, a, b).join(left, "u", "left").select(F.coalesce("top", "u").alias("u"), "v").distinct()
    rest = half.join(right, "v", "left").select("u", F.coalesce("top", "v").alias("v")).where("u != v").distinct()
    rest = stage_table(rest, "rest")
    if rest.isEmpty():
        return roots
    tops = stage_table(components(rest, "u", "v"), "tops")
    old = roots.join(tops.select(F.col("node").alias("root"), F.col("root").alias("top")), "root", "left").select("node", F.coalesce("top", "root").alias("root"))
    return old.unionByName(tops.join(roots.select("node"), "node", "left_anti").select("node", "root"))
