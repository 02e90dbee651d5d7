"""Connected components of link tables by rounds of contraction.

In each round every node points at the neighbour (or itself) of least hash, pointers are followed once more,
and the links are redrawn between the nodes pointed at. A round at least halves the nodes that still have
links, so the rounds grow with the logarithm of the largest component. Each round is written to the shared
folder; nothing but the count of links comes to the driver. A node of very many links costs no more than its
links: minima are taken before the shuffle and the joins are between written tables, which Spark can split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, tidy


def _order(c):
    return F.struct(F.xxhash64(c).alias("h"), c.alias("id"))


def _pointers(links: DataFrame) -> DataFrame:
    both = links.select(F.col("a").alias("node"), F.col("b").alias("other")).unionByName(
        links.select(F.col("b").alias("node"), F.col("a").alias("other"))
    )
    # the least hash by a long, so that the aggregate stays in a hash table; then the id of that hash
    least = both.groupBy("node").agg(F.min(F.xxhash64("other")).alias("h"), F.min_by("other", F.xxhash64("other")).alias("other"))
    return least.select("node", F.least(_order(F.col("node")), F.struct(F.col("h"), F.col("other").alias("id")))["id"].alias("to"))


@tidy
def components(links: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of links (a, b: long); nodes of one component share their root.

    Self links and repeated links do no harm; rows with a null end are left out. An empty table gives an
    empty result.
    """
    a, b = F.least("a", "b"), F.greatest("a", "b")
    links = cut(links.where("a <> b").select(a.alias("a"), b.alias("b")).distinct(), "links")
    roots = None
    for _ in range(max_rounds):
        if links.isEmpty():
            break
        once = cut(_pointers(links), "pointers")
        ahead = once.select(F.col("node").alias("to"), F.col("to").alias("next"))
        twice = cut(once.join(ahead, "to").select("node", F.col("next").alias("to")), "pointers")
        at_a = twice.select(F.col("node").alias("a"), F.col("to").alias("ra"))
        at_b = twice.select(F.col("node").alias("b"), F.col("to").alias("rb"))
        moved = links.join(at_a, "a").join(at_b, "b").where("ra <> rb")
        links = cut(moved.select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct(), "links")
        step = twice.select(F.col("node").alias("root"), F.col("to"))
        roots = (
            twice.withColumnRenamed("to", "root")
            if roots is None
            else cut(roots.join(step, "root", "left").select("node", F.coalesce("to", "root").alias("root")), "roots")
        )
    else:
        if not links.isEmpty():
            raise RuntimeError(f"components: links are left after {max_rounds} rounds")
    if roots is None:
        return links.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return roots
