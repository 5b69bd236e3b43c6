"""Connected components of a link table as DataFrame joins.

Each round hooks every node on its smallest smaller neighbour, shortens the
hook chains by doubling, and contracts the links to the roots left over. A
round at least halves the nodes that still have links, so the number of rounds
is logarithmic; no group is ever gathered in one task and nothing but a
yes/no answer reaches the driver: merge hints keep Spark from broadcasting
tables of nodes, which pass through the driver.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import empty, release, written


def connected_components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Rows ``(node, root)`` for every node that has a smaller one in its component.

    ``root`` is the smallest node of the component; the root itself and nodes
    without links have no row. Links are undirected; loops, repeated links and
    links with a null end are ignored. No links give an empty result.
    """
    lo, hi = F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")
    edges = written(links.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).select(lo, hi).distinct())
    parent = None
    while True:
        hooks = written(edges.groupBy("hi").agg(F.min("lo").alias("lo")))
        while True:
            up = hooks.select(F.col("hi").alias("at"), F.col("lo").alias("over"))
            longer = hooks.join(up.hint("merge"), F.col("lo") == F.col("at"), "left")
            longer = written(longer.select("hi", F.coalesce("over", "lo").alias("lo"), F.col("over").isNotNull().alias("moved")))
            release(hooks)
            hooks = longer
            if empty(hooks.where("moved")):
                break
        new = hooks.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
        if parent is None:
            parent, old = written(new), None
        else:
            old, step = parent, hooks.select(F.col("hi").alias("at"), F.col("lo").alias("over"))
            moved = old.join(step.hint("merge"), F.col("root") == F.col("at"), "left").select("node", F.coalesce("over", "root").alias("root"))
            parent = written(moved.unionByName(new))
        release(old)
        low, high = (hooks.select(F.col("hi").alias(f"at_{e}"), F.col("lo").alias(f"over_{e}")) for e in ("lo", "hi"))
        near = edges.join(low.hint("merge"), F.col("lo") == F.col("at_lo"), "left").join(high.hint("merge"), F.col("hi") == F.col("at_hi"), "left")
        near = near.select(F.coalesce("over_lo", "lo").alias("p"), F.coalesce("over_hi", "hi").alias("q"))
        left = written(near.where("p <> q").select(F.least("p", "q").alias("lo"), F.greatest("p", "q").alias("hi")).distinct())
        release(edges)
        release(hooks)
        edges = left
        if empty(edges):
            release(edges)
            return parent

