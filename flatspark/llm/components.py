"""Connected components by alternating star contractions, on DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flatspark.llm.common import discard, materialise


def _state(edges: DataFrame) -> tuple:
    """Tells whether a round has changed the edges: their number and an order-free hash."""
    return tuple(edges.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(u, v))")).first())


def components(edges: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60) -> DataFrame:
    """(node, root) for each node that has an edge to another; root is the component's smallest node.

    Each round links a node's larger neighbours to the smallest of its neighbourhood, then its
    smaller ones; after about log(n) rounds every component is a star around its smallest node.
    Neighbourhoods are never gathered: a minimum per node is joined back to the edges, and a node
    with very many edges is one that Spark's skewed joins can split. Each round is written to the
    shared folder, and the one before deleted. Loops and repeated edges are allowed; null ends are ignored.
    """
    x, y = F.col(a), F.col(b)
    now = edges.where(x != y).select(F.greatest(x, y).alias("u"), F.least(x, y).alias("v")).distinct()
    now = materialise(now, "edges")
    state = _state(now)
    for _ in range(most_rounds):
        if state[0] == 0:
            break
        both = now.unionAll(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = materialise(large, "edges")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = materialise(small.unionAll(least.select("u", F.col("m").alias("v"))).distinct(), "edges")
        before, state = state, _state(after)
        discard(now, large)
        now = after
        if state == before:
            break
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    roots = now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionAll(roots)
