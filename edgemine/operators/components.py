"""Connected components by alternating star contractions.

Every half round points nodes at the least neighbour they know of.  All joins run
between two freshly written tables, so that the adaptive planner can split the
partition of a hub; nothing is gathered on the driver except two numbers a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from edgemine.session import dropped, written


def _state(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return tuple(row)


def _contract(pairs: DataFrame, keep_all: bool) -> DataFrame:
    """Send the far ends of ``pairs(u, v)`` to the least node seen from ``u``.

    ``keep_all`` False keeps only ends above u (large star); True links every end and u itself (small star).
    """
    least = written(pairs.groupBy("u").agg(F.least("u", F.min("v")).alias("m")), "least") if not keep_all else written(
        pairs.groupBy("u").agg(F.min("v").alias("m")), "least"
    )
    met = pairs.join(least, "u")
    if keep_all:
        moved = met.select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u"), F.col("m").alias("v")))).alias("e"))
        moved = moved.select("e.u", "e.v")
    else:
        moved = met.where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    result = written(moved.where("u <> v").distinct(), "star")
    dropped(least)
    return result


def components(edges: DataFrame, left: str = "src", right: str = "dst", max_rounds: int = 60) -> DataFrame:
    """``(id, comp)`` for every node that has an edge to another; ``comp`` is the least id reachable.

    Null ends, loops and repeated edges are ignored; an empty input gives an empty result.
    """
    now = written(
        edges.select(F.greatest(left, right).alias("u"), F.least(left, right).alias("v"))
        .where(F.col(left).isNotNull() & F.col(right).isNotNull() & (F.col("u") != F.col("v")))
        .distinct(),
        "edges",
    )
    state = _state(now)
    for _ in range(max_rounds):
        if not state[0]:
            break
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        wide = _contract(both, keep_all=False)
        after = _contract(wide, keep_all=True)
        dropped(now)
        dropped(wide)
        now, before, state = after, state, _state(after)
        if state == before:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("v").alias("u"), "v").distinct()
    return now.unionByName(roots).select(F.col("u").alias("id"), F.col("v").alias("comp"))
