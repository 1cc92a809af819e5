"""SQL entry points."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult

#: Edges of one component that the table function takes; larger components belong to ``plans.miner.mine``.
MOST_EDGES = 5_000


class MinePatterns:
    """Patterns of one component with their embeddings and exact support.

    ``mine_patterns(TABLE(edges) PARTITION BY (comp), most)`` over edges (comp, eid, src, dst, slabel, elabel, dlabel) gives
    (k, code, n_emb, support) of each component for all patterns of up to ``most`` edges.  Edge-disjoint embeddings in
    different components never meet, so sums over components are the support in the whole graph.
    """

    @staticmethod
    def analyze(edges: AnalyzeArgument, most: AnalyzeArgument) -> AnalyzeResult:
        from pyspark.sql.types import IntegerType, LongType, StringType, StructType

        return AnalyzeResult(StructType().add("k", IntegerType()).add("code", StringType()).add("n_emb", LongType()).add("support", LongType()))

    def __init__(self) -> None:
        self.edges: list = []
        self.most = 0

    def eval(self, row, most: int):
        self.most = most
        self.edges.append((row["eid"], row["src"], row["dst"], row["slabel"], row["elabel"], row["dlabel"]))
        if len(self.edges) > MOST_EDGES:
            raise RuntimeError(f"a component of more than {MOST_EDGES} edges")

    def terminate(self):
        from edgemine.functions.canonical import canonical, code_text
        from edgemine.functions.independent import measured

        around: dict[int, list[int]] = {}
        for at, (_, src, dst, *_) in enumerate(self.edges):
            around.setdefault(src, []).append(at)
            around.setdefault(dst, []).append(at)
        level = {frozenset([at]) for at in range(len(self.edges))}
        for k in range(1, self.most + 1):
            if not level:
                break
            found: dict[str, list] = {}
            for some in level:
                picked = [self.edges[at] for at in sorted(some)]
                labels = {v: name for _, src, dst, a, _, b in picked for v, name in ((src, a), (dst, b))}
                place = {v: i for i, v in enumerate(sorted(labels))}
                code = canonical(tuple(labels[v] for v in place), tuple((place[src], place[dst], le) for _, src, dst, _, le, _ in picked)).code
                found.setdefault(code_text(code), []).append([eid for eid, *_ in picked])
            for code, embeddings in sorted(found.items()):
                low, high = measured(embeddings, "exact")
                if low != high:
                    raise RuntimeError("exact support is only known as an interval")
                yield k, code, len(embeddings), low
            level = {some | {near} for some in level for at in some for v in self.edges[at][1:3] for near in around[v] if near not in some}


def register(spark: SparkSession) -> None:
    spark.udtf.register("mine_patterns", udtf(MinePatterns))
