"""Functions for SQL: inlined SQL functions, table functions and an aggregate."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession

from sparkmatch.functions.ties import MODULUS, MULTIPLIER, PRIME, SECOND


def register(spark: SparkSession, graphs: dict | None = None) -> list[str]:
    """Install edge_key, owner_block, matching_weight, rmat_edges, neighbors and top_candidates, and views edges_<name> of the given frames."""
    from pyspark.sql.functions import pandas_udf, udtf

    h = lambda x: f"(({x} * {MULTIPLIER}) % {MODULUS})"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION edge_key(u BIGINT, v BIGINT) RETURNS BIGINT RETURN ((({h('least(u, v)')} + greatest(u, v) * {SECOND}) % {PRIME}) * {MULTIPLIER}) % {MODULUS}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION owner_block(idx BIGINT, n BIGINT, p INT) RETURNS INT RETURN CAST(floor(idx * p / greatest(n, 1)) AS INT)")

    @pandas_udf("bigint")
    def matching_weight(w: pd.Series) -> int:
        return int(w.sum())

    spark.udf.register("matching_weight", matching_weight)

    @udtf(returnType="u bigint, v bigint")
    class RmatEdges:
        """Edge draws of one recursive quadrant walk; for large graphs use sources.generators.rmat."""

        def eval(self, scale: int, ef: int, seed: int):
            import random

            r = random.Random(seed)
            for _ in range(ef << scale):
                u = v = 0
                for bit in range(scale):
                    x = r.random()
                    u |= (x >= 0.76) << bit
                    v |= ((0.57 <= x < 0.76) or x >= 0.95) << bit
                yield u, v

    @udtf(returnType="vid bigint, mate bigint, w bigint")
    class Neighbors:
        """Both directions of an edge row: SELECT t.* FROM edges, LATERAL neighbors(u, v, w) t."""

        def eval(self, u: int, v: int, w: int):
            yield u, v, w
            yield v, u, w

    @udtf(returnType="mate bigint, w bigint, place int")
    class TopCandidates:
        """The first k of a list of (w, mate) structs, heaviest first."""

        def eval(self, candidates: list, k: int):
            for i, c in enumerate(sorted(candidates, reverse=True)[:k]):
                yield c[1], c[0], i + 1

    for name, table in (("rmat_edges", RmatEdges), ("neighbors", Neighbors), ("top_candidates", TopCandidates)):
        spark.udtf.register(name, table)
    for name, frame in (graphs or {}).items():
        frame.createOrReplaceTempView(f"edges_{name}")
    return ["edge_key", "owner_block", "matching_weight", "rmat_edges", "neighbors", "top_candidates"]
