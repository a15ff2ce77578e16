"""User-defined functions for SQL users, registered by `register(spark)`."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ngraph.functions import similarity as S


class KnnWalk:
    """Table function over a graph partitioned by part: rows (part, node_id, point, near, asks) -> walks' results.

    Rows with asks = true are queries, the others the part's nodes with their neighbour ids."""

    def __init__(self):
        self.rows: list = []

    def eval(self, row):
        self.rows.append((row["part"], row["node_id"], row["point"], row["near"], row["asks"]))

    def terminate(self):
        from ngraph.operators.search_kernel import Subgraph, walk

        if not self.rows:
            return
        sim = S.euclidean()
        inside = [r for r in self.rows if not r[4]]
        sub = Subgraph.of([r[1] for r in inside], [r[2] for r in inside], [r[3] or [] for r in inside], sim)
        for part, ident, point, _, asks in self.rows:
            if asks:
                got = walk(sub, sim.prepare([point]), ident, 10, sim, budget=len(inside))
                for x, s in zip(got.ids.tolist(), got.sims.tolist(), strict=True):
                    yield int(ident), int(part), int(x), float(s)


def topk_merge(k: int = 10):
    """Grouped aggregate over (id, sim): the k best as an array of structs, ties to the smaller id."""

    def merge(ident: pd.Series, sim: pd.Series) -> list:
        order = np.lexsort((ident.to_numpy(), -sim.to_numpy()))[:k]
        return [{"id": int(ident.iloc[i]), "sim": float(sim.iloc[i])} for i in order]

    return F.pandas_udf(merge, "array<struct<id:long,sim:double>>", F.PandasUDFType.GROUPED_AGG)


def register(spark: SparkSession) -> None:
    """SQL names: jw_sim, jaro_sim, vec_sim, topk_merge, knn_walk; data source gaussian_mixture."""
    from ngraph.sources.datasource import GaussianMixture

    spark.udf.register("jw_sim", S.jw_sim())
    spark.udf.register("jaro_sim", S.jaro_sim())
    spark.udf.register("topk_merge", topk_merge())
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION vec_sim(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN round(1.0D / (1.0D + sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0.0D, (s, x) -> s + x))), 9)")
    spark.udtf.register("knn_walk", F.udtf(KnnWalk, returnType="query_id long, part int, id long, sim double"))
    spark.dataSource.register(GaussianMixture)
