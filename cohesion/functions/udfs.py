"""Python functions on Arrow batches, and a table function on a small index."""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from cohesion.plans.index import CohesionIndex


def _h(values) -> int:
    ordered = np.sort(np.asarray(values, dtype=np.int64))[::-1]
    return int(np.minimum(ordered, np.arange(1, len(ordered) + 1)).max(initial=0))


def h_index_udf():
    """Scalar UDF: h-index of an integer array."""

    @pandas_udf("int")
    def h_index(values: pd.Series) -> pd.Series:
        return values.map(_h)

    return h_index


def h_index_aggregate():
    """Grouped aggregate UDF: h-index of a column."""

    @pandas_udf("int")
    def h_index(values: pd.Series) -> int:
        return _h(values)

    return h_index


def block_components(pdf: pd.DataFrame) -> pd.DataFrame:
    """(vid, comp) of the edges (u, v) of one block, for blocks that fit a task."""
    from cohesion.operators.nodes import threshold_labels

    a, b = 2 * pdf["u"].to_numpy(), 2 * pdf["v"].to_numpy() + 1
    for _, vertices, comp in threshold_labels(a, b, np.ones(len(a), dtype=int), np.array([1])):
        return pd.DataFrame({"vid": vertices, "comp": comp})
    return pd.DataFrame({"vid": [], "comp": []})


#: Rows of an index that a table function may carry to each task.
TABLE_FUNCTION_ROWS = 200_000


def community_function(index: CohesionIndex):
    """Table function (q, alpha, beta) -> vid over an index small enough to travel with the function."""
    rows = index.members.select("vid", "node_id", "alpha", "beta", "gamma", "bar").limit(TABLE_FUNCTION_ROWS + 1).collect()
    links = index.adjacency()
    if len(rows) > TABLE_FUNCTION_ROWS or links is None:
        raise ValueError("the index is too large for a table function")
    members = [tuple(r) for r in rows]
    delta, mode = index.delta, index.gamma_mode

    class Community:
        def eval(self, q: int, alpha: int, beta: int):
            inside = [m for m in members if m[2] >= alpha and m[3] >= beta]
            start = next((m[1] for m in inside if m[0] == q), None)
            near = defaultdict(set)
            for a, b, x, y in links:
                if x >= alpha and y >= beta:
                    near[a].add(b)
                    near[b].add(a)
            seen, queue = {start}, [start]
            while queue:
                for other in near[queue.pop()] - seen:
                    seen.add(other)
                    queue.append(other)
            for vid, node, a, _, gamma, bar in inside:
                low = mode == "alpha" or a <= delta
                if start is not None and node in seen and (gamma < alpha if low else gamma < beta and bar < alpha):
                    yield (vid,)

    return F.udtf(Community, returnType="vid: bigint")


def register_sql(index: CohesionIndex, prefix: str = "bi") -> None:
    """Temporary views of an index and SQL functions over them."""
    spark = index.spark
    index.members.createOrReplaceTempView(f"{prefix}_members")
    index.nodes().createOrReplaceTempView(f"{prefix}_nodes")
    index.links.where("kept").createOrReplaceTempView(f"{prefix}_links")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dominates(alpha INT, beta INT, a INT, b INT) RETURNS BOOLEAN RETURN alpha >= a AND beta >= b")


def core_by_sql(index: CohesionIndex, alpha: int, beta: int) -> DataFrame:
    """vids of a bi-core through SQL text over the registered views (bridged mode)."""
    register_sql(index)
    return index.spark.sql(
        "SELECT vid FROM bi_members WHERE dominates(alpha, beta, :a, :b) AND ((alpha <= :d AND gamma < :a) OR (alpha > :d AND gamma < :b AND bar < :a))",
        args={"a": alpha, "b": beta, "d": index.delta},
    )
