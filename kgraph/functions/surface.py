"""SQL surface: views, scalar functions and table functions for small inputs."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql.functions import udtf


class _Graph:
    """Edges of one TABLE argument (src, dst, w), held by one task: for small inputs, or partitioned ones."""

    def __init__(self):
        self.rows: list[tuple[int, int, int]] = []

    def eval(self, row: Row) -> Iterator[tuple]:
        self.rows.append((row["src"], row["dst"], row["w"] if "w" in row.asDict() else 1))
        return iter(())

    def _arrays(self):
        import numpy as np

        return (np.array(x, np.int64) for x in zip(*self.rows)) if self.rows else (np.empty(0, np.int64) for _ in range(3))


@udtf(returnType="v bigint, label bigint")
class Components(_Graph):
    def terminate(self):
        import numpy as np

        from kgraph.operators.localforest import roots_of

        src, dst, _ = self._arrays()
        ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
        roots = roots_of(len(ids), ends[: len(src)], ends[len(src) :])
        yield from zip(ids.tolist(), ids[roots].tolist())


@udtf(returnType="src bigint, dst bigint, w bigint")
class Forest(_Graph):
    def terminate(self):
        from kgraph.operators.localforest import forest_of

        src, dst, w = self._arrays()
        for i in forest_of(w, src, dst).tolist():
            yield int(src[i]), int(dst[i]), int(w[i])


@udtf(returnType="v bigint, nbr bigint")
class Neighbors:
    def eval(self, src: int, dst: int):
        yield src, dst
        yield dst, src


def register(spark: SparkSession, edges: DataFrame, labels: DataFrame | None = None, forest: DataFrame | None = None, k: int = 8, seed: int = 42) -> None:
    """Views edges, vertices, labels, forest; functions home_of(v), components(TABLE), forest_of(TABLE), neighbors(src, dst)."""
    edges.createOrReplaceTempView("edges")
    spark.sql("SELECT DISTINCT explode(array(src, dst)) AS v FROM edges").createOrReplaceTempView("vertices")
    if labels is not None:
        labels.createOrReplaceTempView("labels")
    if forest is not None:
        forest.createOrReplaceTempView("forest")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION home_of(v BIGINT) RETURNS INT RETURN CAST(pmod(xxhash64(v, {seed}), {k}) AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION edge_key(w BIGINT, src BIGINT, dst BIGINT) RETURNS STRUCT<w: BIGINT, src: BIGINT, dst: BIGINT> RETURN named_struct('w', w, 'src', src, 'dst', dst)")
    spark.udtf.register("components", Components)
    spark.udtf.register("forest_of", Forest)
    spark.udtf.register("neighbors", Neighbors)
