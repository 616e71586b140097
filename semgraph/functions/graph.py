"""Column, pandas and table functions of the graph model; the kernels use none of the Python ones."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, IntegerType, LongType, StructField, StructType

from semgraph.model import SLOT


def dot(a: str, b: str) -> Column:
    """Sum of products of two float arrays, in the JVM."""
    return F.aggregate(F.zip_with(a, b, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, v: s + v)


def cosine(a: str, b: str) -> Column:
    """Cosine of two float arrays, in the JVM."""
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


@pandas_udf(ArrayType(ArrayType(DoubleType())))
def cosine_udf(a: pd.Series, b: pd.Series) -> pd.Series:
    """The same by Arrow batches: of each vector of a block with each vector of another, a row for each of the first.

    What is no number is given as infinity, since Arrow would make it null; both are over all cosines.
    """
    import numpy as np

    def block(vectors):
        x = np.stack(vectors).astype(float)
        return x, (x * x).sum(1)

    def cosines(x, y):
        (x, xx), (y, yy) = block(x), block(y)
        norm = np.sqrt(xx[:, None] * yy)
        return list(np.divide(x @ y.T, norm, out=np.full(norm.shape, np.inf), where=norm > 0))

    return pd.Series([cosines(x, y) for x, y in zip(a, b)])


def nearest_by_tiles(vectors: DataFrame, tile: int = 1024) -> DataFrame:
    """vec_id, near: the nearest other vector of the same label by cosine to 9 digits, ties to the least id.

    A label is cut into tiles by id and each pair of tiles is a group, compared by matrix products; a group gives
    one row for each of its vectors, so no pair is ever a row and no label is ever in one task.
    """
    import numpy as np

    sizes = vectors.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    tiles = F.ceil(F.col("n") / tile).cast("int")
    own = F.pmod(F.xxhash64("vec_id"), tiles).cast("int")
    pairs = F.transform(F.sequence(F.lit(0), tiles - 1), lambda o: F.struct(F.least(own, o).alias("lo"), F.greatest(own, o).alias("hi"), own.alias("own")))
    rows = vectors.join(F.broadcast(sizes), "label").select("vec_id", "label", "embedding", F.explode(pairs).alias("t")).select("vec_id", "label", "embedding", "t.lo", "t.hi", "t.own")

    def best(df: pd.DataFrame) -> pd.DataFrame:
        x = np.stack(df["embedding"]).astype(float)
        x /= np.sqrt((x * x).sum(1, keepdims=True))
        ids, tile_of = df["vec_id"].to_numpy(), df["own"].to_numpy()
        lo, hi = tile_of == df["lo"].iloc[0], tile_of == df["hi"].iloc[0]
        out = []
        for a, b in [(lo, hi), (hi, lo)][: 1 if (lo == hi).all() else 2]:
            if not a.any() or not b.any():
                continue
            c = np.round(x[a] @ x[b].T, 9)
            c[ids[a][:, None] == ids[b]] = -2
            order = np.argsort(ids[b])
            at = order[np.argmax(c[:, order], 1)]
            near = c[np.arange(len(at)), at]
            out.append(pd.DataFrame({"vec_id": ids[a], "near": ids[b][at], "c": near})[near > -2])
        return pd.concat(out) if out else pd.DataFrame({"vec_id": [], "near": [], "c": []})

    found = rows.groupBy("label", "lo", "hi").applyInPandas(best, "vec_id long, near long, c double")
    return found.groupBy("vec_id").agg(F.min_by("near", F.struct(-F.col("c"), "near")).alias("near"))


@pandas_udf(DoubleType())
def gini(v: pd.Series) -> float:
    """Gini coefficient of non-negative numbers; a grouped aggregate."""
    x = v.sort_values().to_numpy(float)
    n, total = len(x), x.sum()
    return float((2 * (x * range(1, n + 1)).sum() / (n * total)) - (n + 1) / n) if n and total else 0.0


@udtf(returnType=StructType([StructField("pos", IntegerType()), StructField("src", LongType()), StructField("dst", LongType())]))
class EulerTour:
    """Rows of a closed tour through arcs given as 'src-dst' words; each arc once."""

    def eval(self, arcs: str):
        from semgraph.operators.walks import euler_tour

        given = [(*map(int, a.split("-")), 0, 0, 0, 0) for a in arcs.split()]
        for i, a in enumerate(euler_tour(given).arcs):
            yield i, a[0], a[1]


def register(spark: SparkSession) -> None:
    """euler_tour(arcs) as a table function and quad_code(a, b, c, d) as a SQL function of the session."""
    spark.udtf.register("euler_tour", EulerTour)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION quad_code(a BIGINT, b BIGINT, c BIGINT, d BIGINT) RETURNS BIGINT RETURN ((a * {SLOT} + coalesce(b + 1, 0)) * {SLOT} + coalesce(c + 1, 0)) * {SLOT} + d")
