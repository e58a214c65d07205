"""The few functions that built-in expressions do not give: bit tests on blocks, Gini of degrees, expansion of blocks."""

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

GINI_ROWS = 1_000_000


def bit_of(bits: pd.Series, pos: pd.Series) -> pd.Series:
    """Whether a block has a bit set; null blocks have none."""
    return pd.Series([b is not None and bool(b[int(p) >> 3] >> (int(p) & 7) & 1) for b, p in zip(bits, pos, strict=True)])


bit_of_udf = F.pandas_udf(bit_of, T.BooleanType())


def bit_test(bitmap: DataFrame, vertices: DataFrame) -> DataFrame:
    """(v, heavy) by an Arrow-batched function over blocks."""
    at = vertices.select("v", F.bitmap_bucket_number(F.col("v") + 1).alias("bucket"), F.bitmap_bit_position(F.col("v") + 1).alias("pos"))
    return at.join(bitmap.select("bucket", "bits"), "bucket", "left").select("v", bit_of_udf("bits", "pos").alias("heavy"))


def gini_of(d: pd.Series) -> float:
    if len(d) > GINI_ROWS:
        raise ValueError("too many values for one task; take gini_exact")
    x = np.sort(d.to_numpy(float))
    n = len(x)
    return float(2 * (np.arange(1, n + 1) * x).sum() / (n * x.sum()) - (n + 1) / n) if n and x.sum() else 0.0


gini_udaf = F.pandas_udf(gini_of, T.DoubleType())


def gini_exact(deg: DataFrame) -> DataFrame:
    """(gini,) from the degree histogram, at any size."""
    hist = deg.groupBy("d").agg(F.count(F.lit(1)).alias("n"))
    before = F.sum("n").over(Window.orderBy("d")) - F.col("n")  # one row per distinct degree
    # the ranks of n equal values after b smaller ones sum to n * b + n * (n + 1) / 2
    ranks = hist.select("d", "n", (F.col("n") * before + F.col("n") * (F.col("n") + 1) / 2).alias("r"))
    n, s = F.sum("n"), F.sum(F.col("n") * F.col("d"))
    return ranks.agg((2 * F.sum(F.col("r") * F.col("d")) / (n * s) - (n + 1) / n).alias("gini"))


@F.udtf(returnType="src bigint, tgt bigint")
class CsrScan:
    """Edges of a block from its arrays."""

    def eval(self, verts: list, offsets: list, targets: list):
        for i, v in enumerate(verts):
            for t in targets[offsets[i] : offsets[i + 1]]:
                yield v, t
