"""Column expressions that any SQL engine can repeat: seeded uniforms, packed ids."""

from __future__ import annotations

import hashlib

import pandas as pd
from pyspark.sql import Column, SparkSession, functions as F

SEED = 42


def u01(*key: Column | str | int, seed: int = SEED) -> Column:
    """Uniform in [0, 1) from the MD5 of ``seed:key:...``: a retried task draws the same number."""
    parts = [F.lit(str(seed)), *[F.lit(str(k)) if isinstance(k, (str, int)) else k.cast("string") for k in key]]
    return F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 1, 8), 16, 10).cast("double") / 4294967296.0


def u01_value(*key, seed: int = SEED) -> float:
    """:func:`u01` on the driver."""
    text = ":".join(map(str, (seed, *key)))
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16) / 4294967296.0


def pack_id(key: Column, tag: int, kinds: int) -> Column:
    """Ids of several kinds of things in one number space."""
    return key.cast("long") * kinds + tag


def pair_id(a: Column, b: Column) -> Column:
    """Edge id from two ids below 2^31."""
    return F.shiftleft(a.cast("long"), 32).bitwiseOR(b.cast("long"))


def register(spark: SparkSession) -> None:
    """SQL names: ``inverse_ackermann``, the table function ``local_forest`` and the aggregate ``forest_size``."""
    from pyspark.sql.functions import pandas_udf, udtf

    from spanforest.operators.unionfind import spanning_rows

    @pandas_udf("int")
    def inverse_ackermann(n: pd.Series) -> pd.Series:
        # 2, 4, 16, 65536: beyond it 4 holds for any number that can be written down
        return sum((n > x).astype("int32") for x in (2, 4, 16, 65536))

    @pandas_udf("long")
    def forest_size(src: pd.Series, dst: pd.Series) -> int:
        return len(spanning_rows(src.to_numpy(), dst.to_numpy()))

    @udtf(returnType="src: long, dst: long, eid: long")
    class LocalForest:
        """Forest edges of the rows (src, dst, eid, ...) of each partition of a TABLE argument."""

        def __init__(self) -> None:
            self.rows: list[tuple[int, int, int]] = []

        def eval(self, row) -> None:
            self.rows.append((row["src"], row["dst"], row["eid"]))

        def terminate(self):
            import numpy as np

            a = np.array(self.rows, dtype=np.int64).reshape(-1, 3)
            for i in spanning_rows(a[:, 0], a[:, 1]):
                yield tuple(int(x) for x in a[i])

    spark.udf.register("inverse_ackermann", inverse_ackermann)
    spark.udf.register("forest_size", forest_size)
    spark.udtf.register("local_forest", LocalForest)
