"""Functions around the methods: spherical distance, projection, sparse cosines, text of pages, neighbour cells."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

EARTH_M = 6_371_008.8


def haversine(lat1: Column, lon1: Column, lat2: Column, lon2: Column) -> Column:
    """Metres on the sphere between points in degrees."""
    a = F.pow(F.sin(F.radians(lat2 - lat1) / 2), 2) + F.cos(F.radians(lat1)) * F.cos(F.radians(lat2)) * F.pow(F.sin(F.radians(lon2 - lon1) / 2), 2)
    return 2 * EARTH_M * F.asin(F.sqrt(F.least(a, F.lit(1.0))))


def project(lat: Column, lon: Column, lat0: float, lon0: float) -> tuple[Column, Column]:
    """Metres east and north of an origin, equirectangular: for areas of a town's size."""
    return F.radians(lon - lon0) * F.cos(F.radians(F.lit(lat0))) * EARTH_M, F.radians(lat - lat0) * EARTH_M


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def map_cosine(a: Column, b: Column) -> Column:
    """Cosine of two sparse vectors kept as maps."""
    norm = lambda m: F.sqrt(F.aggregate(F.map_values(m), F.lit(0.0), lambda s, x: s + x * x))
    both = F.aggregate(F.map_values(F.map_zip_with(a, b, lambda k, x, y: F.coalesce(x * y, F.lit(0)))), F.lit(0.0), lambda s, x: s + x)
    return F.try_divide(both, norm(a) * norm(b))


def morton(x: Column, y: Column, bits: int = 20) -> Column:
    """Interleaved bits of two non-negative cell numbers: an order that keeps near cells near."""
    out = F.lit(0).cast("long")
    for i in range(bits):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(x, i).bitwiseAND(F.lit(1)), 2 * i)).bitwiseOR(F.shiftleft(F.shiftright(y, i).bitwiseAND(F.lit(1)), 2 * i + 1))
    return out


def register(spark: SparkSession) -> None:
    """SQL names: gs_haversine, and gs_cells as a table function of a point's nine cells."""
    from pyspark.sql.functions import pandas_udf, udtf

    @pandas_udf("double")
    def gs_haversine(lat1: pd.Series, lon1: pd.Series, lat2: pd.Series, lon2: pd.Series) -> pd.Series:
        p1, p2 = np.radians(lat1), np.radians(lat2)
        a = np.sin((p2 - p1) / 2) ** 2 + np.cos(p1) * np.cos(p2) * np.sin(np.radians(lon2 - lon1) / 2) ** 2
        return pd.Series(2 * EARTH_M * np.arcsin(np.sqrt(np.minimum(a, 1))))

    @udtf(returnType="cx: long, cy: long")
    class Cells:
        def eval(self, x: float, y: float, size: float):
            cx, cy = int(x // size), int(y // size)
            for i in (-1, 0, 1):
                for j in (-1, 0, 1):
                    yield cx + i, cy + j

    spark.udf.register("gs_haversine", gs_haversine)
    spark.udtf.register("gs_cells", Cells)


def mean_functions():
    """Grouped-aggregate functions: geometric and harmonic mean of positive values (null without any)."""
    import numpy as np
    import pandas as pd
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("double")
    def geometric(x: pd.Series) -> float:
        x = x[x > 0]
        return float(np.exp(np.log(x).mean())) if len(x) else None

    @pandas_udf("double")
    def harmonic(x: pd.Series) -> float:
        x = x[x > 0]
        return float(len(x) / (1 / x).sum()) if len(x) else None

    return geometric, harmonic
