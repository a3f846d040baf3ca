"""What the operators on embeddings share: which vectors take part, and classes of equal vectors."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SAMPLE_ROWS = 20_000


def valid(name: str = "embedding"):
    """True for a vector that is not null, empty or zero and holds no null or non-finite component."""
    return F.expr(f"coalesce(size({name}) > 0 and forall({name}, x -> x is not null and not isnan(x) and abs(x) < double('infinity')) and exists({name}, x -> x <> 0), false)")


def keyed(rows: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, embedding (null where it takes no part) and h1, h2: a 128-bit name of the vector's components."""
    own = rows.select(F.col(id_col).cast("long").alias("vec_id"), F.when(valid(vec_col), F.col(vec_col).cast("array<double>")).alias("embedding"))
    name = lambda *x: F.when(F.col("embedding").isNotNull(), F.xxhash64(*x))
    return own.withColumn("h1", name("embedding")).withColumn("h2", name(F.lit(7), "embedding"))


def sizes(classes: DataFrame) -> list[int]:
    """The numbers of components that vectors have, in order; a cosine exists between vectors of one size only."""
    return [r["d"] for r in classes.groupBy(F.size("embedding").alias("d")).agg(F.lit(1)).orderBy("d").collect()]


def sample(classes: DataFrame, most: int = SAMPLE_ROWS) -> np.ndarray:
    """About ``most`` vectors of different classes, chosen by hash, as unit rows in the order of their names."""
    n = classes.count()
    some = classes.where(F.pmod(F.xxhash64("class", F.lit(1)), F.lit(1_000_003)) < int(1_000_003 * min(1.0, most / max(1, n))) + (n <= most)).select("class", "embedding").toArrow()
    if not some.num_rows:
        return np.zeros((0, 0))
    x = matrix(some.column("embedding").combine_chunks())[np.argsort(some.column("class").to_numpy(), kind="stable")]
    return unit(x)


def matrix(column) -> np.ndarray:
    """Rows of an Arrow list column of equal sizes."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1)


def unit(x: np.ndarray) -> np.ndarray:
    scale = np.abs(x).max(axis=1, keepdims=True)
    x = x / scale  # squares of very large or small components stay in range
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))
