"""What the operators of this subpackage share: materialising, shipping code to executors, bounded caches."""

from __future__ import annotations

import ctypes
import gc
import os
import tempfile
import zipfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reclink.sources.shared import discard, materialize

__all__ = ["discard", "materialize"]

_SHIPPED: set[str] = set()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, read by Spark only, so that any store it knows will do."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ship(spark: SparkSession) -> None:
    """Make this package importable in Python workers, wherever they run."""
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    target = os.path.join(tempfile.mkdtemp(prefix="reclink-code-"), "reclink_code.zip")
    with zipfile.ZipFile(target, "w") as z:
        for folder, _, names in os.walk(root):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    spark.sparkContext.addPyFile(target)
    _SHIPPED.add(app)


def running(items: str, kind: str, step: str, make: str, block: int = 256) -> str:
    """SQL: the arrays of ``make`` of each item put together, an array of ``kind``.

    ``make`` sees an item x and the state acc.at before it, an int from 0 that ``step`` carries over an item x from t.  An
    array that grows by one is copied each time, so items are worked on in blocks, whose first states come from a pass
    over the blocks: the cost of a text does not grow with the square of its matches.
    """
    starts = f"""aggregate(blocks, struct(0 as at, cast(array() as array<int>) as got),
      (acc, b) -> struct(aggregate(b, acc.at, (t, x) -> {step}) as at, concat(acc.got, array(acc.at)) as got), acc -> acc.got)"""
    inside = f"""aggregate(b, struct(start as at, cast(array() as array<{kind}>) as got),
      (acc, x) -> struct(element_at(transform(array(acc.at), t -> {step}), 1) as at, concat(acc.got, {make}) as got), acc -> acc.got)"""
    cut = f"transform(sequence(0, (size(all) - 1) div {block}), i -> slice(all, i * {block} + 1, {block}))"
    blocks = f"element_at(transform(array({items}), all -> {cut}), 1)"
    return f"element_at(transform(array({blocks}), blocks -> flatten(zip_with(blocks, {starts}, (b, start) -> {inside}))), 1)"


def is_train(col_name: str, modulus: int, held: int):
    """False for rows of the held-out fold: crc32 of the id as text, modulo ``modulus``, equals ``held``."""
    return F.crc32(F.col(col_name).cast("string").cast("binary")) % modulus != held


def hash_fraction(*cols: str):
    """A number in [0, 1) that depends on the values of ``cols`` only."""
    return F.pmod(F.xxhash64(*cols), F.lit(1_000_003)).cast("double") / 1_000_003.0


_HELD: dict[tuple, object] = {}


def held(key: tuple, make: Callable[[], object]):
    """What a Python worker keeps from task to task (a tokenizer, a scorer, its caches): one thing at a time, so that a
    worker that serves one operator after another holds the tables of one only."""
    if key not in _HELD:
        release()
        _HELD[key] = make()
    return _HELD[key]


def release() -> None:
    """Give up what ``held`` keeps, and its memory."""
    if not _HELD:
        return
    _HELD.clear()
    gc.collect()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library: memory goes back when it likes
        pass


class BoundedCache(dict):
    """A dict that computes missing entries and starts over when full, so that its memory is bounded."""

    def __init__(self, make, limit: int):
        super().__init__()
        self.make, self.limit = make, limit

    def __missing__(self, key):
        if len(self) >= self.limit:
            self.clear()
        value = self[key] = self.make(key)
        return value
