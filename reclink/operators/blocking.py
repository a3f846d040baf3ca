"""Which pairs are compared: exhaustive, by key, by predicates, learned, by sorted neighbourhood."""

from __future__ import annotations

import itertools
from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from reclink.sources import shared


def stats(left: DataFrame, right: DataFrame, key: str = "block") -> DataFrame:
    """block, m, n, comparisons: sizes of both sides per block and what comparing them costs."""
    m = left.groupBy(key).agg(F.count("*").alias("m"))
    n = right.groupBy(key).agg(F.count("*").alias("n"))
    return m.join(n, key).withColumn("comparisons", F.col("m") * F.col("n"))


def exhaustive(left: DataFrame, right: DataFrame) -> DataFrame:
    """Every pair; the smaller side is broadcast by the planner if its size allows."""
    return left.crossJoin(right)


def by_key(left: DataFrame, right: DataFrame, l_key: Column, r_key: Column) -> DataFrame:
    """Pairs with equal, non-null keys."""
    return left.join(right, l_key == r_key)


def predicate_keys(df: DataFrame, predicates: Sequence[Sequence[Column]], row_id: str) -> DataFrame:
    """row_id, number of the predicate and key: one row for each conjunction whose parts are all known."""
    keys = [F.when(F.greatest(*(p.isNull().cast("int") for p in ps), F.lit(0)) == 0, F.concat_ws("|", *ps)) for ps in predicates]
    listed = F.array(*(F.struct(F.lit(i).alias("p"), k.alias("key")) for i, k in enumerate(keys)))
    return df.select(row_id, F.explode(listed).alias("x")).select(row_id, "x.p", "x.key").where("key is not null")


def by_predicates(left: DataFrame, right: DataFrame, l_pred: Sequence[Sequence[Column]], r_pred: Sequence[Sequence[Column]], l_id: str, r_id: str) -> DataFrame:
    """Distinct (l_id, r_id) that any conjunction of predicates puts together."""
    a, b = predicate_keys(left, l_pred, l_id), predicate_keys(right, r_pred, r_id)
    return a.join(b, ["p", "key"]).select(l_id, r_id).distinct()


def learn(left: DataFrame, right: DataFrame, truth: DataFrame, candidates: Mapping[str, tuple[Column, Column]], l_id: str, r_id: str, budget: int) -> list[str]:
    """Names of keys that cover the known pairs at least cost, by greedy set cover.

    Costs are summed block products; coverage comes as one row per set of keys a known pair agrees on, of which there are
    two to the number of candidates at most.  Only those counts reach the driver.
    """
    names = list(candidates)
    cost = {}
    for name in names:
        lk, rk = candidates[name]
        row = stats(left.select(lk.alias("block")), right.select(rk.alias("block"))).agg(F.sum("comparisons").alias("c")).first()
        cost[name] = row["c"] or 0
    joined = truth.join(left.select(l_id, *(candidates[n][0].alias(f"l_{n}") for n in names)), l_id).join(right.select(r_id, *(candidates[n][1].alias(f"r_{n}") for n in names)), r_id)
    agreed = joined.select(*(F.coalesce(F.col(f"l_{n}") == F.col(f"r_{n}"), F.lit(False)).alias(n) for n in names))
    cells = [(frozenset(n for n in names if r[n]), r["count"]) for r in agreed.groupBy(*names).count().collect()]
    chosen: list[str] = []
    spent = 0
    while True:
        def gain(n):
            return sum(c for held, c in cells if n in held and not held & set(chosen))

        open_ = [n for n in names if n not in chosen and spent + cost[n] <= budget and gain(n)]
        if not open_:
            return chosen
        best = max(open_, key=lambda n: (gain(n) / max(1, cost[n]), n))
        chosen.append(best)
        spent += cost[best]


def brute_cover(cells, cost, budget) -> set[frozenset]:
    """All affordable key sets of the greatest coverage: the reference for ``learn`` on small inputs."""
    names = list(cost)
    sets = [frozenset(s) for k in range(len(names) + 1) for s in itertools.combinations(names, k) if sum(cost[n] for n in s) <= budget]
    covered = {s: sum(c for held, c in cells if held & s) for s in sets}
    top = max(covered.values())
    return {s for s in sets if covered[s] == top}


def sorted_window(left: DataFrame, right: DataFrame, l_key: Column, r_key: Column, l_id: str, r_id: str, size: int) -> DataFrame:
    """Pairs of a left and a right row at most ``size`` apart in the order of their keys.

    Rows are ranked without a global sort in one task: they are dealt into ranges of the order, each is ranked by itself,
    and ranks go on from range to range.  The dealt rows are written, so that the ranges are the same whenever they are
    read.  A row meets those nearby through cells of ``size`` ranks.
    """
    both = left.select(F.lit(0).alias("s"), F.col(l_id).alias("id"), l_key.alias("k")).unionByName(right.select(F.lit(1).alias("s"), F.col(r_id).alias("id"), r_key.alias("k"))).where("k is not null")
    dealt = shared.materialize(both.repartitionByRange("k", "s", "id").withColumn("range", F.spark_partition_id()), "ranges")
    counts = dealt.groupBy("range").agg(F.count("*").alias("n"))
    ahead = counts.select("range", (F.sum("n").over(W.orderBy("range")) - F.col("n")).alias("ahead"))  # a row per range
    ranked = dealt.join(F.broadcast(ahead), "range").withColumn("rank", F.col("ahead") + F.row_number().over(W.partitionBy("range").orderBy("k", "s", "id")))
    cell = F.floor(F.col("rank") / size).cast("long")
    l = ranked.where("s = 0").select(F.col("id").alias(l_id), F.col("rank").alias("rl"), F.explode(F.array(cell - 1, cell, cell + 1)).alias("cell"))
    r = ranked.where("s = 1").select(F.col("id").alias(r_id), F.col("rank").alias("rr"), cell.alias("cell"))
    return l.join(r, (l["cell"] == r["cell"]) & (F.abs(F.col("rl") - F.col("rr")) <= size)).select(l_id, r_id)
