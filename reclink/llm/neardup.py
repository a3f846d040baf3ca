"""Near-duplicate documents: SetSketch registers, banded, judged by likelihood, confirmed on the full sets.

Method: a document's set is its distinct word shingles.  Each of ``m`` registers keeps the smallest of the elements'
exponential hash values, truncated to an exponent of base ``b``: registers of a union are the larger of two registers
(mergeable), and two sets share a register with a probability close to their similarity (locality-sensitive).
Documents with equal sets collapse into one class first; only classes are compared.  Bands of ``ROWS`` registers give
buckets.  A pair that shares a bucket is judged by the likelihood of its similarity given how many registers are
larger, smaller and equal and the exact sizes; the pairs that may reach the threshold are confirmed on the full sets.

Groups are never expanded into all pairs.  Each class is first held against its buckets' pivots, which joins a group of
copies into few components.  Members of one bucket that are then still in different components remain: in a bucket of
up to ``DIRECT`` members each is compared with each; in a crowded one, members are held against a hub, and of the others
only those are compared that share a rare difference from it, which every linked pair does (``_around_hubs``).  No
candidates are capped.

Edge cases: null or blank text has an empty set, is linked with nothing and kept; a text of one word is a set of one;
repeated rows are members of one class; rows with a null id have a null component unless linked to others and are kept;
a very long text is sketched whole, 2,048 elements at a time; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from . import base, graph

BASE, RATE, TOP = 1.001, 20.0, (1 << 16) - 1
BANDS, ROWS = 40, 5
REGISTERS = BANDS * ROWS
#: Pairs whose likeliest similarity is this far below the threshold are dropped: five standard errors of the estimate.
MARGIN = 5.0
#: Members of a bucket up to which each is compared with each; in larger ones members are compared through a hub.
DIRECT = 16

_MIX1, _MIX2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_RNG = np.random.Generator(np.random.PCG64(20240229))
_BYTE = _RNG.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_STEP = np.uint64(0x9E3779B97F4A7C15) | np.uint64(1)
_FACTORS = _RNG.integers(1, 1 << 63, REGISTERS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_POWERS = [np.ones(1, dtype=np.uint64)]


def _powers(n: int) -> np.ndarray:
    if len(_POWERS[0]) < n:
        _POWERS[0] = np.cumprod(np.concatenate([[np.uint64(1)], np.full(max(64, 2 * n), _STEP)]), dtype=np.uint64)
    return _POWERS[0]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that scatters them."""
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


def word_hashes(text: str) -> np.ndarray:
    """64-bit hashes of the words of a text, A-Z lower-cased, in order; words are what ASCII white space separates."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), dtype=np.uint8)
    if not len(raw):
        return np.zeros(0, dtype=np.uint64)
    space = _SPACE[raw]
    first = ~space
    first[1:] &= space[:-1]
    starts = np.flatnonzero(first)
    if not len(starts):
        return np.zeros(0, dtype=np.uint64)
    place = np.arange(len(raw)) - np.repeat(starts, np.diff(np.append(starts, len(raw)))) if starts[0] == 0 else None
    if place is None:
        raw, space = raw[starts[0] :], space[starts[0] :]
        starts = starts - starts[0]
        place = np.arange(len(raw)) - np.repeat(starts, np.diff(np.append(starts, len(raw))))
    value = _BYTE[raw] * _powers(int(place.max()) + 1)[place]
    value[space] = 0
    return mix(np.add.reduceat(value, starts))


def shingles(text: str | None, size: int) -> np.ndarray:
    """Sorted distinct hashes of a text's runs of ``size`` words; of the whole sequence where it has fewer."""
    words = word_hashes(text or "")
    if not len(words):
        return words
    size = min(size, len(words))
    n = len(words) - size + 1
    h = words[:n].copy()
    for k in range(1, size):
        h = mix(h + np.uint64(k)) * _STEP + words[k : k + n]
    return np.unique(mix(h))


def registers(elements: np.ndarray) -> np.ndarray:
    """SetSketch registers of a set of hashes."""
    low = np.zeros(REGISTERS, dtype=np.uint64)
    for at in range(0, len(elements), 2048):
        np.maximum(low, (_FACTORS[:, None] * elements[None, at : at + 2048]).max(axis=1), out=low)
    smallest = -np.log1p(-((~low).astype(np.float64) + 0.5) / 2.0**64) / RATE  # the smallest of exponential values
    return np.clip(np.floor(1 - np.log(smallest) / np.log(BASE)), 0, TOP).astype(np.uint16)


def likeliest(k1: np.ndarray, k2: np.ndarray, n1: np.ndarray, n2: np.ndarray, steps: int = 60) -> np.ndarray:
    """The similarity of the greatest joint likelihood for each row of registers, given the sets' sizes."""
    more, less = (k1 > k2).sum(1).astype(float), (k1 < k2).sum(1).astype(float)
    equal = k1.shape[1] - more - less
    u = n1 / (n1 + n2)
    v = 1 - u
    top = np.minimum(u / v, v / u)

    def p(x):
        return -np.log1p(-np.clip(x, 0, 1) * (BASE - 1) / BASE) / np.log(BASE)

    best, best_j = np.full(len(u), -np.inf), np.zeros(len(u))
    for j in np.linspace(0, 1, steps + 1):
        jj = j * top
        a, b = p(u - v * jj), p(v - u * jj)
        score = sum(np.where(c > 0, c * np.log(np.maximum(q, 1e-12)), 0) for c, q in ((more, a), (less, b), (equal, 1 - a - b)))
        best_j = np.where(score > best, jj, best_j)
        best = np.maximum(best, score)
    return best_j


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def _fingerprint(s: np.ndarray) -> tuple[int, int]:
    """128 bits that depend on the set only."""
    with np.errstate(over="ignore"):
        return tuple(int(_signed(np.array([mix(mix(s ^ c)).sum(dtype=np.uint64) + np.uint64(len(s))]))[0]) for c in (np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)))


def sketches(docs: DataFrame, size: int, keep: Sequence[str] = ()) -> DataFrame:
    """doc_id, ``keep``, n_shingles, f1, f2 (null where the set is empty), registers."""
    base.ship(docs.sparkSession)
    own = docs.select(F.col("doc_id").cast("long"), *keep, F.col("text").cast("string"))
    names, made = own.columns[:-1], ("n_shingles", "f1", "f2", "registers")
    schema = own.drop("text").schema.add("n_shingles", "long").add("f1", "long").add("f2", "long").add("registers", "binary")

    def run(batches):
        base.release()
        for b in batches:
            out: list[list] = [[], [], [], []]
            for text in b.column(len(names)):
                s = shingles(text.as_py(), size)
                f = _fingerprint(s) if len(s) else (None, None)
                for to, v in zip(out, (len(s), *f, registers(s).tobytes() if len(s) else None)):
                    to.append(v)
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *(pa.array(v, t) for v, t in zip(out, (pa.int64(), pa.int64(), pa.int64(), pa.binary())))], names=[*names, *made])

    return own.mapInArrow(run, schema)


def _plausible(pairs: DataFrame, reps: DataFrame, threshold: int) -> DataFrame:
    """Of pairs (a, b), those whose similarity may reach the threshold, with the likeliest one: a, b, est."""
    side = lambda x: reps.select(F.col("class").alias(x), F.col("n_shingles").alias(f"n_{x}"), F.col("registers").alias(f"r_{x}"))
    both = pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b")
    floor = threshold / 100 - MARGIN * (threshold / 100 * (1 - threshold / 100) / REGISTERS) ** 0.5

    def run(batches):
        base.release()
        for b in batches:
            if not b.num_rows:
                continue
            at = {n: b.column(i) for i, n in enumerate(b.schema.names)}
            k1, k2 = (np.stack([np.frombuffer(x.as_py(), dtype=np.uint16) for x in at[c]]) for c in ("r_a", "r_b"))
            est = likeliest(k1, k2, *(at[c].to_numpy(zero_copy_only=False).astype(float) for c in ("n_a", "n_b")))
            keep = pa.array(est >= floor)
            yield pa.RecordBatch.from_arrays([at["a"].filter(keep), at["b"].filter(keep), pa.array(est).filter(keep)], names=["a", "b", "est"])

    return both.mapInArrow(run, "a long, b long, est double")


class _Sets:
    """Full sets (f1, f2, elements) of the classes asked for so far, each made from a text once."""

    def __init__(self, docs: DataFrame, reps: DataFrame, size: int):
        self.texts = docs.select(F.col("doc_id").cast("long").alias("first"), F.col("text").cast("string")).where("text is not null")
        self.reps, self.size, self.known = reps, size, None

    def of(self, classes: DataFrame) -> DataFrame:
        """class, elements: of these classes, and of those asked for before."""
        need = classes.select("class").distinct()
        if self.known is not None:
            need = need.join(self.known, "class", "left_anti")
        need = self.reps.select("class", "f1", "f2", "first").join(need, "class")
        size = self.size

        def run(batches):
            base.release()
            for b in batches:
                s = [shingles(t.as_py(), size) for t in b.column(1)]
                f = [_fingerprint(x) for x in s]
                values = pa.array(_signed(np.concatenate([*s, np.zeros(0, dtype=np.uint64)])))
                offsets = pa.array(np.cumsum([0, *(len(x) for x in s)]), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in f], pa.int64()), pa.array([x[1] for x in f], pa.int64()), pa.ListArray.from_arrays(offsets, values)], names=["f1", "f2", "elements"])

        made = self.texts.join(need.select("first").distinct(), "first").select("first", "text").mapInArrow(run, "f1 long, f2 long, elements array<long>")
        made = base.materialize(made.join(need.select("f1", "f2", "class"), ["f1", "f2"]).select("class", "elements").dropDuplicates(["class"]), "sets")
        self.known = made if self.known is None else self.known.unionByName(made)
        return self.known


def _confirmed(pairs: DataFrame, sets: _Sets, threshold: int) -> DataFrame:
    """Of pairs (a, b), those whose full sets reach the threshold: u, v."""
    held = sets.of(pairs.select(F.col("a").alias("class")).union(pairs.select("b")))
    side = lambda x: held.select(F.col("class").alias(x), F.col("elements").alias(f"s_{x}"))
    both = pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b")
    common = F.size(F.array_intersect("s_a", "s_b"))
    union = F.size("s_a") + F.size("s_b") - common
    return both.where(common * 100 >= union * threshold).select(F.col("a").alias("u"), F.col("b").alias("v"))


def _alike(x: str, y: str, threshold: int):
    """Sizes that allow the threshold."""
    return (F.col(x) * 100 >= F.col(y) * threshold) & (F.col(y) * 100 >= F.col(x) * threshold)


def _hubs(crowded: DataFrame, links: DataFrame, roots: DataFrame) -> DataFrame:
    """class, root, n_shingles, hub: each member of a crowded bucket with the class at the middle of the component that
    most of the bucket's members are in."""
    degree = links.select(F.col("u").alias("class")).union(links.select("v")).groupBy("class").agg(F.count("*").alias("d"))
    middle = degree.join(roots, F.col("class") == F.col("node")).groupBy("root").agg(F.max(F.struct("d", "class")).alias("x")).select("root", F.col("x.class").alias("middle"))
    share = crowded.groupBy("key", "root").agg(F.count("*").alias("n")).groupBy("key").agg(F.max(F.struct("n", "root")).alias("x")).select("key", F.col("x.root").alias("root"))
    hub = share.join(middle, "root", "left").select("key", F.coalesce("middle", "root").alias("hub"))
    return crowded.join(hub, "key").select("class", "root", "n_shingles", "hub").distinct()


def _around_hubs(spots: DataFrame, sets: _Sets, threshold: int) -> tuple[DataFrame, DataFrame]:
    """Links (u, v) of members to their hub, and pairs (a, b) of members around one hub that may be linked, complete.

    A member is what it lacks of its hub's set and what it has besides: the rest, r elements.  Two members that both
    reach the threshold with the hub are in one component.  Of any other pair one is far from the hub, and with sizes x
    and y, hub's size p and cx, cy elements in common with it, the members' rests must share
    (x + y) t / (100 + t) - (cx + cy - p) elements or more: for every member this is more than
    (100 lacking + t besides) / (100 + t), whoever the far partner is, and for a far one at least
    ((x + p) t - (100 + t) cx) / 100.  So, with the elements of rests ordered from the rarest around that hub, two
    linked members share one of the first few, and few members share those.
    """
    t, whole = threshold, 100 + threshold
    held = sets.of(spots.select("class").union(spots.select("hub")))
    # a hub has more members than ``DIRECT``, so this many copies of its set are fewer than they
    hubs = held.join(spots.select(F.col("hub").alias("class")).distinct(), "class").select(F.col("class").alias("hub"), F.col("elements").alias("p"), F.explode(F.sequence(F.lit(0), F.lit(DIRECT - 1))).alias("salt"))
    with_sets = spots.withColumn("salt", F.pmod(F.xxhash64("class"), F.lit(DIRECT)).cast("int")).join(held.withColumnRenamed("elements", "s"), "class").join(hubs, ["hub", "salt"])
    rest = with_sets.select("hub", "salt", "class", "root", "n_shingles", F.size("p").alias("n_hub"), F.array_except("p", "s").alias("lacks"), F.array_except("s", "p").alias("besides"))
    rest = rest.withColumn("common", F.col("n_hub") - F.size("lacks")).withColumn("over", t * (F.col("n_shingles") + F.col("n_hub")) - whole * F.col("common"))
    rest = base.materialize(rest, "rests")
    near = rest.where("over <= 0 and class <> hub").select(F.col("class").alias("u"), F.col("hub").alias("v"))
    far = rest.where("over > 0").select("hub").distinct().select("hub", F.explode(F.sequence(F.lit(0), F.lit(DIRECT - 1))).alias("salt"))
    rest = rest.join(far, ["hub", "salt"], "left_semi")
    size = F.size("lacks") + F.size("besides")
    rest = rest.withColumn("r", size).withColumn("short", size - F.floor((100 * F.size("lacks") + t * F.size("besides")) / F.lit(float(whole)) + 1e-9))
    rest = rest.withColumn("long", F.when(F.col("over") > 0, F.greatest("short", size - F.ceil(F.col("over") / 100.0 - 1e-9) + 1)).otherwise(F.col("short")))
    each = rest.select("hub", "class", "root", "n_shingles", "common", "n_hub", "r", "short", "long", (F.col("over") > 0).alias("far"), F.explode(F.concat("lacks", "besides")).alias("element"))
    often = each.groupBy("hub", "element").agg(F.count("*").alias("often"))
    each = each.join(often.where("often > 1"), ["hub", "element"], "left")  # an element of one member joins nothing
    each = each.withColumn("place", F.row_number().over(W.partitionBy("hub", "class").orderBy(F.coalesce("often", F.lit(1)), "element")))
    each = base.materialize(each.where("place <= long and often is not null").drop("often"), "prefixes")
    a = each.where("far").select("hub", "element", *(F.col(c).alias(f"{c}_a") for c in ("class", "root", "n_shingles", "common", "n_hub", "r", "short", "place")))
    b = each.where("place <= short").select("hub", "element", *(F.col(c).alias(f"{c}_b") for c in ("class", "root", "n_shingles", "common", "r", "far", "place")))
    shared = F.least(F.col("r_a") - F.col("place_a"), F.col("r_b") - F.col("place_b")) + 1  # if this is the first they share
    meets = (F.col("root_a") != F.col("root_b")) & _alike("n_shingles_a", "n_shingles_b", t) & (~F.col("far_b") | ((F.col("class_a") < F.col("class_b")) & (F.col("place_a") <= F.col("short_a"))))
    enough = whole * (shared + F.col("common_a") + F.col("common_b") - F.col("n_hub_a")) >= t * (F.col("n_shingles_a") + F.col("n_shingles_b"))
    pairs = a.join(b, ["hub", "element"]).where(meets & enough)
    return near, pairs.select(F.least("class_a", "class_b").alias("a"), F.greatest("class_a", "class_b").alias("b"))


def link(docs: DataFrame, size: int = 5, threshold: int = 80, keep: Sequence[str] = ()) -> DataFrame:
    """doc_id, ``keep``, n_shingles, component_id, kept: documents linked where sets of ``size``-word shingles share
    ``threshold`` percent of their union or more."""
    rows = base.materialize(sketches(docs, size, keep), "sketches")
    reps = rows.where("f1 is not null").groupBy("f1", "f2").agg(F.min("doc_id").alias("first"), F.min("n_shingles").alias("n_shingles"), F.min("registers").alias("registers"), F.count("*").alias("copies"))
    reps = base.materialize(reps.withColumn("class", F.monotonically_increasing_id()), "classes")  # numbered once, as written
    width = 2 * ROWS
    keys = F.expr(f"transform(sequence(0, {BANDS - 1}), i -> xxhash64(i, substring(registers, i * {width} + 1, {width})))")
    members = reps.select(F.explode(keys).alias("key"), "class", "n_shingles")
    shared = members.groupBy("key").agg(F.count("*").alias("n"), F.min(F.struct("class", "n_shingles")).alias("p")).where("n > 1")
    members = members.join(shared.select("key", F.col("p.class").alias("pivot"), F.col("p.n_shingles").alias("n_pivot")), "key")
    members = base.materialize(members, "buckets")
    sets = _Sets(docs, reps, size)
    # first each class against its buckets' pivots: the two likeliest of them
    near = members.where((F.col("class") != F.col("pivot")) & _alike("n_shingles", "n_pivot", threshold)).select(F.col("class").alias("a"), F.col("pivot").alias("b")).distinct()
    likely = F.slice(F.sort_array(F.collect_list(F.struct("est", "b")), asc=False), 1, 2)  # of at most BANDS pivots
    best = _plausible(near, reps, threshold).groupBy("a").agg(likely.alias("best")).select("a", F.explode("best.b").alias("b"))
    best = base.materialize(best, "pairs")
    links = base.materialize(_confirmed(best, sets, threshold), "links")
    base.discard(best)
    roots = base.materialize(graph.components(links), "roots")
    # then members of one bucket that are still apart: in small buckets each with each, in crowded ones around a hub
    placed = members.join(roots, F.col("class") == F.col("node"), "left").select("key", "class", "n_shingles", F.coalesce("root", "class").alias("root"))
    apart = placed.groupBy("key").agg(F.count("*").alias("n"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("key", "n")
    placed = base.materialize(placed.join(apart, "key"), "apart")
    base.discard(members)
    few = placed.where(F.col("n") <= DIRECT)
    other = few.select("key", *(F.col(c).alias(f"{c}_2") for c in ("class", "n_shingles", "root")))
    direct = few.join(other, "key").where((F.col("class") < F.col("class_2")) & (F.col("root") != F.col("root_2")) & _alike("n_shingles", "n_shingles_2", threshold))
    spots = base.materialize(_hubs(placed.where(F.col("n") > DIRECT), links, roots), "spots")
    to_hub, around = _around_hubs(spots, sets, threshold)
    pairs = direct.select(F.col("class").alias("a"), F.col("class_2").alias("b")).union(around).distinct()
    rest = base.materialize(_plausible(pairs, reps, threshold), "pairs")
    base.discard(placed)
    links = links.union(to_hub).union(_confirmed(rest, sets, threshold))
    roots = base.materialize(graph.components(links), "roots")
    named = reps.join(roots, F.col("class") == F.col("node"), "left").select("class", "f1", "f2", "first", "copies", F.coalesce("root", "class").alias("root"))
    least = named.groupBy("root").agg(F.min("first").alias("component_id"), F.sum("copies").alias("n")).where("n > 1")
    named = named.join(least.select("root", "component_id"), "root").select("f1", "f2", "component_id")
    done = rows.drop("registers").join(named, ["f1", "f2"], "left").withColumn("component_id", F.coalesce("component_id", "doc_id"))
    return done.select("doc_id", *keep, "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def unique(docs: DataFrame, size: int = 5, threshold: int = 80) -> DataFrame:
    """The rows of ``docs``, one of each group of linked documents: the one with the smallest id.

    Rows that repeat an id and a text are one row, whatever else they hold (any one of them stays); rows with one id and
    different texts are documents of their own.  A row without an id counts under a number made of its text, so that it
    stays unless it repeats another one or is linked to a row with an id.  Null and blank texts are linked with nothing.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    keyed = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col("doc_id").cast("long").alias("id"), text.alias("text"))
    keyed = keyed.select("row", "text", F.xxhash64("text").alias("h1"), F.xxhash64(F.lit(7), "text").alias("h2"), "id")
    keyed = keyed.withColumn("id", F.coalesce("id", -1 - F.shiftrightunsigned("h1", 1)))
    found = link(keyed.select(F.col("id").alias("doc_id"), "text", "h1", "h2"), size, threshold, ("h1", "h2"))
    stay = base.materialize(found.where("kept").select(F.col("doc_id").alias("id"), "h1", "h2").distinct(), "kept")
    return keyed.join(stay, ["id", "h1", "h2"]).select("id", "h1", "h2", "row").dropDuplicates(["id", "h1", "h2"]).select("row.*")


def op9_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, by sets of two-word shingles at a similarity of 0.8."""
    return link(base.table(spark, sf_dir, "documents"), size=2, threshold=80)
