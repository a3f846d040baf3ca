"""Secret scan with corpus-wide ownership frequency.

Detectors are regular expressions; each kind's matches are the leftmost non-overlapping ones, given as code-point
intervals.  Every match is a candidate with the hash of its secret part.  Candidates are counted over the whole corpus
by distinct owners and distinct repositories: a value that several owners hold is a widely copied example, one that
stays with a single owner looks live.

All of it is DataFrame expressions and aggregates with map-side sums: no Python runs on executors; a value that a third
of all rows hold is pre-aggregated per owner and repository before it is shuffled.

Edge cases: null text counts as empty; a very long text is scanned whole; a null owner counts as one owner of its own;
repeated rows each give their row and count once as a repository; an empty table gives no rows; extra columns are
ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import base

#: Kind, pattern, group that holds the secret, least code points of it; base kinds first, in order.
BASE_KINDS = (
    ("assign", r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 6),
    ("access", r"AKIA[A-Z0-9]+", 0, 20),
    ("hex", r"(?<![0-9a-f])[0-9a-f]{24,}", 0, 24),
)
MORE_KINDS = (
    ("github", r"gh[pousr]_[A-Za-z0-9]{36,}", 0, 40),
    ("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}", 0, 15),
    ("google", r"AIza[A-Za-z0-9_-]{35}", 0, 39),
    ("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, 30),
    ("urlcred", r"[a-z][a-z0-9+.-]{1,20}://[A-Za-z0-9._%-]{1,64}:([^\s/@:]{3,128})@", 1, 3),
    ("pem", r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----[A-Za-z0-9+/=\s]{16,}", 0, 40),
)
#: What a text must hold, lower-cased, before a kind's pattern runs; hex runs on every text.
GATES = {
    "assign": ("password", "passwd", "secret", "token", "apikey", "api_key"),
    "access": ("akia",), "github": ("gh",), "slack": ("xox",), "google": ("aiza",), "jwt": ("eyj",), "urlcred": ("://",), "pem": ("private key",),
}
KINDS = BASE_KINDS + MORE_KINDS
#: A value that so many owners hold is an example.
EXAMPLE_OWNERS = 3


_SPAN = "struct<s:int,e:int,kind:int,hash:bigint>"


def _spans(kind: int, pattern: str, group: int, least: int) -> str:
    """All matches of ``pattern`` in ``text`` as structs (s, e, kind, hash): running sums over gaps and matches."""
    value = "m" if group == 0 else f"regexp_extract(m, pat{kind}, {group})"
    items = f"filter(zip_with(m{kind}, split(text, pat{kind}), (m, gap) -> struct(length(gap) as skip, length(m) as n, length({value}) as v, xxhash64({value}) as hash)), x -> x.n is not null)"
    make = f"if(x.v >= {least}, array(struct(acc.at + x.skip as s, acc.at + x.skip + x.n as e, {kind} as kind, x.hash as hash)), cast(array() as array<{_SPAN}>))"
    return base.running(items, _SPAN, "t + x.skip + x.n", make).replace(f"pat{kind}", "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'")


def detect(docs: DataFrame, keep: list[str] | None = None) -> DataFrame:
    """``keep`` columns (all, if None) and ``found``: array of (s, e, kind, hash) by start, then kind."""
    names = docs.columns if keep is None else keep
    taken = {c.lower() for c in docs.columns}
    rest = next(p for p in ("zz", "zzz", "zzzz_") if not any(c.startswith(p) for c in taken))
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    own = docs.select(*(F.col(f"`{c}`").alias(f"{rest}{i}") for i, c in enumerate(names)), text.alias("text"))
    low = own.withColumn("low", F.lower("text"))
    kept = [f"{rest}{i}" for i in range(len(names))]
    matches = []
    for k, (kind, pattern, _, _) in enumerate(KINDS):
        all_of = F.regexp_extract_all("text", F.lit(pattern), 0)
        if kind in GATES:
            gate = F.lit(False)
            for g in GATES[kind]:
                gate = gate | F.col("low").contains(g)
            all_of = F.when(gate, all_of)
        matches.append(all_of.alias(f"m{k}"))
    step = low.select(*kept, "text", *matches)
    parts = [F.expr(f"if(size(m{k}) > 0, {_spans(k, p, g, n)}, null)").alias(f"s{k}") for k, (_, p, g, n) in enumerate(KINDS)]
    step = step.select(*kept, *parts)
    none = "cast(array() as array<struct<s:int,e:int,kind:int,hash:bigint>>)"
    joined = "concat(" + ", ".join(f"coalesce(s{k}, {none})" for k in range(len(KINDS))) + ")"
    by = "(a, b) -> case when a.s <> b.s then a.s - b.s when a.kind <> b.kind then a.kind - b.kind else a.e - b.e end"
    step = step.select(*kept, F.expr(f"array_sort({joined}, {by})").alias("found"))
    return step.select(*(F.col(k).alias(n) for k, n in zip(kept, names)), F.col("found"))


def listed(found: str, only_base: bool = False) -> Column:
    """'kind:start:end,...' of an array of spans."""
    names = "array(" + ", ".join(f"'{k[0]}'" for k in KINDS) + ")"
    chosen = f"filter({found}, x -> x.kind < {len(BASE_KINDS)})" if only_base else found
    return F.expr(f"array_join(transform({chosen}, x -> concat(element_at({names}, x.kind + 1), ':', x.s, ':', x.e)), ',')")


def ownership(candidates: DataFrame, example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """(hash, owner, repository) -> (hash, n_owners, n_repositories, example), over all rows."""
    once = candidates.groupBy("hash", "owner", "repository").agg(F.lit(1).alias("one"))
    owners = once.groupBy("hash", "owner").agg(F.count("*").alias("n"))
    return owners.groupBy("hash").agg(F.count("*").alias("n_owners"), F.sum("n").alias("n_repositories")).withColumn("example", F.col("n_owners") >= example_owners)


def scan(docs: DataFrame, owner: str = "source", repository: str = "doc_id", example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """Per row: doc_id, counts per base kind, digest and list of spans, and how many of its values look live or are examples."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select("doc_id", "text", F.col(owner).cast("string").alias("owner"), F.col(repository).cast("string").alias("repository"))
    found = detect(rows.withColumn("of_text", F.xxhash64(text)), ["doc_id", "owner", "repository", "of_text"])
    count = lambda k: F.expr(f"cast(size(filter(found, x -> x.kind = {k})) as long)")
    digest = base.materialize(
        found.select(
            "doc_id", "owner", "repository", "of_text", *(count(k).alias(f"n_{kind[0]}") for k, kind in enumerate(BASE_KINDS)),
            F.sha2(listed("found", True).cast("binary"), 256).alias("base_sha256"), listed("found").alias("spans"),
            F.expr("transform(found, x -> x.hash)").alias("hashes"),
        ), "secrets",
    )
    verdicts = ownership(digest.select(F.explode("hashes").alias("hash"), "owner", "repository"), example_owners)
    held = digest.where(F.size("hashes") > 0).groupBy("doc_id", "of_text").agg(F.first("hashes").alias("hashes"))
    held = held.select("doc_id", "of_text", F.explode("hashes").alias("hash")).groupBy("doc_id", "of_text", "hash").agg(F.count("*").alias("n"))
    judged = held.join(verdicts, "hash").groupBy("doc_id", "of_text").agg(
        F.sum(F.when(F.col("example"), F.col("n")).otherwise(0)).alias("n_example"), F.sum(F.when(~F.col("example"), F.col("n")).otherwise(0)).alias("n_live")
    )
    key = lambda x: F.struct(F.coalesce(F.col(f"{x}.doc_id"), F.lit(-1)), F.col(f"{x}.doc_id").isNull(), F.col(f"{x}.of_text"))
    out = digest.alias("d").join(judged.alias("j"), key("d") == key("j"), "left")
    return out.select("d.doc_id", *(f"d.n_{k[0]}" for k in BASE_KINDS), "d.base_sha256", "d.spans", F.coalesce("n_live", F.lit(0)).alias("n_live"), F.coalesce("n_example", F.lit(0)).alias("n_example"))


MASK = "<secret>"


def redact(docs: DataFrame, owner: str = "source", repository: str = "doc_id", example_owners: int = EXAMPLE_OWNERS) -> DataFrame:
    """The same rows and columns; in ``text``, live-looking secrets are replaced by a mark, examples stay.

    A null text stays null; rows that repeat an id and a text are masked alike; a null id is an id of its own.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col("doc_id").alias("id"), F.xxhash64(text).alias("of"))
    found = detect(docs.select(F.col("doc_id").alias("id"), "text", F.col(owner).cast("string").alias("owner"), F.col(repository).cast("string").alias("repository"), F.xxhash64(text).alias("of")), ["id", "owner", "repository", "of"])
    found = base.materialize(found.where(F.size("found") > 0), "secrets")
    verdicts = ownership(found.select(F.explode("found.hash").alias("hash"), "owner", "repository"), example_owners)
    spans = found.groupBy("id", "of").agg(F.first("found").alias("found")).select("id", "of", F.explode("found").alias("x"))
    live = spans.select("id", "of", "x", F.col("x.hash").alias("hash")).join(verdicts.where(~F.col("example")).select("hash"), "hash")
    cut = live.groupBy("id", "of").agg(F.sort_array(F.collect_list(F.struct("x.s", "x.e"))).alias("cut"))
    both = whole.alias("w").join(cut.alias("c"), F.expr("w.id <=> c.id and w.of = c.of"), "left").select("w.row", "c.cut")
    # overlapping spans count as one: each piece of text runs from the furthest end so far to the next start
    pieces = base.running("cut", "struct<lo:int,hi:int>", "greatest(t, x.e)", "if(x.s >= acc.at, array(struct(acc.at as lo, x.s as hi)), cast(array() as array<struct<lo:int,hi:int>>))")
    masked = F.expr(f"concat(array_join(transform({pieces}, p -> substring(row.text, p.lo + 1, p.hi - p.lo)), '{MASK}'), '{MASK}', substring(row.text, array_max(transform(cut, x -> x.e)) + 1))")
    return both.select(*(F.when(F.col("cut").isNotNull(), masked).otherwise(F.col("row.text")).alias("text") if c == "text" else F.col(f"row.`{c}`").alias(c) for c in docs.columns))


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents scanned for secrets."""
    return scan(base.table(spark, sf_dir, "documents"))
