"""The linkage methods and experiments as queries, each with its SQL for the checking engine."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reclink.functions import bloom, decision, phonetic, similarity, standardize
from reclink.functions.bloom import BloomSpec
from reclink.functions.standardize import FieldMap
from reclink.operators import baselines, blocking, cohort, evaluate, linkage, prune, quality
from reclink.operators.preprocess import preprocess
from reclink.sources import flat, shared, sinks

from . import fixtures

Query = Callable[[SparkSession, str], DataFrame]
SPEC = BloomSpec()
NONE = "NONE"  # default for a missing city
SECRET = "fixture secret"  # what the parties of a linkage share and nobody else has
PERSON = FieldMap(name="name", birth="birth", city="city")
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, sql: str | None = None, extra: str = "", recursive: bool = False):
    """Register a query, and its SQL over the fixtures."""

    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = fixtures.oracle(sql, extra, recursive)
        return f

    return keep


# ------------------------------------------------------------------------------------------------- SQL building blocks

D = fixtures.Dialect(False)


def word_sql(x: str, width: int, k: int = 2, scheme: str = "double", key: str = "") -> str:
    g = f"substr({x}, i, 2)"

    def digest(part: int) -> str:
        own = f"sha256('{key}{part}:' || {g})" if key else f"md5('{part}:' || {g})"
        return f"cast('0x' || substr({own}, 1, 8) as bigint)"

    if scheme == "simple":
        spots = ", ".join(f"((unicode(substr({x}, i, 1)) * 31 + unicode(substr({x}, i + 1, 1))) * {j + 1} + {7 * j}) % {width}" for j in range(k))
    elif scheme == "independent":
        spots = ", ".join(f"{digest(j + 1)} % {width}" for j in range(k))
    else:
        spots = ", ".join(f"({digest(1)} + {j} * {digest(2)}) % {width}" for j in range(k))
    places = f"list_distinct(flatten(list_transform(range(1, length({x})), lambda i: [{spots}])))"
    return f"cast(coalesce(list_sum(list_transform({places}, lambda p: cast(1 as bigint) << cast(p as integer))), 0) as bigint)"


def side_sql(rel: str, rid: str, widths=(50, 40, 20), k: int = 2, scheme: str = "double", key: str = "", more: str = "", where: str = "true") -> str:
    n, b, c = widths
    return f"""(select id, block{more}, has, {word_sql('nm', n, k, scheme, key)} as w_name, {word_sql('bt', b, k, scheme, key)} as w_birth, {word_sql('ct', c, k, scheme, key)} as w_city
  from (select {rid} as id{more}, {D.std("coalesce(name, '')")} as nm, coalesce(birth, '') as bt, coalesce(nullif({D.std("coalesce(city, '')")}, ''), '{NONE}') as ct, nullif({D.std("coalesce(city, '')")}, '') as block,
    (case when coalesce(name, '') <> '' then 1 else 0 end) + (case when coalesce(birth, '') <> '' then 2 else 0 end) + (case when coalesce(city, '') <> '' then 4 else 0 end) as has from {rel} where {where}) z)"""


WORDS = ("w_name", "w_birth", "w_city")
H = " + ".join(f"cast(bit_count(l.{w} & r.{w}) as bigint)" for w in WORDS)


def ones_sql(s: str) -> str:
    return "(" + " + ".join(f"cast(bit_count({s}.{w}) as bigint)" for w in WORDS) + ")"


def class_sql(h="h", a="a", b="b", lo=9000, hi=9600) -> str:
    return f"case when 20000 * {h} > {hi} * ({a} + {b}) then 'match' when 20000 * {h} >= {lo} * ({a} + {b}) and {a} + {b} > 0 then 'undecided' else 'non-match' end"


def pairs_sql(left: str = "lhs", right: str = "rhs", on: str = "true", lo: int = 9000, more: str = "") -> str:
    return f"""(select id_l, id_r, h, a, b, cast((20000 * h) // (a + b) as bigint) as score, {class_sql(lo=lo)} as class{more} from (
  select l.id as id_l, r.id as id_r, {H} as h, {ones_sql('l')} as a, {ones_sql('r')} as b{more} from {left} l join {right} r on {on}) z where a + b > 0 and 20000 * h >= {lo} * (a + b))"""


LHS = f"lhs as materialized (select * from {side_sql('registry', 'person_id')} s)"
RHS = f"rhs as materialized (select * from {side_sql('admitted', 'admission_id')} s)"
BOTH = f"{LHS}, {RHS}"
TRUTH_SQL = "(select truth_person as id_l, admission_id as id_r from admitted where outsider = 0)"


# ------------------------------------------------------------------------------------------------- sides in Spark


def records(df: DataFrame, rid: str, more: tuple[str, ...] = ()) -> DataFrame:
    """id, standardised fields with the default for a missing city, and the block (null where it is missing)."""
    city = standardize.text(F.coalesce("city", F.lit("")))
    has = sum((F.when(F.coalesce(F.col(c), F.lit("")) != "", 1 << i).otherwise(0) for i, c in enumerate(("name", "birth", "city"))), F.lit(0)).cast("int")
    return df.select(
        F.col(rid).alias("id"), *more, has.alias("known"), standardize.text(F.coalesce("name", F.lit(""))).alias("name"), F.coalesce("birth", F.lit("")).alias("birth"),
        F.coalesce(F.nullif(city, F.lit("")), F.lit(NONE)).alias("city"), F.nullif(city, F.lit("")).alias("block"),
    )


def encoded(rows: DataFrame, spec: BloomSpec = SPEC, more: tuple[str, ...] = ()) -> DataFrame:
    return bloom.encode_record(rows, spec, ["id", "block", "known", *more]).drop("has").withColumnRenamed("known", "has")


def filters(rows: DataFrame, rid: str, spec: BloomSpec = SPEC, more: tuple[str, ...] = (), tokens=None) -> DataFrame:
    """What linkage sees of persons: numbers, tokens and filters."""
    return preprocess(rows, PERSON, spec, rid, SECRET, defaults={"city": NONE}, dates=("birth",), tokens=tokens, keep=more)


def registry(spark, d, spec=SPEC, more=(), tokens=None):
    return filters(fixtures.build(spark, d, "registry"), "person_id", spec, more, tokens)


def admitted(spark, d, spec=SPEC, more=(), tokens=None):
    return filters(fixtures.build(spark, d, "admitted"), "admission_id", spec, more, tokens)


def truth(spark, d):
    return fixtures.build(spark, d, "admitted").where("outsider = 0").select(F.col("truth_person").alias("id_l"), F.col("admission_id").alias("id_r"))


def longs(df: DataFrame) -> DataFrame:
    """Counts as bigint, so that both engines give the same types."""
    return df.withColumns({c: F.col(c).cast("long") for c, t in df.dtypes if t == "int"})


# ------------------------------------------------------------------------------------------------- quality

REGISTRY_FIELDS = ("nis", "name", "birth", "city", "sex", "general_id", "tax_id")
ADMISSION_FIELDS = ("city", "birth", "sex", "name", "street", "number", "complement")


def missing_sql(rel: str, fields) -> str:
    return " union all ".join(f"select '{f}' as attribute, count(*) as n, count(*) filter (where {f} is null or trim({f}) = '') as n_missing, 100.0 * count(*) filter (where {f} is null or trim({f}) = '') / count(*) as pct from {rel}" for f in fields)


@add("quality_registry_missing", f"select attribute, n, n_missing, cast(pct as double) as pct from ({missing_sql('registry', REGISTRY_FIELDS)}) z")
def _(s, d):
    return quality.missing_profile(fixtures.build(s, d, "registry"), REGISTRY_FIELDS)


@add("quality_admissions_missing", f"select attribute, n, n_missing, cast(pct as double) as pct from ({missing_sql('admissions', ADMISSION_FIELDS)}) z")
def _(s, d):
    return quality.missing_profile(fixtures.build(s, d, "admissions"), ADMISSION_FIELDS)


@add("quality_misfilled", """select 'income' as attribute, count(*) filter (where not (income >= 0)) as n_misfilled from registry
 union all select 'birth', count(*) filter (where not (length(birth) = 8 and birth >= '19300101')) from registry
 union all select 'nis', count(*) filter (where not coalesce(length(nis) = 11, false)) from registry""")
def _(s, d):
    r = fixtures.build(s, d, "registry")
    return quality.misfilled(r, {"income": F.col("income") >= 0, "birth": (F.length("birth") == 8) & (F.col("birth") >= "19300101"), "nis": F.length("nis") == 11})


def discr_sql(fields) -> str:
    one = " union all ".join(f"select '{f}' as attribute, cast({f} as varchar) as v from registry" for f in fields)
    return f"""select attribute, count(*) as ndv, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 9) as entropy, max(c) / sum(c) as max_share
 from (select attribute, v, cast(count(*) as double) as c from ({one}) z where trim(v) <> '' group by all) y group by attribute"""


@add("quality_discrimination", discr_sql(("name", "birth", "city", "sex")))
def _(s, d):
    return quality.discrimination(fixtures.build(s, d, "registry"), ("name", "birth", "city", "sex")).withColumn("entropy", F.round("entropy", 9))


@add("quality_discrimination_sketch")
def _(s, d):
    return quality.discrimination(fixtures.build(s, d, "registry"), ("name", "birth", "city", "sex"), exact=False)


SOURCES = {"registry": REGISTRY_FIELDS, "admissions": ADMISSION_FIELDS}


def coexistence_sql() -> str:
    known = lambda f, s: f"count(*) filter (where trim({f}) <> '')" if f in SOURCES[s] else "count(null)"
    return " union all ".join(f"select '{f}' as attribute, '{s}' as source, {known(f, s)} as filled, {known(f, s)} > 0 as present from {s}" for f in sorted({*REGISTRY_FIELDS, *ADMISSION_FIELDS}) for s in SOURCES)


@add("quality_coexistence", coexistence_sql())
def _(s, d):
    return quality.coexistence({n: fixtures.build(s, d, n) for n in SOURCES}, SOURCES)


@add("quality_select_fields", f"""select attribute, cast(pct as double) as pct, ndv, ok as chosen, cast(row_number() over (order by ok desc, entropy desc nulls last, attribute) as integer) as place
 from (select m.attribute, m.pct, q.ndv, q.entropy, (m.pct <= 10 and coalesce(q.ndv, 0) >= 10) or m.attribute = 'city' as ok
 from ({missing_sql('registry', REGISTRY_FIELDS)}) m left join ({discr_sql(('name', 'birth', 'city', 'sex'))}) q using (attribute) where m.attribute in ('name', 'birth', 'city', 'sex')) z""")
def _(s, d):
    r = fixtures.build(s, d, "registry")
    both = sorted(set(REGISTRY_FIELDS) & set(ADMISSION_FIELDS))
    return quality.select_fields(quality.missing_profile(r, REGISTRY_FIELDS), quality.discrimination(r, ("name", "birth", "city", "sex")), both, 10.0, 10, allow=("city",))


# ------------------------------------------------------------------------------------------------- preprocessing


@add("standardize_documents", f"select doc_id, {D.std('text')} as line from documents")
def _(s, d):
    return s.read.parquet(f"{d}/documents.parquet").select("doc_id", standardize.text(F.col("text")).alias("line"))


@add("standardize_fill_missing", f"select person_id, coalesce(nullif(trim(nis), ''), '00000000000') as nis, coalesce(nullif(trim(city), ''), '{NONE}') as city from registry")
def _(s, d):
    return standardize.fill_missing(fixtures.build(s, d, "registry").select("person_id", "nis", "city"), {"nis": "00000000000", "city": NONE})


@add("standardize_dates", "select person_id, birth as a, birth as b, birth as c from registry")
def _(s, d):
    r = fixtures.build(s, d, "registry")
    date = F.to_date("birth", "yyyyMMdd")
    return r.select("person_id", *(standardize.date(F.date_format(date, f)).alias(n) for n, f in (("a", "yyyyMMdd"), ("b", "yyyy-MM-dd"), ("c", "dd/MM/yyyy"))))


@add("field_map", "select person_id, name as nome, birth as nasc, city as munic from registry")
def _(s, d):
    return standardize.FieldMap(nome="name", nasc="birth", munic="city").apply(fixtures.build(s, d, "registry"), "person_id")


@add("dedupe_documents", "select min(doc_id) as doc_id, text from documents group by text")
def _(s, d):
    return standardize.dedupe(s.read.parquet(f"{d}/documents.parquet").select("doc_id", "text"), ["text"], [F.asc("doc_id")])


_GR = lambda x: f"list_distinct(list_transform(range(1, length({x})), lambda i: substr({x}, i, 2)))"
_DT = lambda x, y: f"cast((20000 * length(list_intersect({_GR(x)}, {_GR(y)}))) // (length({_GR(x)}) + length({_GR(y)})) as bigint)"


def abbreviation_sql(x: str) -> str:
    words = f"list_filter(string_split({x}, ' '), lambda w: w not in ('DA', 'DAS', 'DE', 'DO', 'DOS', 'E'))"
    words = f"list_transform({words}, lambda w: case w when 'R' then 'RUA' when 'AV' then 'AVENIDA' when 'TV' then 'TRAVESSA' when 'PC' then 'PRACA' when 'EST' then 'ESTRADA' else w end)"
    return f"array_to_string(list_transform({words}, lambda w, i: case when i > 1 and i < length({words}) then substr(w, 1, 1) else w end), ' ')"


@add("abbreviation_scores", f"select id, a as left_name, b as right_name, {_DT('x', 'y')} as before, {_DT('a', 'b')} as after from (select id, x, y, {abbreviation_sql('x')} as a, {abbreviation_sql('y')} as b from (select a.admission_id as id, {D.std('r.name')} as x, {D.std('a.name')} as y from admitted a join registry r on r.person_id = a.truth_person) t) u")
def _(s, d):
    """The registry's and the admission's spelling of one person's name: how alike before and after both are abbreviated."""
    held = fixtures.build(s, d, "registry").select(F.col("person_id").alias("truth_person"), standardize.text(F.col("name")).alias("x"))
    df = fixtures.build(s, d, "admitted").select("truth_person", F.col("admission_id").alias("id"), standardize.text(F.col("name")).alias("y")).join(held, "truth_person")
    fix = lambda c: standardize.abbreviation(F.col(c), expand=standardize.STREETS)

    def score(x, y):
        p, q = bloom.ngrams(x), bloom.ngrams(y)
        return similarity.dice10k(F.size(F.array_intersect(p, q)), F.size(p), F.size(q))

    df = df.withColumns({"left_name": fix("x"), "right_name": fix("y")})
    return df.select("id", "left_name", "right_name", score(F.col("x"), F.col("y")).alias("before"), score(F.col("left_name"), F.col("right_name")).alias("after"))


@add("bigrams", f"select person_id, array_to_string(list_sort(list_distinct(list_transform(range(1, length(n)), lambda i: substr(n, i, 2)))), ',') as grams from (select person_id, {D.std('name')} as n from registry) z")
def _(s, d):
    r = fixtures.build(s, d, "registry")
    return r.select("person_id", F.array_join(F.array_sort(bloom.ngrams(standardize.text(F.col("name")))), ",").alias("grams"))


def _encode_query(name, **kw):
    spec = BloomSpec(**kw)
    sql = {k: v for k, v in kw.items() if k in ("k", "scheme", "key")}

    @add(name, f"select id, w_name, w_birth, w_city from {side_sql('registry', 'person_id', **sql)} s")
    def _(s, d):
        return registry(s, d, spec).select("id", "w_name", "w_birth", "w_city")


for _k in (1, 2, 3, 4):
    _encode_query(f"encode_k{_k}", k=_k)
_encode_query("encode_independent", k=3, scheme="independent")
_encode_query("encode_simple", k=2, scheme="simple")
_encode_query("encode_keyed", k=2, key="secret")


@add("encode_open_alphabet", f"select id, w_name from {side_sql('registry', 'person_id')} s")
def _(s, d):
    return records(fixtures.build(s, d, "registry"), "person_id").select("id", bloom.encode_open(F.col("name"), 50).alias("w_name"))


@add("encode_open_simple", f"select id, w_name from {side_sql('registry', 'person_id', scheme='simple')} s")
def _(s, d):
    return records(fixtures.build(s, d, "registry"), "person_id").select("id", bloom.encode_open(F.col("name"), 50, scheme="simple").alias("w_name"))


@add("encode_closed_alphabet", f"select person_id, cast(coalesce(list_sum(list_transform(list_distinct(flatten(list_transform(list_filter(range(1, length(x)), lambda i: regexp_full_match(substr(x, i, 2), '[ 0-9A-Z]{{2}}')), lambda i: [(('0x' || substr(md5('1:' || substr(x, i, 2)), 1, 8))::bigint) % 50, (('0x' || substr(md5('1:' || substr(x, i, 2)), 1, 8))::bigint + ('0x' || substr(md5('2:' || substr(x, i, 2)), 1, 8))::bigint) % 50]))), lambda p: cast(1 as bigint) << cast(p as integer))), 0) as bigint) as w from (select person_id, substr(birth, 1, 4) || '-' || name as x from registry) z")
def _(s, d):
    """Texts that are not standardised: bigrams beyond the alphabet set no bits."""
    raw = F.concat(F.substring("birth", 1, 4), F.lit("-"), "name")
    return fixtures.build(s, d, "registry").select("person_id", bloom.encode(raw, 50).alias("w"))


@add("might_contain", f"select count(*) as n, count(*) filter (where (l.w_name & p.w) = p.w) as yes from lhs l join (select id, {word_sql('substr(nm, 1, 2)', 50)} as w from (select person_id as id, {D.std('name')} as nm from registry) z) p using (id)", LHS)
def _(s, d):
    rows = records(fixtures.build(s, d, "registry"), "person_id")
    probe = rows.select("id", bloom.encode(F.substring("name", 1, 2), 50).alias("w"))
    return encoded(rows).join(probe, "id").agg(F.count("*").alias("n"), F.count_if(bloom.might_contain(F.col("w_name"), F.col("w"))).alias("yes"))


@add("bit_lines", "select id, lpad(bin(w_name), 50, '0') || lpad(bin(w_birth), 40, '0') || lpad(bin(w_city), 20, '0') as bits from lhs", LHS)
def _(s, d):
    return bloom.to_bits(registry(s, d), SPEC).select("id", "bits")


@add("bit_lines_parsed", "select id, w_name, w_birth, w_city from lhs", LHS)
def _(s, d):
    return bloom.from_bits(bloom.to_bits(registry(s, d), SPEC).select("id", "bits"), SPEC).select("id", "w_name", "w_birth", "w_city")


@add("anonymised", f"select id as person_id, sha256('{SECRET}' || coalesce(block, '{NONE}')) as block, w_name, w_birth, w_city, {ones_sql('lhs')} as ones from lhs", LHS)
def _(s, d):
    rows = records(fixtures.build(s, d, "registry"), "person_id").withColumnRenamed("id", "person_id")
    return longs(bloom.anonymise(rows, SPEC, "person_id", F.coalesce("block", F.lit(NONE)), SECRET).drop("has"))


@add("fill_stats", " union all ".join(f"select '{f}' as field, cast({w} as bigint) as width, avg(bit_count(w_{f})) as mean_ones, avg(bit_count(w_{f})) / {w} as fill, power(avg(bit_count(w_{f})) / {w}, 2) as expected_fp from lhs" for f, w in SPEC.fields), LHS)
def _(s, d):
    return longs(bloom.fill_stats(registry(s, d), SPEC))


@add("suggest_width", f"select n, p, persons, cast(bits as bigint) as bits, cast(greatest(1, round(bits / n * ln(2))) as bigint) as k from (select n, p, persons, ceil(-n * ln(p) / power(ln(2), 2)) as bits from (select length({_GR('nm')}) as n, count(*) as persons from (select {D.std('name')} as nm from registry) y where length(nm) > 1 group by all) a cross join (select unnest([0.01, 0.1, 0.3])::double as p) b) z")
def _(s, d):
    """What width and hash count the names of the registry ask for, by how many bigrams they have."""
    names = fixtures.build(s, d, "registry").select(F.size(bloom.ngrams(standardize.text(F.col("name")))).cast("long").alias("n")).where("n > 0").groupBy("n").agg(F.count("*").alias("persons"))
    asked = names.withColumn("p", F.explode(F.array(*(F.lit(p) for p in (0.01, 0.1, 0.3)))))
    bits, k = bloom.width_for(F.col("n"), F.col("p"))
    return asked.select("n", "p", "persons", bits.alias("bits"), k.alias("k"))


# ------------------------------------------------------------------------------------------------- trial on filter layouts


def trial_side_sql(side: str, widths, k: int) -> str:
    n, b, c = widths
    return f"select scenario, row_id, {word_sql('name', n, k)} as w_name, {word_sql('birth', b, k)} as w_birth, {word_sql('city', c, k)} as w_city from trial where side = '{side}'"


_SUBST = "substr(nm, 1, p) || case when substr(nm, p + 1, 1) = 'X' then 'Q' else 'X' end || substr(nm, p + 2)"


def trial_sql(d: fixtures.Dialect) -> str:
    rows = f"(select k, {d.std('raw_name')} as nm, birth, {d.std('city')} as city, cast({d.h('p', 'k')} % (length({d.std('raw_name')}) - 1) as int) as p from person where k < 70)"
    other = lambda sc, where, name: f"select {sc} as scenario, 'R' as side, k as row_id, {name} as name, birth, city from {rows} z where {where}"
    return " union all ".join([
        f"select s.scenario, 'L' as side, k as row_id, nm as name, birth, city from {rows} z cross join (select 1 as scenario union all select 2 union all select 3) s where k < 50",
        other(1, "k >= 50", "nm"), other(2, "k between 50 and 64 or k < 5", "nm"), other(3, "k between 50 and 64", "nm"), other(3, "k < 5", _SUBST),
    ])


def trial(s: SparkSession, d: str, k: int) -> DataFrame:
    """layout, scenario, found, right: pairs at 9000 or more of each layout, and how many of them are of one person.

    Each field is encoded once per width; layouts are rows, so the whole grid is one job.
    """
    widths = sorted({w for layout in bloom.DISTRIBUTIONS for w in layout})
    rows = fixtures.query(s, d, trial_sql(fixtures.Dialect(True)))
    rows = rows.select("scenario", "side", "row_id", *(bloom.encode(F.col(f), w, k).alias(f"{f}_{w}") for f in ("name", "birth", "city") for w in widths)).persist()  # 210 rows
    grid = F.array(*(F.struct(F.lit("x".join(map(str, t))).alias("layout"), *(F.col(f"{f}_{w}").alias(f"w_{f}") for f, w in zip(("name", "birth", "city"), t))) for t in bloom.DISTRIBUTIONS))
    rows = rows.select("scenario", "side", "row_id", F.explode(grid).alias("g")).select("scenario", "side", "row_id", "g.*")
    rows = rows.withColumn("ones", similarity.ones([F.col(w) for w in WORDS]))
    l, r = rows.where("side = 'L'").alias("l"), F.broadcast(rows.where("side = 'R'")).alias("r")
    h = similarity.common([F.col(f"l.{w}") for w in WORDS], [F.col(f"r.{w}") for w in WORDS])
    got = l.join(r, (F.col("l.scenario") == F.col("r.scenario")) & (F.col("l.layout") == F.col("r.layout")) & decision.reaches(h, F.col("l.ones"), F.col("r.ones"), 9000))
    return got.groupBy("l.layout", "l.scenario").agg(F.count("*").alias("found"), F.count_if(F.col("l.row_id") == F.col("r.row_id")).alias("right"))


def _trial_query(k: int):
    parts = []
    for w in bloom.DISTRIBUTIONS:
        parts.append(f"""select '{'x'.join(map(str, w))}' as layout, l.scenario, count(*) as found, count(*) filter (where l.row_id = r.row_id) as "right" from ({trial_side_sql('L', w, k)}) l join ({trial_side_sql('R', w, k)}) r
 on l.scenario = r.scenario and 20000 * ({H}) >= 9000 * ({ones_sql('l')} + {ones_sql('r')}) group by l.scenario""")

    @add(f"table4_grid_k{k}", " union all ".join(parts), f"trial as materialized ({trial_sql(fixtures.Dialect(False))})")
    def _(s, d):
        return trial(s, d, k)


for _k in (1, 2, 3, 4):
    _trial_query(_k)

# ------------------------------------------------------------------------------------------------- samples and full linkage


def region_sql(rel: str, col: str, r: int) -> str:
    return f"{col} in (select n_nationkey from nation where n_regionkey = {r})"


def sample(s, d, r: int):
    keys = s.read.parquet(f"{d}/nation.parquet").where(F.col("n_regionkey") == r).select(F.col("n_nationkey").alias("nation"))
    left = registry(s, d, more=("nation",)).where("block is not null").join(F.broadcast(keys), "nation", "left_semi").drop("nation")
    right = fixtures.build(s, d, "admitted").where("outsider = 0").join(F.broadcast(keys.withColumnRenamed("nation", "true_nation")), "true_nation", "left_semi")
    return left, filters(right, "admission_id")


def sample_ctes(r: int) -> str:
    return f"lhs as materialized (select * from {side_sql('registry', 'person_id', where=region_sql('registry', 'nation', r))} s where block is not null), rhs as materialized (select * from {side_sql('admitted', 'admission_id', where='outsider = 0 and ' + region_sql('admitted', 'true_nation', r))} s)"


for _n, _r in (("a", 0), ("b", 1), ("c", 2)):

    def _define(n: str, r: int):
        @add(f"sample_{n}_exhaustive", f"select * from {pairs_sql()} p", sample_ctes(r))
        def _(s, d):
            return longs(baselines.exhaustive(*sample(s, d, r)))

        @add(f"sample_{n}_blocked", f"select * from {pairs_sql(on='l.block = r.block')} p", sample_ctes(r))
        def _(s, d):
            return longs(linkage.probabilistic(*sample(s, d, r)))

        @add(f"sample_{n}_comparisons", "select (select count(*) from lhs) * (select count(*) from rhs) as exhaustive, (select count(*) from lhs l join rhs r on l.block = r.block) as blocked", sample_ctes(r))
        def _(s, d):
            left, right = sample(s, d, r)
            return evaluate.comparisons(left, right).select(F.col("comparisons").alias("exhaustive")).crossJoin(evaluate.comparisons(left, right, "block").select(F.col("comparisons").alias("blocked")))

    _define(_n, _r)


@add("sample_a_match_counts", f"select count(*) as pairs, count(distinct id_l) as left_records, count(distinct id_r) as right_records from {pairs_sql()} p", sample_ctes(0))
def _(s, d):
    return evaluate.match_counts(baselines.exhaustive(*sample(s, d, 0)))


OWN = f"coalesce(l.block, '') = coalesce(r.block, '')"
WILD = "(l.block is null or r.block is null or l.block = r.block)"


@add("full_linkage", f"select * from {pairs_sql(on=OWN)} p", BOTH)
def full_linkage(s, d):
    """All of the registry against all admitted persons, blocked on the city; a missing city is a block of its own."""
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d)))


@add("full_linkage_shuffled", f"select * from {pairs_sql(on=OWN)} p", BOTH)
def _(s, d):
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), strategy="shuffle"))


@add("full_linkage_wildcard", f"select * from {pairs_sql(on=WILD)} p", BOTH)
def _(s, d):
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard"))


YEARS = f"lhs as materialized (select s.*, substr(g.birth, 1, 4) as yr from {side_sql('registry', 'person_id')} s join registry g on g.person_id = s.id), rhs as materialized (select s.*, substr(g.birth, 1, 4) as yr from {side_sql('admitted', 'admission_id')} s join admitted g on g.admission_id = s.id)"
FALLBACK = "(l.block = r.block or (l.block is null or r.block is null) and l.yr = r.yr)"


def by_fallback(s, d, **kw):
    year = {"fallback": F.substring("birth", 1, 4)}
    return linkage.probabilistic(registry(s, d, tokens=year), admitted(s, d, tokens=year), missing="fallback_key", **kw)


@add("full_linkage_fallback_key", f"select * from {pairs_sql(on=FALLBACK)} p", YEARS)
def _(s, d):
    """Where a city is missing, the year of birth is the block."""
    return longs(by_fallback(s, d))


@add("full_linkage_wildcard_shuffled", f"select * from {pairs_sql(on=WILD)} p", BOTH)
def _(s, d):
    """A missing city meets all, with no side broadcast."""
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard", strategy="shuffle"))


def empty_sql(on: str) -> str:
    held = lambda s, i: f"({s}.has & {1 << i}) <> 0"
    h = " + ".join(f"case when {held('l', i)} and {held('r', i)} then cast(bit_count(l.{w} & r.{w}) as bigint) else 0 end" for i, w in enumerate(WORDS))
    ones = lambda s: " + ".join(f"case when {held(s, i)} then cast(bit_count({s}.{w}) as bigint) else 0 end" for i, w in enumerate(WORDS))
    return f"(select id_l, id_r, h, a, b, cast((20000 * h) // (a + b) as bigint) as score, {class_sql()} as class from (select l.id as id_l, r.id as id_r, {h} as h, {ones('l')} as a, {ones('r')} as b from lhs l join rhs r on {on}) z where a + b > 0 and 20000 * h >= 9000 * (a + b))"


@add("full_linkage_empty", f"select * from {empty_sql(WILD)} p", BOTH)
def _(s, d):
    """A missing city meets every block and has no bits."""
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard", policy="empty"))


def drop_sql(on: str) -> str:
    both = lambda i: f"((l.has & r.has) & {1 << i}) <> 0"
    h = " + ".join(f"case when {both(i)} then cast(bit_count(l.{w} & r.{w}) as bigint) else 0 end" for i, w in enumerate(WORDS))
    ones = lambda s: " + ".join(f"case when {both(i)} then cast(bit_count({s}.{w}) as bigint) else 0 end" for i, w in enumerate(WORDS))
    return f"(select id_l, id_r, h, a, b, cast((20000 * h) // (a + b) as bigint) as score, {class_sql()} as class from (select l.id as id_l, r.id as id_r, {h} as h, {ones('l')} as a, {ones('r')} as b from lhs l join rhs r on {on}) z where a + b > 0 and 20000 * h >= 9000 * (a + b))"


@add("full_linkage_pairwise_drop", f"select * from {drop_sql(WILD)} p", BOTH)
def pairwise_drop(s, d):
    """A missing city meets every block and leaves the comparison of that pair."""
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard", policy="pairwise_drop"))


@add("linkage_without_block_field", f"""select id_l, id_r, h, a, b, cast((20000 * h) // (a + b) as bigint) as score, {class_sql()} as class from (select l.id as id_l, r.id as id_r, cast(bit_count(l.w_name & r.w_name) as bigint) + cast(bit_count(l.w_birth & r.w_birth) as bigint) as h,
 cast(bit_count(l.w_name) as bigint) + cast(bit_count(l.w_birth) as bigint) as a, cast(bit_count(r.w_name) as bigint) + cast(bit_count(r.w_birth) as bigint) as b from lhs l join rhs r on l.block = r.block) z where 20000 * h >= 9000 * (a + b) and a + b > 0""", BOTH)
def _(s, d):
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), missing="none", drop_block_field="city"))


@add("single_cut", f"""select id_l, id_r, h, a, b, score, 'match' as class from {pairs_sql(on=OWN)} p""", BOTH)
def _(s, d):
    return longs(linkage.probabilistic(registry(s, d), admitted(s, d), hi=None))


@add("band_counts", f"select class, count(*) as pairs from {pairs_sql(on=WILD)} p group by class", BOTH)
def _(s, d):
    return evaluate.bands(linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard"))


def _scored(s, d):
    return linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard", policy="pairwise_drop")


DROP = drop_sql(WILD)


@add("threshold_sweep", f"""select cut, count(p.id_l) as pairs, count(t.id_l) as tp, count(p.id_l) - count(t.id_l) as fp, (select count(*) from {TRUTH_SQL} q) - count(t.id_l) as fn
 from (values (cast(9000 as bigint)), (9200), (9400), (9600), (9800), (10000)) c(cut) left join {DROP} p on p.score >= c.cut left join {TRUTH_SQL} t using (id_l, id_r) group by cut""", BOTH)
def _(s, d):
    t = truth(s, d)
    pairs = _scored(s, d).join(t.withColumn("is_true", F.lit(True)), ["id_l", "id_r"], "left").withColumn("is_true", F.coalesce("is_true", F.lit(False)))
    return decision.sweep(pairs, t.count(), (9000, 9200, 9400, 9600, 9800, 10000))


@add("review_sample", f"""select id_l, id_r, score, band from (select id_l, id_r, score, cast((score - 9000) // 100 as integer) as band, row_number() over (partition by (score - 9000) // 100 order by md5(concat_ws(':', 'r', id_l, id_r)), id_l, id_r) as n from {DROP} p where class = 'undecided') z where n <= 10""", BOTH)
def _(s, d):
    return decision.review_sample(_scored(s, d)).select("id_l", "id_r", "score", "band")


PRF = """select tp, fp, fn, case when tp + fp > 0 then tp / (tp + fp) else 0.0 end as precision, case when tp + fn > 0 then tp / (tp + fn) else 0.0 end as recall, case when 2 * tp + fp + fn > 0 then 2 * tp / (2 * tp + fp + fn) else 0.0 end as f1
 from (select count(*) filter (where p is not null and t is not null) as tp, count(*) filter (where t is null) as fp, count(*) filter (where p is null) as fn from (select distinct id_l, id_r, 1 as p from {pairs} x {where}) a full join (select id_l, id_r, 1 as t from {truth} y {where}) b using (id_l, id_r)) z"""


@add("linkage_accuracy", PRF.format(pairs=DROP, truth=TRUTH_SQL, where=""), BOTH)
def _(s, d):
    return evaluate.prf(_scored(s, d), truth(s, d))


@add("sample_accuracy", PRF.format(pairs=DROP, truth=TRUTH_SQL, where="where cast('0x' || substr(md5('s:' || cast(id_r as varchar)), 1, 8) as bigint) % 100 < 30"), BOTH)
def _(s, d):
    return evaluate.sample_accuracy(_scored(s, d), truth(s, d), 30)


# ------------------------------------------------------------------------------------------------- deterministic linkage

DET = "(select * from registry where trim(coalesce(nis, '')) <> '')"


@add("det_link", f"select r.person_id, p.amount, p.paid_on from {DET} r join payments p on r.nis = p.nis")
def _(s, d):
    return linkage.deterministic(fixtures.build(s, d, "registry"), fixtures.build(s, d, "payments").drop("person_id"), "nis")["matched"].select("person_id", "amount", "paid_on")


@add("det_left_only", "select person_id from registry where coalesce(nis, '') not in (select nis from payments where nis is not null)")
def _(s, d):
    return linkage.deterministic(fixtures.build(s, d, "registry"), fixtures.build(s, d, "payments").drop("person_id"), "nis")["left_only"].select("person_id")


@add("det_right_only", f"select nis, amount, paid_on from payments where nis not in (select nis from {DET} r)")
def _(s, d):
    return linkage.deterministic(fixtures.build(s, d, "registry"), fixtures.build(s, d, "payments").drop("person_id"), "nis")["right_only"].select("nis", "amount", "paid_on")


@add("det_keep_latest", "select nis, max(paid_on) as paid_on from payments group by nis")
def _(s, d):
    return linkage.keep_latest(fixtures.build(s, d, "payments"), "nis", [F.desc("paid_on"), F.desc("amount")]).select("nis", "paid_on")


# ------------------------------------------------------------------------------------------------- unmatched, passes, assignment


@add("unmatched_admitted", f"select id from rhs where id not in (select id_r from {pairs_sql(on=OWN)} p)", BOTH)
def _(s, d):
    return linkage.unmatched(admitted(s, d), full_linkage(s, d), "id", "id_r").select("id")


@add("two_pass_linkage", f"""select id_l, id_r, score, 0 as pass from p1 union all select id_l, id_r, score, 1 as pass from {pairs_sql(right='(select * from rhs where id not in (select id_r from p1))', on='l.yr = r.yr')} p""",
     f"lhs as materialized (select s.*, substr(g.birth, 1, 4) as yr from {side_sql('registry', 'person_id')} s join registry g on g.person_id = s.id), rhs as materialized (select s.*, substr(g.birth, 1, 4) as yr from {side_sql('admitted', 'admission_id')} s join admitted g on g.admission_id = s.id), p1 as materialized (select * from {pairs_sql(on='l.block = r.block')} p)")
def _(s, d):
    """By city first, then by year of birth for those that are left: the second key finds people who moved."""
    left, right = registry(s, d, tokens={"yr": F.substring("birth", 1, 4)}), admitted(s, d, tokens={"yr": F.substring("birth", 1, 4)})
    first = lambda l, r: linkage.probabilistic(l, r, missing="none")
    second = lambda l, r: linkage.probabilistic(l.withColumn("block", F.col("yr")), r.withColumn("block", F.col("yr")), missing="none")
    return linkage.passes(left, right, [first, second]).select("id_l", "id_r", "score", "pass")


def recall_sql(pairs: str, name: str) -> str:
    return f"select '{name}' as way, (select count(*) from {pairs} x) as pairs, count(p.id_l) as kept, count(p.id_l) / count(*) as recall from {TRUTH_SQL} t left join {pairs} p using (id_l, id_r)"


@add("missing_city_recall", " union all ".join(recall_sql(p, n) for n, p in (("own_block", pairs_sql(on=OWN)), ("wildcard", pairs_sql(on=WILD)), ("wildcard_drop", drop_sql(WILD)), ("wildcard_empty", empty_sql(WILD)), ("fallback_key", pairs_sql(on=FALLBACK)), ("fallback_key_drop", drop_sql(FALLBACK)))), YEARS)
def _(s, d):
    """What each way with missing cities finds of the known pairs."""
    l, r, t = registry(s, d), admitted(s, d), truth(s, d)
    ways = {
        "own_block": linkage.probabilistic(l, r), "wildcard": linkage.probabilistic(l, r, missing="wildcard"), "wildcard_drop": linkage.probabilistic(l, r, missing="wildcard", policy="pairwise_drop"),
        "wildcard_empty": linkage.probabilistic(l, r, missing="wildcard", policy="empty"), "fallback_key": by_fallback(s, d), "fallback_key_drop": by_fallback(s, d, policy="pairwise_drop"),
    }
    out = None
    for name, pairs in ways.items():
        one = evaluate.prf(pairs, t).select(F.lit(name).alias("way"), (F.col("tp") + F.col("fp")).alias("pairs"), F.col("tp").alias("kept"), "recall")
        out = one if out is None else out.unionByName(one)
    return out


LOWCUT = drop_sql(WILD).replace("9000 *", "8000 *")


@add("assign_best", f"select id_l, id_r, score from (select *, row_number() over (partition by id_r order by score desc, id_l) as n from {LOWCUT} p) z where n = 1", BOTH)
def _(s, d):
    return linkage.assign(_low(s, d), "best").select("id_l", "id_r", "score")


def _low(s, d):
    return linkage.probabilistic(registry(s, d), admitted(s, d), missing="wildcard", policy="pairwise_drop", lo=8000)


@add("assign_mutual", f"select id_l, id_r, score from (select *, row_number() over (partition by id_r order by score desc, id_l) as n, row_number() over (partition by id_l order by score desc, id_r) as m from {LOWCUT} p) z where n = 1 and m = 1", BOTH)
def _(s, d):
    return linkage.assign(_low(s, d), "mutual").select("id_l", "id_r", "score")


@add("assign_greedy", """select id_l, id_r, score from walk where taken""", f"""{BOTH}, queue as materialized (select id_l, id_r, score, row_number() over (order by score desc, id_l, id_r) as n from {LOWCUT} p),
 walk as (select cast(0 as bigint) as n, cast([] as bigint[]) as ls, cast([] as bigint[]) as rs, cast(null as bigint) as id_l, cast(null as bigint) as id_r, cast(null as bigint) as score, false as taken union all
 select q.n, case when free then list_append(ls, q.id_l) else ls end, case when free then list_append(rs, q.id_r) else rs end, q.id_l, q.id_r, q.score, free from (select w.ls, w.rs, q.*, not list_contains(w.ls, q.id_l) and not list_contains(w.rs, q.id_r) as free from walk w join queue q on q.n = w.n + 1) q)""", recursive=True)
def _(s, d):
    return linkage.assign(_low(s, d).select("id_l", "id_r", "score"), "greedy")  # no more is written round by round


@add("link_components", "select node, min(other) as root from reach group by node", f"""{BOTH}, edges as materialized (select id_l as u, id_r + 1000000000 as v from {LOWCUT} p), twoway as materialized (select u, v from edges union select v, u from edges),
 reach as (select u as node, u as other from twoway union select r.node, t.v from reach r join twoway t on t.u = r.other)""", recursive=True)
def _(s, d):
    edges = _low(s, d).select(F.col("id_l").alias("u"), (F.col("id_r") + 1_000_000_000).alias("v"))
    return linkage.components(edges)


@add("star_linkage", f"select source, count(*) as pairs from (select 'admissions' as source, id_l from {pairs_sql(on='l.block = r.block')} p union all select 'notifications', id_l from {pairs_sql(right='(select * from rhs where id % 2 = 0)', on='l.block = r.block')} p union all select 'deaths', id_l from {pairs_sql(right='(select * from rhs where id % 3 = 0)', on='l.block = r.block')} p) z group by source", BOTH)
def _(s, d):
    right = admitted(s, d)
    sources = {"admissions": right, "notifications": right.where("id % 2 = 0"), "deaths": right.where("id % 3 = 0")}
    return linkage.star(registry(s, d), sources, lambda l, r: linkage.probabilistic(l, r, missing="none")).groupBy("source").agg(F.count("*").alias("pairs"))


@add("longitudinal_links", f"""select year, count(*) as pairs, count(distinct id_l) as persons from (select l.year as year, l.id as id_l, {H} as h, {ones_sql('l')} as a, {ones_sql('r')} as b
 from (select lhs.*, v.year from lhs join (select distinct person_id, year from payments) v on v.person_id = lhs.id) l join (select rhs.*, y.year from rhs cross join (select distinct year from payments) y) r on l.year = r.year and l.block = r.block) z where 20000 * h >= 9000 * (a + b) and a + b > 0 group by year""", BOTH)
def _(s, d):
    """Versions of the registry by year (those paid in that year) against the same admissions of each year, as one job."""
    paid = fixtures.build(s, d, "payments").select("person_id", "year").distinct()
    left = registry(s, d).join(paid.withColumnRenamed("person_id", "id"), "id")
    right = admitted(s, d).crossJoin(F.broadcast(paid.select("year").distinct()))  # a row per year
    return linkage.longitudinal(left, right).groupBy("year").agg(F.count("*").alias("pairs"), F.count_distinct("id_l").alias("persons"))


CHILDREN = f"(select admission_id as id, (case when truth_person % 2 = 0 then truth_person - 1 else truth_person + 1 end) as guardian, city from admitted where truth_person % 7 = 0 and outsider = 0)"


HOME = BloomSpec((("name", 50), ("city", 20)))


def home_sql(rel: str) -> str:
    return f"(select id, block, {word_sql('nm', 50)} as w_name, {word_sql('block', 20)} as w_city from (select id, {D.std('name')} as nm, nullif({D.std("coalesce(city, '')")}, '') as block from {rel}) z where block is not null)"


_HOMES = f"""(select id_l, id_r, cast((20000 * h) // (a + b) as bigint) as score from (select l.id as id_l, r.id as id_r, {' + '.join(f'cast(bit_count(l.{w} & r.{w}) as bigint)' for w in ('w_name', 'w_city'))} as h,
 {' + '.join(f'cast(bit_count(l.{w}) as bigint)' for w in ('w_name', 'w_city'))} as a, {' + '.join(f'cast(bit_count(r.{w}) as bigint)' for w in ('w_name', 'w_city'))} as b
 from {home_sql('(select person_id as id, name, city from registry)')} l join {home_sql(f'(select c.id, g.name, c.city from {CHILDREN} c join registry g on g.person_id = c.guardian)')} r on l.block = r.block) z where a + b > 0 and 20000 * h >= 9000 * (a + b))"""


@add("household_pass", f"""select b.id_r, g.household_id, b.id_l as guardian, b.score, n.members from (select *, row_number() over (partition by id_r order by score desc, id_l) as place from {_HOMES} p) b
 join registry g on g.person_id = b.id_l join (select household_id, count(*) as members from registry group by household_id) n on n.household_id = g.household_id where b.place = 1""")
def _(s, d):
    """Children without documents: the guardian's name and the city on the form, linked by filters, find the family."""
    reg = fixtures.build(s, d, "registry")
    form = fixtures.build(s, d, "admitted").where("truth_person % 7 = 0 and outsider = 0").select("admission_id", "city", F.when(F.col("truth_person") % 2 == 0, F.col("truth_person") - 1).otherwise(F.col("truth_person") + 1).alias("guardian"))
    form = form.join(reg.select(F.col("person_id").alias("guardian"), "name"), "guardian")
    home = lambda rows, rid: preprocess(rows, FieldMap(name="name", city="city"), HOME, rid, SECRET)
    return linkage.household_pass(home(form, "admission_id"), home(reg, "person_id"), reg.select(F.col("person_id").alias("id"), "household_id"), HOME)


@add("household_links", f"""select c.id as admission_id, g.household_id, count(*) as members from {CHILDREN} c join registry g0 on g0.person_id = c.guardian join registry g on {D.std('g.name')} = {D.std('g0.name')} group by all""")
def _(s, d):
    """Children without documents: the guardian's name finds the family."""
    kids = fixtures.build(s, d, "admitted").where("truth_person % 7 = 0 and outsider = 0").select(F.col("admission_id"), F.when(F.col("truth_person") % 2 == 0, F.col("truth_person") - 1).otherwise(F.col("truth_person") + 1).alias("guardian"))
    reg = fixtures.build(s, d, "registry")
    named = kids.join(reg.select(F.col("person_id").alias("guardian"), standardize.text(F.col("name")).alias("guardian_name")), "guardian")
    families = reg.select("household_id", standardize.text(F.col("name")).alias("guardian_name"))
    return linkage.small(named).join(families, "guardian_name").groupBy("admission_id", "household_id").agg(F.count("*").alias("members"))


# ------------------------------------------------------------------------------------------------- blocking

CODES = {"soundex": phonetic.soundex, "metaphone": phonetic.metaphone, "phonetic_pt": phonetic.phonetic_pt}


def soundex_sql(x: str) -> str:
    """Soundex spelled out: like-coded neighbours, also across H and W, count once."""
    letters = f"regexp_replace({x}, '[^A-Z]+', '', 'g')"
    coded = f"translate(translate({letters}, 'HW', ''), 'AEIOUYBFPVCGJKQSXZDTLMNR', '000000111122222222334556')"
    first = f"translate(substr({letters}, 1, 1), 'AEIOUYHWBFPVCGJKQSXZDTLMNR', '00000000111122222222334556')"
    squeezed = coded
    for c in "0123456":
        squeezed = f"regexp_replace({squeezed}, '{c}+', '{c}', 'g')"
    rest = f"substr({squeezed}, case when substr({letters}, 1, 1) in ('H', 'W') then 1 else 2 end)"
    return f"(case when {letters} = '' then '' else substr({letters}, 1, 1) || rpad(substr(replace({rest}, '0', ''), 1, 3), 3, '0') end)"


def chain_sql(x: str, steps) -> str:
    for a, b in steps:
        x = f"regexp_replace({x}, '{a}', '{b}', 'g')"
    return x


@add("soundex_keys", f"select person_id, {soundex_sql('n')} as code from (select person_id, split_part({D.std('name')}, ' ', 1) as n from registry) z")
def _(s, d):
    return fixtures.build(s, d, "registry").select("person_id", phonetic.soundex(F.split(standardize.text(F.col("name")), " ")[0]).alias("code"))


_DOUBLES = [(f"{c}{c}+", c) for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ0"]


def metaphone_sql(x: str) -> str:
    """Without looking around: what a rule looks at is captured and put back."""
    v = "([IEY])"
    heads = [("[^A-Z]+", ""), ("^(KN|GN|PN)", "N"), ("^AE", "E"), ("^WR", "R"), ("^X", "S"), ("^WH", "W"), ("MB$", "M")]
    sounds = [("SCH", "SK"), ("CIA|TIA|TIO", "X"), ("SH|CH", "X"), ("TH", "0"), ("PH", "F"), (f"C{v}", r"S\1"), ("C", "K"), (f"DG{v}", r"J\1"), (f"G{v}", r"J\1"), ("GH", ""), ("Q", "K"), ("V", "F"), ("Z", "S")]
    weak = [("W([^AEIOU]|$)", r"\1"), ("Y([^AEIOU]|$)", r"\1"), ("([AEIOU])H([^AEIOU]|$)", r"\1\2")]
    x = chain_sql(x, [*heads, *(p for p in _DOUBLES if p[1] not in "AEIOU0"), *sounds, *weak])
    return chain_sql(f"(substr({x}, 1, 1) || regexp_replace(substr({x}, 2), '[AEIOU]', '', 'g'))", _DOUBLES)


def phonetic_pt_sql(x: str) -> str:
    steps = [("[^A-Z]+", ""), ("Y", "I"), ("BL|BR", "B"), ("PH", "F"), ("GL|GR|MG|NG|RG", "G"), ("GE|GI|RJ|MJ|NJ", "J"), ("CE|CI|CH|CS|RS|TS|X|Z|SH", "S"), ("Q|CA|CO|CU|CK|C", "K"), ("LH", "L"),
             ("AO|AUM|GM|MD|OM|ON|N|RM", "M"), ("PR", "P"), ("L|R$", "R"), ("TL|TR|CT|RT|ST|PT|LT", "T"), ("W|U", "V"), ("H", ""), ("[AEIO]", "")]
    return chain_sql(x, [*steps, *_DOUBLES])


@add("metaphone_keys", f"select person_id, {metaphone_sql('n')} as code from (select person_id, {D.std('name')} as n from registry) z")
def _(s, d):
    return fixtures.build(s, d, "registry").select("person_id", phonetic.metaphone(standardize.text(F.col("name"))).alias("code"))


@add("phonetic_pt_keys", f"select person_id, {phonetic_pt_sql('n')} as code from (select person_id, {D.std('name')} as n from registry) z")
def _(s, d):
    return fixtures.build(s, d, "registry").select("person_id", phonetic.phonetic_pt(standardize.text(F.col("name"))).alias("code"))


def _people(s, d):
    left = records(fixtures.build(s, d, "registry"), "person_id")
    right = records(fixtures.build(s, d, "admitted"), "admission_id")
    return left, right


def _keys():
    first, last = F.split("name", " ")[0], F.element_at(F.split("name", " "), -1)
    return {"city": F.col("block"), "birth": F.col("birth"), "soundex_year": F.concat(phonetic.soundex(first), F.substring("birth", 1, 4)), "metaphone": phonetic.metaphone(first), "phonetic_pt": phonetic.phonetic_pt(last)}


def _keyed_sql(rel: str, rid: str) -> str:
    return f"""select {rid} as id, nullif({D.std("coalesce(city, '')")}, '') as city, birth, {soundex_sql('first')} || substr(birth, 1, 4) as soundex_year, {metaphone_sql('first')} as metaphone, {phonetic_pt_sql('last')} as phonetic_pt
 from (select *, split_part(nm, ' ', 1) as first, split_part(nm, ' ', -1) as last from (select *, {D.std("coalesce(name, '')")} as nm from {rel}) y) z"""


@add("blocking_quality", " union all ".join(f"""select '{n}' as scheme, pairs, kept, 1 - pairs / (cast((select count(*) from kl) as double) * (select count(*) from kr)) as reduction, kept / (select count(*) from {TRUTH_SQL} t) as completeness, kept / pairs as quality
 from (select count(*) as pairs, count(t.id_l) as kept from (select l.id as id_l, r.id as id_r from kl l join kr r on l.{n} = r.{n}) c left join {TRUTH_SQL} t using (id_l, id_r)) z""" for n in ("city", "birth", "soundex_year", "metaphone", "phonetic_pt")),
     f"kl as materialized ({_keyed_sql('registry', 'person_id')}), kr as materialized ({_keyed_sql('admitted', 'admission_id')})")
def _(s, d):
    left, right = _people(s, d)
    n, m, t, out = left.count(), right.count(), truth(s, d), None
    for name, key in _keys().items():
        l, r = left.select(F.col("id").alias("id_l"), key.alias("kl")), right.select(F.col("id").alias("id_r"), key.alias("kr"))
        got = evaluate.blocking_quality(blocking.by_key(l, r, F.col("kl"), F.col("kr")).select("id_l", "id_r"), t, n, m).select(F.lit(name).alias("scheme"), "*")
        out = got if out is None else out.unionByName(got)
    return out


@add("blocking_city_quality", f"""select pairs, kept, 1 - pairs / (cast((select count(*) from registry) as double) * (select count(*) from admitted)) as reduction, kept / (select count(*) from {TRUTH_SQL} t) as completeness, kept / pairs as quality
 from (select count(*) as pairs, count(t.id_l) as kept from (select l.id as id_l, r.id as id_r from lhs l join rhs r on l.block = r.block) c left join {TRUTH_SQL} t using (id_l, id_r)) z""", BOTH)
def _(s, d):
    left, right = _people(s, d)
    got = left.select(F.col("id").alias("id_l"), "block").join(right.select(F.col("id").alias("id_r"), "block"), "block").select("id_l", "id_r")
    return evaluate.blocking_quality(got, truth(s, d), left.count(), right.count())


@add("block_stats", f"select sha256('{SECRET}' || l.block) as block, m, n, m * n as comparisons from (select block, count(*) as m from lhs group by block) l join (select block, count(*) as n from rhs group by block) r on l.block = r.block", BOTH)
def _(s, d):
    return blocking.stats(registry(s, d), admitted(s, d))


@add("predicate_blocking", f"select distinct l.id as id_l, r.id as id_r from lhs l join registry lr on lr.person_id = l.id join rhs r on true join admitted ra on ra.admission_id = r.id where (l.block = r.block and substr(lr.birth, 1, 4) = substr(ra.birth, 1, 4)) or (lr.birth = ra.birth)", BOTH)
def _(s, d):
    left, right = _people(s, d)
    pred = [[F.col("block"), F.substring("birth", 1, 4)], [F.col("birth")]]
    return blocking.by_predicates(left.withColumnRenamed("id", "id_l"), right.withColumnRenamed("id", "id_r"), pred, pred, "id_l", "id_r")


@add("learned_blocking")
def _(s, d):
    left, right = _people(s, d)
    keys = {n: (k, k) for n, k in _keys().items()}
    chosen = blocking.learn(left.withColumnRenamed("id", "id_l"), right.withColumnRenamed("id", "id_r"), truth(s, d), keys, "id_l", "id_r", budget=left.count() * right.count() // 10)
    return s.createDataFrame([(i, n) for i, n in enumerate(chosen)], "place int, key string")


@add("sorted_neighbourhood", f"""select l.id as id_l, r.id as id_r from (select id, rk from ranked where s = 0) l join (select id, rk from ranked where s = 1) r on abs(l.rk - r.rk) <= 5""",
     f"ranked as materialized (select s, id, row_number() over (order by substr(n, 1, 2), n, s, id) as rk from (select 0 as s, person_id as id, {D.std('name')} as n from registry union all select 1, admission_id, {D.std('name')} from admitted) z)")
def _(s, d):
    left, right = _people(s, d)
    return blocking.sorted_window(left.withColumnRenamed("id", "id_l"), right.withColumnRenamed("id", "id_r"), F.col("name"), F.col("name"), "id_l", "id_r", 5)


# ------------------------------------------------------------------------------------------------- pruning and baselines


@add("exhaustive_links", f"select * from {pairs_sql()} p", BOTH)
def _(s, d):
    return longs(baselines.exhaustive(registry(s, d), admitted(s, d)))


@add("multibit_links", f"select * from {pairs_sql()} p", BOTH)
def _(s, d):
    return longs(prune.multibit(registry(s, d), admitted(s, d)))


@add("length_pruned_links", f"select * from {pairs_sql()} p", BOTH)
def _(s, d):
    return longs(prune.by_length(registry(s, d), admitted(s, d)))


@add("prefix_filter_links", f"select * from {pairs_sql()} p", BOTH)
def _(s, d):
    return longs(prune.by_prefix(registry(s, d), admitted(s, d)))


def lsh_sql() -> str:
    """Pairs that agree on all bits of some band: equal masked words."""
    bands = []
    for spots in prune.bands(SPEC):
        masks = {w: sum(1 << p for x, p in spots if x == w) for w in WORDS}
        bands.append("(" + " and ".join(f"l.{w} & {m} = r.{w} & {m}" for w, m in masks.items() if m) + ")")
    return pairs_sql(on="(" + " or ".join(bands) + ")")


@add("lsh_recall", f"select count(*) as exhaustive, count(k.id_l) as found, count(k.id_l) / count(*) as recall from {pairs_sql()} p left join {lsh_sql()} k using (id_l, id_r)", BOTH)
def _(s, d):
    """How many of all pairs that reach the cut the sampled bits find."""
    l, r = registry(s, d), admitted(s, d)
    p = evaluate.prf(prune.lsh(l, r), baselines.exhaustive(l, r))
    return p.select((F.col("tp") + F.col("fn")).alias("exhaustive"), F.col("tp").alias("found"), "recall")


@add("lsh_links", f"select * from {lsh_sql()} p", BOTH)
def _(s, d):
    return longs(prune.lsh(registry(s, d), admitted(s, d)))


@add("dense_kernel_links", f"select id_l, id_r, h, a, b from {pairs_sql()} p", BOTH)
def _(s, d):
    return baselines.dense_kernel(registry(s, d), admitted(s, d))


@add("dense_kernel_file_links", f"select id_l, id_r, h, a, b from {pairs_sql()} p", BOTH)
def _(s, d):
    """The kernel fed from files of bit lines, written beforehand, its lines dealt to four threads."""
    paths = []
    for side, rows in (("left", registry(s, d)), ("right", admitted(s, d))):
        paths.append(shared.new_path(s, f"bits-{side}"))
        flat.write_bits(bloom.to_bits(rows, SPEC), paths[-1])
    return baselines.dense_kernel_files(s, *paths, threads=4)


@add("encode_kernel", "select id, w_name, w_birth, w_city from lhs", LHS)
def _(s, d):
    """Filter building by the array kernel."""
    return baselines.encode_kernel(records(fixtures.build(s, d, "registry"), "person_id"), SPEC)


@add("group_kernel", "select segment, count(*) as persons from registry group by segment")
def _(s, d):
    """Mart grouping by the array kernel: counts per batch, summed by the engine."""
    return baselines.group_kernel(fixtures.build(s, d, "registry"), "segment").withColumnRenamed("n", "persons")


@add("pruning_candidates", f"""select 'exhaustive' as way, (select count(*) from lhs) * (select count(*) from rhs) as candidates
 union all select 'length', count(*) from lhs l join rhs r on {ones_sql('r')} between ceil({ones_sql('l')} * 9000 / 11000.0) and floor({ones_sql('l')} * 11000 / 9000.0)
 union all select 'fields', count(*) from lhs l join rhs r on {ones_sql('r')} between ceil({ones_sql('l')} * 9000 / 11000.0) and floor({ones_sql('l')} * 11000 / 9000.0) and 20000 * ({' + '.join(f'least(bit_count(l.{w}), bit_count(r.{w}))' for w in WORDS)}) >= 9000 * ({ones_sql('l')} + {ones_sql('r')})""", BOTH)
def _(s, d):
    """Pairs left to compare after each bound."""
    return prune.candidates(registry(s, d), admitted(s, d), SPEC)


@add("flat_file", "select cast(person_id as varchar) as id, name, birth from registry")
def _(s, d):
    """The registry as ';'-separated lines without a header, written and read back by position."""
    path = shared.new_path(s, "flat")
    flat.write_flat(fixtures.build(s, d, "registry").select("person_id", "name", "birth"), path)
    return flat.read_flat(s, path, ["id", "name", "birth"]).where("_corrupt is null").drop("_corrupt")


@add("pairs_written", f"select id_l, id_r, score, class from {pairs_sql(on=OWN)} p", BOTH)
def _(s, d):
    """Links written by class and read back."""
    path = shared.new_path(s, "pairs")
    sinks.write_pairs(full_linkage(s, d), path)
    return s.read.parquet(path).select("id_l", "id_r", "score", "class")


@add("row_map_links", f"select id_l, id_r from {pairs_sql()} p", sample_ctes(0))
def _(s, d):
    return baselines.row_map(*sample(s, d, 0))


@add("exact_match_links", f"select l.id as id_l, r.id as id_r from (select person_id as id, {D.std('name')} as n, birth, nullif({D.std("coalesce(city, '')")}, '') as c from registry) l join (select admission_id as id, {D.std('name')} as n, birth, {D.std('city')} as c from admitted) r on l.n = r.n and l.birth = r.birth and l.c = r.c")
def _(s, d):
    left, right = _people(s, d)
    return baselines.exact_match(left, right, ["name", "birth", "block"])


def grams_sql(x: str, tag: str) -> str:
    return f"list_transform(list_distinct(list_transform(range(1, length({x})), lambda i: substr({x}, i, 2))), lambda g: '{tag}:' || g)"


PLAIN = f"""(select id_l, id_r, cast((20000 * h) // (a + b) as bigint) as score from (select l.id as id_l, r.id as id_r, length(list_intersect(l.g, r.g)) as h, length(l.g) as a, length(r.g) as b from
 (select person_id as id, c, list_concat({grams_sql('n', 'name')}, {grams_sql('birth', 'birth')}, {grams_sql('c', 'city')}) as g from (select person_id, {D.std('name')} as n, birth, nullif({D.std("coalesce(city, '')")}, '') as c from registry) z where c is not null) l join
 (select admission_id as id, c, list_concat({grams_sql('n', 'name')}, {grams_sql('birth', 'birth')}, {grams_sql('c', 'city')}) as g from (select admission_id, {D.std('name')} as n, birth, {D.std('city')} as c from admitted) z) r on l.c = r.c) y where a + b > 0 and 20000 * h >= 9000 * (a + b))"""


def _plain(s, d):
    left, right = _people(s, d)
    return baselines.plaintext(left.where("block is not null"), right, ["name", "birth", "city"])


@add("plaintext_links", f"select * from {PLAIN} p")
def _(s, d):
    return _plain(s, d)


@add("filter_loss", f"select count(*) filter (where f is not null and p is not null) as both, count(*) filter (where p is null) as filter_only, count(*) filter (where f is null) as plain_only from (select id_l, id_r, 1 as f from {pairs_sql(on='l.block = r.block')} q) a full join (select id_l, id_r, 1 as p from {PLAIN} q) b using (id_l, id_r)", BOTH)
def _(s, d):
    return evaluate.filter_loss(linkage.probabilistic(registry(s, d), admitted(s, d), missing="none"), _plain(s, d))


@add("rdd_equivalents", "select sum(length(text)) as mapped_sum, sum(length(text)) as partition_sum, count(*) as rows from documents")
def _(s, d):
    return baselines.rdd_equivalents(s.read.parquet(f"{d}/documents.parquet"), "text")


@add("similarity_measures", f"""select id_l, id_r, round(2.0 * h / (a + b), 9) as dice, round(h / (a + b - h), 9) as jaccard, round(h / least(a, b), 9) as overlap, round(h / sqrt(a * b), 9) as cosine, cast(a + b - 2 * h as double) as hamming from {pairs_sql(on=OWN)} p""", BOTH)
def _(s, d):
    h, a, b = (F.col(c).cast("long") for c in "hab")
    return full_linkage(s, d).select("id_l", "id_r", *(F.round(similarity.measure(m, h, a, b), 9).alias(m) for m in ("dice", "jaccard", "overlap", "cosine", "hamming")))


_PAIR = "from lhs l join rhs r on l.block = r.block"


@add("dice_variants", f"""select id_l, id_r, round(2.0 * bh / (ba + bb), 9) as bitgram, round(fn, 9) as name_dice, round((50 * fn + 40 * fb + 20 * fc) / 110, 9) as weighted from (
 select l.id as id_l, r.id as id_r, {' + '.join(f'bit_count((l.{w} & (l.{w} >> 1)) & (r.{w} & (r.{w} >> 1)))' for w in WORDS)} as bh, {' + '.join(f'bit_count(l.{w} & (l.{w} >> 1))' for w in WORDS)} as ba, {' + '.join(f'bit_count(r.{w} & (r.{w} >> 1))' for w in WORDS)} as bb,
 2.0 * bit_count(l.w_name & r.w_name) / (bit_count(l.w_name) + bit_count(r.w_name)) as fn, 2.0 * bit_count(l.w_birth & r.w_birth) / (bit_count(l.w_birth) + bit_count(r.w_birth)) as fb, 2.0 * bit_count(l.w_city & r.w_city) / (bit_count(l.w_city) + bit_count(r.w_city)) as fc {_PAIR}) z""", BOTH)
def _(s, d):
    """Every pair of one city, without a cut: the output grows with the product of the sides."""
    x, y = [F.col(f"l.{w}") for w in WORDS], [F.col(f"r.{w}") for w in WORDS]
    measures = {"bitgram": similarity.dice_bitgram(x, y), "name_dice": similarity.field_dice(x, y)[0], "weighted": similarity.weighted_dice(x, y, (50, 40, 20))}
    pairs = linkage.block_by_block(registry(s, d), admitted(s, d))
    return pairs.select(F.col("l.id").alias("id_l"), F.col("r.id").alias("id_r"), *(similarity.rounded(c, 9).alias(m) for m, c in measures.items()))


@add("edit_similarity", f"""select l.id as id_l, r.id as id_r, round(1.0 - levenshtein(l.n, r.n) / cast(greatest(length(l.n), length(r.n)) as double), 9) as edit from (select person_id as id, {D.std('name')} as n, birth from registry) l join (select admission_id as id, {D.std('name')} as n, birth from admitted) r on l.birth = r.birth""")
def _(s, d):
    left, right = _people(s, d)
    return left.alias("l").join(linkage.small(right).alias("r"), F.col("l.birth") == F.col("r.birth")).select(F.col("l.id").alias("id_l"), F.col("r.id").alias("id_r"), F.round(similarity.edit(F.col("l.name"), F.col("r.name")), 9).alias("edit"))


# ------------------------------------------------------------------------------------------------- documents and embeddings as records


def doc_sql(name: str) -> str:
    n, b, c = 50, 40, 20
    return f"""{name} as materialized (select id, lang as block, {word_sql('nm', n)} as w_name, {word_sql('bt', b)} as w_birth, {word_sql('ct', c)} as w_city from (select doc_id as id, lang, {D.std('substr(text, 1, 40)')} as nm, lpad(cast(n_chars as varchar), 8, '0') as bt, {D.std('source')} as ct from documents) z)"""


@add("document_links", f"select * from {pairs_sql('dx', 'dx', 'l.block = r.block and l.id < r.id')} p", doc_sql("dx"))
def _(s, d):
    """Near-copies by their first 40 characters, their length and source; ``document_links_whole`` takes whole texts."""
    docs = s.read.parquet(f"{d}/documents.parquet")
    rows = docs.select(F.col("doc_id").alias("id"), F.col("lang").alias("block"), F.lit(7).alias("known"), standardize.text(F.substring("text", 1, 40)).alias("name"), F.lpad(F.col("n_chars").cast("string"), 8, "0").alias("birth"), standardize.text(F.col("source")).alias("city"))
    x = encoded(rows)
    return longs(linkage.probabilistic(x, x, missing="none", strategy="shuffle", extra=F.col("l.id") < F.col("r.id")))


#: Whole texts as filters: the words with the least hashes, in four words of bits.
SKETCH_WORDS, SKETCH_WIDTH = 40, 62
TEXT_SPEC = BloomSpec(tuple((f"t{k}", SKETCH_WIDTH) for k in range(4)))


def text_filter_sql() -> str:
    low = f"list_transform(list_sort(list_distinct(list_transform(list_distinct(string_split(x, ' ')), lambda w: cast('0x' || substr(md5(w), 1, 8) as bigint))))[1:{SKETCH_WORDS}], lambda h: h % {4 * SKETCH_WIDTH})"
    word = lambda k: f"cast(coalesce(list_sum(list_transform(list_distinct(list_filter(low, lambda p: p // {SKETCH_WIDTH} = {k})), lambda p: cast(1 as bigint) << cast(p % {SKETCH_WIDTH} as integer))), 0) as bigint) as w_t{k}"
    return f"(select id, block, {', '.join(map(word, range(4)))} from (select doc_id as id, lang as block, {low} as low from (select doc_id, lang, {D.std('text')} as x from documents) y) z)"


def _sum_sql(form: str) -> str:
    return " + ".join(f"cast(bit_count({form.format(w=w)}) as bigint)" for w in TEXT_SPEC.words)


@add("document_links_whole", f"""select id_l, id_r, h, a, b, cast((20000 * h) // (a + b) as bigint) as score, {class_sql()} as class from (select l.id as id_l, r.id as id_r, {_sum_sql('l.{w} & r.{w}')} as h, {_sum_sql('l.{w}')} as a, {_sum_sql('r.{w}')} as b
 from tx l join tx r on l.block = r.block and l.id < r.id) z where a + b > 0 and 20000 * h >= 9000 * (a + b)""", f"tx as materialized (select * from {text_filter_sql()} q)")
def _(s, d):
    """Near-copies by filters of whole texts, blocked on the language."""
    docs = s.read.parquet(f"{d}/documents.parquet").select(F.col("doc_id").alias("id"), F.col("lang").alias("block"), F.array_distinct(F.split(standardize.text(F.col("text")), " ")).alias("ws"))
    hashes = F.array_distinct(F.transform("ws", lambda w: F.conv(F.substring(F.md5(w), 1, 8), 16, 10).cast("long")))
    low = docs.select("id", "block", F.transform(F.slice(F.array_sort(hashes), 1, SKETCH_WORDS), lambda h: F.pmod(h, F.lit(4 * SKETCH_WIDTH))).alias("low"))
    bits = lambda k: F.aggregate("low", F.lit(0).cast("long"), lambda acc, p: F.when(F.floor(p / SKETCH_WIDTH) == k, acc.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(p, F.lit(SKETCH_WIDTH)).cast("int")))).otherwise(acc))
    rows = low.select("id", "block", *(bits(k).alias(w) for k, w in enumerate(TEXT_SPEC.words)), F.lit(15).alias("has"))
    rows = shared.materialize(rows.withColumn("ones", similarity.ones([F.col(w) for w in TEXT_SPEC.words])), "text-filters")
    return longs(linkage.probabilistic(rows, rows, TEXT_SPEC, missing="none", strategy="shuffle", extra=F.col("l.id") < F.col("r.id")))


EMB_SPEC = BloomSpec((("lo", 32), ("hi", 32)))
_EMB = "(select vec_id as id, " + ", ".join(f"cast(list_sum(list_transform(range({a}, {a + 32}), lambda i: case when embedding[i + 1] > 0 then cast(1 as bigint) << cast(i - {a} as integer) else cast(0 as bigint) end)) as bigint) as w_{n}" for n, a in (("lo", 0), ("hi", 32))) + " from embeddings)"


@add("embedding_links", f"""select id_l, id_r, h, a, b, cast((20000 * h) // (a + b) as bigint) as score, {class_sql(lo=7000)} as class from (select l.id as id_l, r.id as id_r, cast(bit_count(l.w_lo & r.w_lo) as bigint) + cast(bit_count(l.w_hi & r.w_hi) as bigint) as h,
 cast(bit_count(l.w_lo) as bigint) + cast(bit_count(l.w_hi) as bigint) as a, cast(bit_count(r.w_lo) as bigint) + cast(bit_count(r.w_hi) as bigint) as b from ee l join ee r on l.id < r.id) z where 20000 * h >= 7000 * (a + b)""", f"ee as materialized (select * from {_EMB} q)")
def _(s, d):
    bits = lambda a: F.aggregate(F.sequence(F.lit(0), F.lit(31)), F.lit(0).cast("long"), lambda acc, i: acc.bitwiseOR(F.when(F.element_at("embedding", i + (a + 1)) > 0, F.call_function("shiftleft", F.lit(1).cast("long"), i)).otherwise(F.lit(0).cast("long"))))
    rows = s.read.parquet(f"{d}/embeddings.parquet").select(F.col("vec_id").alias("id"), bits(0).alias("w_lo"), bits(32).alias("w_hi")).withColumn("ones", (F.bit_count("w_lo") + F.bit_count("w_hi")).cast("int"))
    return longs(prune.multibit(rows, rows, EMB_SPEC, lo=7000, depth=6, extra=F.col("l.id") < F.col("r.id")))


# ------------------------------------------------------------------------------------------------- marts


@add("cohort", "select admission_id, diagnosis from admissions where diagnosis = 'error' and year(admitted_on) = 2000")
def _(s, d):
    return cohort.select(fixtures.build(s, d, "admissions"), 2000, "error").select("admission_id", "diagnosis")


def _links(s, d):
    return linkage.assign(_scored(s, d).where("class = 'match'"), "best")


LINKS = f"(select id_l, id_r from (select *, row_number() over (partition by id_r order by score desc, id_l) as n from {DROP} p where class = 'match') z where n = 1)"


@add("paired_recovery", f"select k.id_l, k.id_r, r.name, r.segment, a.name as r_name, a.birth as r_birth from {LINKS} k join registry r on r.person_id = k.id_l join admitted a on a.admission_id = k.id_r", BOTH)
def _(s, d):
    return cohort.recover(_links(s, d).select("id_l", "id_r"), fixtures.build(s, d, "registry"), fixtures.build(s, d, "admitted"), "person_id", "admission_id").select("id_l", "id_r", "name", "segment", "r_name", "r_birth")


MART = f"(select a.admission_id, a.truth_person, r.person_id, r.nis, r.segment, r.income from admitted a left join {LINKS} k on k.id_r = a.admission_id left join registry r on r.person_id = k.id_l)"


def _mart(s, d):
    adm = fixtures.build(s, d, "admitted").select("admission_id", "truth_person")
    return cohort.mart(adm, _links(s, d), fixtures.build(s, d, "registry").select("person_id", "nis", "segment", "income"))


@add("tb_mart", f"select m.*, exists (select 1 from payments p where p.nis = m.nis and p.year = 2000) as beneficiary from {MART} m", BOTH)
def _(s, d):
    return cohort.flag_beneficiary(_mart(s, d), fixtures.build(s, d, "payments"), 2000).select("admission_id", "truth_person", "person_id", "nis", "segment", "income", "beneficiary")


@add("mart_written", f"select admission_id, person_id, segment from {MART} m where segment is not null", BOTH)
def _(s, d):
    """The mart written by segment and read back."""
    path = shared.new_path(s, "mart")
    sinks.write_mart(_mart(s, d).where("segment is not null").select("admission_id", "person_id", "segment"), path, "segment")
    return s.read.parquet(path).select("admission_id", "person_id", "segment")


@add("incidence_by_benefit", """select segment, beneficiary, count(*) as persons, cast(sum(c) as bigint) as cases, sum(c) * 100000.0 / count(*) as per_100k from (select r.segment, exists (select 1 from payments p where p.nis = r.nis and p.year = 2000) as beneficiary, case when exists (select 1 from admissions a where a.truth_person = r.person_id and a.diagnosis = 'error') then 1 else 0 end as c from registry r) z group by cube (segment, beneficiary)""")
def _(s, d):
    cases = cohort.select(fixtures.build(s, d, "admissions"), 2000, "error").select(F.col("truth_person").alias("person_id")).distinct().withColumn("is_case", F.lit(True))
    people = fixtures.build(s, d, "registry").join(cases, "person_id", "left").withColumn("is_case", F.coalesce("is_case", F.lit(False)))
    return cohort.incidence(cohort.flag_beneficiary(people, fixtures.build(s, d, "payments"), 2000), ["segment", "beneficiary"])


@add("eligibility", "select person_id, household_id, cast(sum(income) over (partition by household_id) as decimal(28,2)) as family_income, coalesce(sum(income) over (partition by household_id) / count(*) over (partition by household_id) < 500 or sum(income) over (partition by household_id) < 3000, false) as eligible from registry")
def _(s, d):
    return cohort.eligible(fixtures.build(s, d, "registry"), 1000.0).select("person_id", "household_id", "family_income", "eligible")


@add("renewal_current", "select person_id, enrolled from registry where enrolled <= date '2001-06-30' and enrolled + interval 24 month > date '2001-06-30'")
def _(s, d):
    return cohort.current(fixtures.build(s, d, "registry"), F.lit("2001-06-30").cast("date")).select("person_id", "enrolled")
