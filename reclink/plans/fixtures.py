"""Test inputs derived from the given tables, as Spark SQL and as DuckDB SQL from one text (see FIXTURES.md)."""

from __future__ import annotations

import hashlib
import re

from pyspark.sql import DataFrame, SparkSession

from reclink.functions.standardize import ACCENTED, PLAIN


class Dialect:
    """The few spellings in which the two engines differ."""

    def __init__(self, spark: bool):
        self.spark = spark

    def h(self, tag: str, key: str) -> str:
        own = f"md5(concat('{tag}:', cast({key} as string)))" if self.spark else f"md5('{tag}:' || cast({key} as varchar))"
        return f"cast(conv(substr({own}, 1, 8), 16, 10) as bigint)" if self.spark else f"cast('0x' || substr({own}, 1, 8) as bigint)"

    def std(self, x: str) -> str:
        flag = "" if self.spark else ", 'g'"
        return f"trim(regexp_replace(upper(translate(replace({x}, 'ß', 'ss'), '{ACCENTED}', '{PLAIN}')), '[^A-Z0-9]+', ' '{flag}))"

    def words(self) -> str:
        pattern = "[^A-Za-zÀ-ÖØ-öø-ÿ]+"
        split = f"explode(split(text, '{pattern}'))" if self.spark else f"unnest(regexp_split_to_array(text, '{pattern}'))"
        return f"select {split} as raw from documents where doc_id < 200"

    def date_plus(self, day: str, n: str) -> str:
        return f"date_add(date '{day}', cast({n} as int))" if self.spark else f"(date '{day}' + cast({n} as integer))"

    def ymd(self, d: str) -> str:
        return f"date_format({d}, 'yyyyMMdd')" if self.spark else f"strftime({d}, '%Y%m%d')"

    @property
    def string(self) -> str:
        return "string" if self.spark else "varchar"

    def lpad(self, x: str, n: int) -> str:
        return f"lpad(cast({x} as {self.string}), {n}, '0')"


def _missing(d: Dialect, column: str, value: str, per_mille: int, key: str, tag: str | None = None) -> str:
    gone = f"{d.h(tag or 'm_' + column, key)} % 1000 < {per_mille}"
    return f"case when {gone} then (case when {d.h('b_' + column, key)} % 2 = 0 then null else '' end) else {value} end as {column}"


def steps(d: Dialect) -> list[tuple[str, str]]:
    """(name, select) of pool, person, registry, payments, admissions, admitted and what they are made from, in order.

    Names are drawn from the words of the first 200 documents: a pool of names, not data that any method works on."""
    s = d.string
    drawn = lambda src: "select *, " + ", ".join(f"{d.h(t, c)} % (select count(*) from pool) as i{j}" for j, (t, c) in enumerate((("g1", "k"), ("g2", "k"), ("f1", "h"), ("f2", "h")))) + f" from {src}"
    person = lambda: f"""
  select q.k as k, a.raw || ' ' || b.raw || ' ' || e.raw || ' ' || f.raw as raw_name,
    {d.ymd(d.date_plus('1930-01-01', d.h('d', 'q.k') + ' % 29000'))} as birth, t.n_name as city, case when {d.h('s', 'q.k')} % 2 = 0 then 'F' else 'M' end as sex, q.nation as nation
  from q join pool a on a.i = q.i0 join pool b on b.i = q.i1 join pool e on e.i = q.i2 join pool f on f.i = q.i3 join nation t on t.n_nationkey = q.nation"""  # noqa: E731
    div = "div" if d.spark else "//"
    name_error = """case
      when e < 4 or e >= 8 then nm
      when e = 4 then substr(nm, 1, p) || case when substr(nm, p + 1, 1) = 'X' then 'Q' else 'X' end || substr(nm, p + 2)
      when e = 5 then substr(nm, 1, p) || substr(nm, p + 2, 1) || substr(nm, p + 1, 1) || substr(nm, p + 3)
      when e = 6 then substr(nm, 1, p) || substr(nm, p + 2)
      else {abbrev} end"""
    abbrev = "concat_ws(' ', element_at(split(nm, ' '), 1), substr(element_at(split(nm, ' '), 2), 1, 1), element_at(split(nm, ' '), 3), element_at(split(nm, ' '), 4))" if d.spark else "concat_ws(' ', split_part(nm, ' ', 1), substr(split_part(nm, ' ', 2), 1, 1), split_part(nm, ' ', 3), split_part(nm, ' ', 4))"
    back = "date_add(cast(e.ts as date), 0)" if d.spark else "cast(e.ts as date)"
    back = f"cast(add_months({back}, -288) as date)" if d.spark else f"cast({back} - interval 288 month as date)"
    text = f"""
tokens as ({d.words()}),
pool as (select min(raw) as raw, std, row_number() over (order by std) - 1 as i from (select raw, {d.std('raw')} as std from tokens where length(raw) between 3 and 12) z where length(std) >= 3 group by std),
q_reg as (select c_custkey as k, c_custkey {div} 3 as h, c_nationkey as nation from customer),
person as (with q as ({drawn('q_reg')}) {person()}),
registry as (select k as person_id, {_missing(d, 'nis', d.lpad('k', 11), 7, 'k')}, raw_name as name, birth, {_missing(d, 'city', 'city', 554, 'k', 'mc')}, sex,
    {_missing(d, 'general_id', f"cast({d.h('rg', 'k')} as {s})", 487, 'k')}, {_missing(d, 'tax_id', f"cast({d.h('cpf', 'k')} as {s})", 521, 'k')},
    k {div} 3 as household_id, cast(c_acctbal as decimal(18,2)) as income, c_mktsegment as segment, {d.date_plus('1998-01-01', d.h('en', 'k') + ' % 1460')} as enrolled, nation
  from person join customer on c_custkey = k),
payments as (select {d.lpad('o_custkey', 11)} as nis, o_custkey as person_id, cast(o_totalprice as decimal(18,2)) as amount, cast(o_orderdate as date) as paid_on, cast(year(o_orderdate) as int) as year from orders),
stay as (select e.event_id as admission_id, case when e.event_id % 50 = 0 then 10000000 + e.event_id else e.user_id end as k, case when e.event_id % 50 = 0 then 1 else 0 end as outsider,
    e.event_type as diagnosis, cast(e.value as decimal(18,2)) as cost, {back} as admitted_on from events e),
q_out as (select k, k {div} 3 as h, cast({d.h('c', 'k')} % 25 as int) as nation from (select distinct k from stay where outsider = 1) z),
outside as (with q as ({drawn('q_out')}) {person()}),
everyone as (select *, {d.std('raw_name')} as nm, {d.h('e', 'k')} % 10 as e from (select k, raw_name, birth, city, sex, nation from person union all select k, raw_name, birth, city, sex, nation from outside) z),
filled as (select k, e, nation, sex, {name_error.format(abbrev=abbrev)} as name,
    case when e = 9 then substr(birth, 1, 6) || {d.lpad("(cast(substr(birth, 7, 2) as int) % 28) + 1", 2)} else birth end as birth, case when e = 8 then (nation + 1) % 25 else nation end as nation2
  from (select *, cast({d.h('p', 'k')} % (length(nm) - 1) as int) as p from everyone) z),
admissions as (select s.admission_id, s.k as truth_person, f.name, f.birth, t.n_name as city, f.sex,
    {_missing(d, 'street', "a.raw", 9, 's.admission_id')}, {_missing(d, 'number', f"cast({d.h('nu', 's.admission_id')} % 2000 as {s})", 164, 's.admission_id')}, {_missing(d, 'complement', "b.raw", 807, 's.admission_id')},
    s.admitted_on, s.diagnosis, s.cost, s.outsider, f.nation as true_nation
  from (select *, {d.h('st', 'admission_id')} % (select count(*) from pool) as ia, {d.h('co', 'admission_id')} % (select count(*) from pool) as ib from stay) s
  join filled f on f.k = s.k join nation t on t.n_nationkey = f.nation2 join pool a on a.i = s.ia join pool b on b.i = s.ib),
admitted as (select truth_person, min(admission_id) as admission_id, min(name) as name, min(birth) as birth, min(city) as city, min(sex) as sex, min(outsider) as outsider, min(true_nation) as true_nation from admissions group by truth_person)
"""
    out = []
    for part in re.split(r"\n(?=[a-z_]+ as \()", text.strip()):
        name, select = part.split(" as (", 1)
        out.append((name, select.rstrip().rstrip(",").rstrip()[:-1]))
    return out


TABLES = ("customer", "nation", "orders", "events", "documents")


KEPT = ("pool", "person", "registry", "admissions", "admitted")
_BUILT: dict[tuple[str, str], set[str]] = {}


def prepare(spark: SparkSession, sf_dir: str) -> str:
    """Register the fixtures as views and give their prefix; those that several others read are persisted."""
    prefix = "fx" + hashlib.md5(sf_dir.encode()).hexdigest()[:8] + "_"
    done = _BUILT.setdefault((spark.sparkContext.applicationId, prefix), set())
    if done and spark.catalog.tableExists(prefix + "registry"):
        return prefix
    names = []
    for t in TABLES:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(prefix + t)
        names.append(t)
    for name, select in steps(Dialect(True)):
        df = spark.sql(_with_views(select, prefix, names))
        if name in KEPT:
            df = df.persist()
        df.createOrReplaceTempView(prefix + name)
        names.append(name)
        done.add(name)
    return prefix


def build(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the fixtures as a DataFrame."""
    return spark.table(prepare(spark, sf_dir) + name)


def query(spark: SparkSession, sf_dir: str, select: str) -> DataFrame:
    """A select over the fixtures and given tables."""
    prefix = prepare(spark, sf_dir)
    return spark.sql(_with_views(select, prefix, [*TABLES, *(n for n, _ in steps(Dialect(True)))]))


def _with_views(text: str, prefix: str, names: list[str]) -> str:
    return re.sub(r"\b(from|join) (" + "|".join(sorted(names, key=len, reverse=True)) + r")\b", rf"\1 {prefix}\2", text)


def oracle(select: str, extra: str = "", recursive: bool = False) -> str:
    """The same select for DuckDB; ``extra`` are further common table expressions."""
    own = ",\n".join(f"{n} as materialized ({q})" for n, q in steps(Dialect(False)))
    return f"with {'recursive ' if recursive else ''}{own}{',' + extra if extra else ''} {select}"
