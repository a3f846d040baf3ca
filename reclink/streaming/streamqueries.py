"""Streaming operators as queries: each runs its stream over the event files and gives what batch SQL must give."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reclink.plans import fixtures, linkqueries
from reclink.sources import shared

from . import linkstream

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def _events(s: SparkSession, d: str) -> DataFrame:
    """The event table as a stream; its parent folder is watched for that one name."""
    schema = s.read.parquet(f"{d}/events.parquet").schema
    found = s.readStream.schema(schema).option("pathGlobFilter", "*.parquet").parquet(f"{d}/events.parquet*")
    return found.withColumn("ts", F.col("ts").cast("timestamp"))  # event time carries an instant


def _run(df: DataFrame, mode: str = "append") -> DataFrame:
    out = linkstream.run_to_table(df, shared.new_path(df.sparkSession, "streamed"), shared.new_path(df.sparkSession, "stream"), mode)
    return out.withColumns({c: F.col(c).cast("timestamp_ntz") for c, t in out.dtypes if t == "timestamp"})


@add("stream_tumbling", "select time_bucket(interval 1 day, ts) as start, event_type, count(*) as n from events group by all")
def _(s, d):
    return _run(linkstream.windows(_events(s, d), "1 day"), "complete")


@add("stream_sliding", "select cast(b as timestamp) as start, event_type, count(*) as n from (select time_bucket(interval 12 hour, ts) - interval 12 hour * k as b, event_type from events cross join (select 0 as k union all select 1) o) z group by all")
def _(s, d):
    return _run(linkstream.windows(_events(s, d), "1 day", "12 hours"), "complete")


@add("stream_sessions", """select min(ts) as start, user_id, count(*) as n from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as g from (select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) >= interval 2 hour or lag(ts) over (partition by user_id order by ts, event_id) is null then 1 else 0 end as fresh from events) y) z group by user_id, g""")
def _(s, d):
    return _run(linkstream.sessions(_events(s, d), "2 hours"), "complete")


@add("stream_once", "select distinct event_id from events")
def _(s, d):
    e = _events(s, d).select("event_id", "ts")  # nothing else is shuffled, kept or written
    return _run(linkstream.once(e.unionByName(e))).select("event_id")


@add("stream_pairs", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'error' and b.ts between a.ts and a.ts + interval 1 hour")
def _(s, d):
    e = _events(s, d)
    return _run(linkstream.paired(e.where("event_type = 'click'"), e.where("event_type = 'error'")))


@add("stream_state", "select user_id, count(*) as n, max(ts) as last from events group by user_id")
def _(s, d):
    return _run(linkstream.running_registry(_events(s, d)), "update")


#: Three files: most rows, some more, and rows that arrive late, from all over the time range.  The watermark that a
#: batch drops late rows by is the one that the batch before it began to evict by.
SECOND_SQL, LATE_SQL = "event_id % 10 = 1", "event_id % 10 = 0"


@add("stream_late", f"""with first as (select date_trunc('day', max(ts) - interval 1 day) as mark from events where not ({SECOND_SQL}) and not ({LATE_SQL})), last as (select date_trunc('day', max(ts) - interval 1 day) as mark from events)
 select time_bucket(interval 1 day, ts) as start, event_type, count(*) as n from events, first, last
 where time_bucket(interval 1 day, ts) < last.mark and (not ({LATE_SQL}) or time_bucket(interval 1 day, ts) >= first.mark) group by all""")
def _(s, d):
    """Daily counts in append mode: a file that comes late adds nothing to days that the watermark has passed."""
    events = s.read.parquet(f"{d}/events.parquet")
    path = shared.new_path(s, "events")
    for part in (f"not ({SECOND_SQL}) and not ({LATE_SQL})", SECOND_SQL, LATE_SQL):
        events.where(part).coalesce(1).write.mode("append").parquet(path)  # files of one part each, to arrive one by one
    arriving = linkstream.read_events(s, path).withColumn("ts", F.col("ts").cast("timestamp"))
    return _run(linkstream.windows(arriving, "1 day"))


@add("stream_mart", "select event_id, user_id, event_type from events")
def _(s, d):
    """Events written batch by batch to an idempotent mart; the first batch comes twice, as after a failure."""
    path = shared.new_path(s, "mart")
    rows = _events(s, d).select("event_id", "user_id", "event_type")
    for _ in range(2):  # a new checkpoint each time: the batches are numbered from 0 again
        linkstream.run_to_mart(rows, path, shared.new_path(s, "mart-checkpoint"))
    return s.read.parquet(path).select("event_id", "user_id", "event_type")


_ARRIVING = "(select e.event_id, f.name, f.birth, t.n_name as city from events e join filled f on f.k = e.user_id join nation t on t.n_nationkey = f.nation2 where e.event_type = 'error')"


@add("stream_linkage", fixtures.oracle(f"select id_l, id_r, score from {linkqueries.pairs_sql(on='l.block = r.block')} p", f"{linkqueries.LHS}, rhs as materialized (select * from {linkqueries.side_sql(_ARRIVING, 'event_id')} s)"))
def _(s, d):
    """Admissions that arrive as a stream, anonymised and scored against the registry."""
    people = fixtures.build(s, d, "filled")
    cities = s.read.parquet(f"{d}/nation.parquet").select(F.col("n_nationkey").alias("nation2"), F.col("n_name").alias("city"))
    static = people.join(F.broadcast(cities), "nation2").select(F.col("k").alias("user_id"), "name", "birth", "city")  # a row per nation
    arriving = _events(s, d).where("event_type = 'error'").select("event_id", "user_id").join(static, "user_id")
    return _run(linkstream.link(linkqueries.filters(arriving, "event_id"), linkqueries.registry(s, d).where("block is not null")))
