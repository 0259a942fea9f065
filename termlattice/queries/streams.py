"""Streams over the given tables, held against batch SQL on the same rows."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from .. import sources, streaming
from ..schemas import shared_folder
from . import sql as S
from .core import _BIG

QUERIES, ORACLES = {}, {}
TERMS = ["that", "with", "from", "tion"]


def entry(name, f, sql=None):
    QUERIES[name] = f
    if sql:
        ORACLES[name] = sql




def folder(spark, d: str, name: str) -> tuple[str, dict]:
    """Where the stream of a table lies: the table itself if it is a folder, else its file in sf_dir."""
    path = f"{d}/{name}.parquet"
    files = spark.read.parquet(path).inputFiles()
    inside = any(f.rstrip("/").rsplit("/", 2)[-2] == f"{name}.parquet" for f in files)
    return (path, {}) if inside else (d, {"glob": f"{name}.parquet"})


def _stream(f, table: str = "events"):
    def run(spark, d):
        path, options = folder(spark, d, table)
        return f(spark, path, **options)

    return run


day = lambda df, *cols: df.select(*[F.date_format(c, "yyyy-MM-dd HH:mm").alias(c) if c in ("start", "end") else c for c in cols])
_FMT = "strftime({0}, '%Y-%m-%d %H:%M')"

entry("stream_incremental_tf", _stream(streaming.incremental_tf, "documents"), f"with {S.POST}, {S.TF} select * from tf")
entry("stream_incremental_lq", _stream(lambda s, p, **o: _BIG(streaming.incremental_sums(s, p, TERMS, **o)[0]), "documents"), f"with {S.POST}, {S.TF}, terms as (select unnest(['that', 'with', 'from', 'tion']) as term), {S.RHO} select ta as term_a, tb as term_b, q::bigint as q, null::bigint as s from met union all select term, term, qq::bigint, l::bigint from lt")
entry("stream_tumbling", _stream(lambda s, p, **o: day(streaming.tumbling(s, p, **o), "start", "event_type", "n")), f"select {_FMT.format('ts::date::timestamp')} as start, event_type, count(*) as n from events group by 1, 2")
entry("stream_sliding", _stream(lambda s, p, **o: day(streaming.sliding(s, p, **o), "start", "event_type", "n")), f"select {_FMT.format('time_bucket(interval 6 hours, ts, timestamp ' + chr(39) + '1970-01-01' + chr(39) + ') - to_hours(6 * k)')} as start, event_type, count(*) as n from events, range(0, 4) r(k) group by 1, 2")
entry(
    "stream_session",
    _stream(lambda s, p, **o: day(streaming.sessions(s, p, **o), "user_id", "start", "end", "n")),
    f"""with g as (select user_id, ts, case when ts >= lag(ts) over (partition by user_id order by ts) + interval 6 hours then 1 else 0 end as fresh from events), i as (select *, sum(fresh) over (partition by user_id order by ts, fresh rows unbounded preceding) as k from g)
select user_id, {_FMT.format('min(ts)')} as start, {_FMT.format('max(ts) + interval 6 hours')} as "end", count(*) as n from i group by user_id, k""",
)
entry("stream_trending_pairs", _stream(lambda s, p, **o: day(streaming.trending_pairs(s, p, **o), "start", "combination", "n_docs")), f"with u as (select distinct ts::date::timestamp as start, user_id, event_type from events) select {_FMT.format('a.start')} as start, a.event_type || ', ' || b.event_type as combination, count(*) as n_docs from u a join u b on a.start = b.start and a.user_id = b.user_id and a.event_type < b.event_type group by 1, 2")
entry("stream_closed_windows", _stream(lambda s, p, **o: day(streaming.closed_windows(s, p, **o), "start", "event_type", "n")), f"select {_FMT.format('ts::date::timestamp')} as start, event_type, count(*) as n from events where ts::date + interval 1 day <= (select max(ts) - interval 1 hour from events) group by 1, 2")
entry("stream_dedup", _stream(streaming.deduplicated), "select distinct event_id, user_id, event_type from events")
entry("stream_dedup_within_watermark", _stream(lambda s, p, **o: streaming.deduplicated(s, p, within=True, **o)), "select distinct event_id, user_id, event_type from events")


def _static(spark, d):
    path, options = folder(spark, d, "events")
    return streaming.static_join(spark, path, sources.load(spark, d, "customer").select("c_custkey", "c_mktsegment"), **options)


entry("stream_static_join", _static, "select event_id, c_custkey, c_mktsegment from events join customer on user_id = c_custkey")
_INTERVAL = "select a.event_id as click, b.event_id as purchase from events a {0} join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 1 day and b.event_type = 'purchase' where a.event_type = 'click'"
entry("stream_interval_join", _stream(streaming.interval_join), _INTERVAL.format(""))
entry("stream_state", _stream(streaming.running_totals), "select user_id, count(*) as n, round(sum(value), 4) as total from events group by 1")
entry("stream_state_processor", _stream(streaming.per_document_counter), "select user_id, count(*) as n from events group by 1")


def _rate_limited(spark, path: str, **options):
    """File source, one file a batch, into the file sink: as many rows as the table has, so none of them on the driver."""
    return streaming.drained(streaming.source(spark, path, 1, **options).select("event_id", "event_type"), None, "rows")


def _complete_mode(spark, path: str, **options):
    """Complete mode into the memory sink, by a processing-time trigger."""
    counts = streaming.source(spark, path, **options).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return streaming.to_memory(counts, f"counts_{uuid.uuid4().hex}", "complete", "1 second")


def _update_mode(spark, path: str, **options):
    counts = streaming.source(spark, path, **options).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return streaming.drained(counts, None, "update", "update").groupBy("event_type").agg(F.max("n").alias("n"))


def _restarted(spark, d: str):
    """Windows of a stream that stops after the first half, goes on from its checkpoint, and is run once more with nothing new."""
    base = f"{shared_folder(spark)}/restart-{uuid.uuid4().hex}"
    rows = sources.load(spark, d, "events")
    for part in (0, 1, None):
        if part is not None:
            rows.filter(F.pmod("event_id", F.lit(2)) == part).write.mode("append").parquet(f"{base}/in")
        found = streaming.tumbling(spark, f"{base}/in", f"{base}/out", watermark=None)
    return day(found, "start", "event_type", "n")


_COUNTS = "select event_type, count(*) as n from events group by 1"
entry("stream_rate_limited", _stream(_rate_limited), "select event_id, event_type from events")
entry("stream_complete_mode", _stream(_complete_mode), _COUNTS)
entry("stream_update_mode", _stream(_update_mode), _COUNTS)
entry("stream_restart", _restarted, ORACLES["stream_tumbling"])
