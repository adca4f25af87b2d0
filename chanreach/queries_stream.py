"""Queries over the streaming and SQL surface."""

from __future__ import annotations

from pyspark.sql import functions as F

from chanreach import oracle_sql as Q
from chanreach.functions import sqlapi
from chanreach.functions.hashing import cell_rank
from chanreach.operators import exact, network
from chanreach.plans import timegrid
from chanreach.queries import query
from chanreach.sources import networks as nets
from chanreach.streaming import contacts as live

_MICROS = "timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(window.start as timestamp_ntz))"


def _events(spark, d, files=8):
    return live.read_events(spark, live.split_by_day(spark, d), files)


@query(f"select iid, src, dst, t from ({Q.NETS['direct']})", "stream_ingest")
def _(spark, d):
    return live.drain(_events(spark, d).select("iid", "src", "dst", "t"))


@query(Q.reach(Q.NETS["direct"], "2000000000") + " select src, dst, end_t from pairs", "stream_slab_summary")
def _(spark, d):
    """All slabs after the stream has ended: the batch summary."""
    f = live.SlabFinalizer(spark, nets.MICROS_PER_DAY, 2_000_000_000, _LATENESS)
    return f.run(_events(spark, d).select("iid", "src", "dst", "t")).close().summary()


_LATENESS = 7_200_000_000
_FINAL = f"(select (max(t) - {_LATENESS} - 2000000000 + 1) // {nets.MICROS_PER_DAY} * {nets.MICROS_PER_DAY} from net)"


@query(Q.reach(Q.NETS["direct"], "2000000000", start=f"t < {_FINAL}") + " select src, dst, end_t from pairs", "stream_slab_final")
def _(spark, d):
    """While the stream still runs, two hours late at most: channels that start in slabs that are final."""
    f = live.SlabFinalizer(spark, nets.MICROS_PER_DAY, 2_000_000_000, _LATENESS)
    return f.run(_events(spark, d).select("iid", "src", "dst", "t")).summary()


@query(f"with net as ({Q.NETS['direct']}) select iid, src, dst, t from net where t // {nets.MICROS_PER_DAY} = (select min(t) // {nets.MICROS_PER_DAY} from net)", "stream_slab_late")
def _(spark, d):
    """The first day arrives last, long after slabs of that time are final."""
    f = live.SlabFinalizer(spark, nets.MICROS_PER_DAY, 2_000_000_000, _LATENESS)
    return f.run(live.read_events(spark, live.split_by_day(spark, d, 1), 8).select("iid", "src", "dst", "t")).late()


@query("select epoch_us(time_bucket(interval 1 hour, ts)) as start, event_type, count(*) as n from events group by all", "stream_tumbling")
def _(spark, d):
    out = live.drain(live.hourly_counts(_events(spark, d, 1000), "60 days"), "update")
    return out.select(F.expr(_MICROS).alias("start"), "event_type", "n")


@query("with s as (select epoch_us(time_bucket(interval 1 hour, ts)) as b from events) select b - k * 3600000000 as start, count(*) as n from s, (select unnest([0, 1]) as k) group by all", "stream_sliding")
def _(spark, d):
    out = live.drain(live.sliding_counts(_events(spark, d, 1000), "60 days"), "update")
    return out.select(F.expr(_MICROS).alias("start"), "n")


@query(
    "with g as (select user_id, epoch_us(ts) as t, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts) < 7200000000 then 0 else 1 end as fresh from events), "
    "s as (select user_id, t, sum(fresh) over (partition by user_id order by t) as k from g) "
    "select user_id as src, count(*) as n from s group by user_id, k having max(t) + 7200000000 <= (select max(epoch_us(ts)) - 3600000000 from events)",
    "stream_sessions",
)
def _(spark, d):
    """Sessions that the watermark has passed."""
    return live.drain(live.session_counts(_events(spark, d, 1000), lateness="1 hour"), "append").select("src", "n")


@query(f"select iid, src, dst, t from ({Q.NETS['direct']})", "stream_dedupe")
def _(spark, d):
    s = _events(spark, d, 1000)
    return live.drain(live.distinct_contacts(s.unionByName(s), "60 days")).select("iid", "src", "dst", "t")


@query("select event_id as iid, c_mktsegment as segment from events left join customer on c_custkey = user_id", "stream_static_join")
def _(spark, d):
    c = nets.table(spark, d, "customer").select(F.col("c_custkey").alias("src"), F.col("c_mktsegment").alias("segment"))
    return live.drain(live.with_static(_events(spark, d), c, "src").select("iid", "segment"))


@query(f"with net as ({Q.NETS['direct']}) select a.iid as first, b.iid as second from net a join net b on b.src = a.dst and b.t > a.t and b.t - a.t < 600000000", "stream_interval_join")
def _(spark, d):
    path = live.split_by_day(spark, d)
    return live.drain(live.followed(live.read_events(spark, path, 1000), live.read_events(spark, path, 1000), 10, "60 days"))


@query(Q.cascade(Q.NETS["direct"], "select 'set' as set_id, unnest([41, 20])::bigint as node", "600000000", "true", 1, "every") + " select run::int as run, node from active", "stream_cascade")
def _(spark, d):
    out = live.drain(live.live_cascade(_events(spark, d, 1000), [41, 20], 600_000_000))
    return out.select("run", "node").distinct()


@query(
    f"with x as (select user_id as src, epoch_us(ts) as t, cast(json_extract_string(props, '$.k') as bigint) as dst from events), l as (select src, max(t) as t from x group by src), "
    f"r as (select l.src, l.t, {Q.cell('x.dst', 5)} as cell, max({Q.rank('x.dst', 5)}) as rank from x join l on l.src = x.src and l.t - x.t < {nets.MICROS_PER_DAY} group by all) "
    f"select src, t, round({Q.estimate(5)}, 6) as est from r group by src, t",
    "stream_distinct",
)
def _(spark, d):
    cell, rank = cell_rank(F.col("dst"), 5, "md5_60")
    s = _events(spark, d, 1000).select("src", "t", cell.alias("cell"), rank.cast("int").alias("rank"))
    return live.drain(live.live_distinct(s, nets.MICROS_PER_DAY, 5)).withColumn("est", F.round("est", 6))


@query(Q.reach(Q.NETS["direct"], Q.window(0.1)) + " select src, dst, end_t from pairs", "sql_reach_scan")
def _(spark, d):
    """Parts are the slabs of a time grid, each with its halo."""
    net = nets.events_direct(spark, d)
    w = network.window_from_percent(net, 0.1)
    sqlapi.register(spark, timegrid.distribute(net.df, timegrid.plan(net.df, w, shards=1), ["src", "dst", "t", "iid"]))
    return spark.sql(f"select src, dst, min(end_t) as end_t from reach_scan(table(select src, dst, t, task from interaction) partition by task order by (t desc), {w}L) group by src, dst")


@query(Q.reach(Q.NETS["trade"], "2", ties="rank") + " select src, dst, end_t from pairs", "sql_reach_scan_rank")
def _(spark, d):
    net = nets.trade(spark, d).with_tie("rank")
    sqlapi.register(spark, timegrid.distribute(net.df, timegrid.plan(net.df, 2, shards=1), ["src", "dst", "t", "iid"]))
    return spark.sql("select src, dst, min(end_t) as end_t from reach_scan(table(select src, dst, t, iid, task from interaction) partition by task order by (t desc, iid desc), 2L, 'rank') group by src, dst")


@query(Q.reach(Q.NETS["dialog"], "3") + " select distinct src, dst as node from pairs where src % 8 = 0", "sql_channels_of")
def _(spark, d):
    """From the user of every conversation, whose contacts are one array."""
    sqlapi.register(spark, nets.dialog(spark, d).df)
    return spark.sql("select distinct x.src, x.node from (select src div 8 as c, collect_list(struct(src, dst, t)) as contacts from interaction group by src div 8) a, lateral channels_of(a.contacts, a.c * 8, 3L) x")


@query("select user_id as src, count(distinct cast(json_extract_string(props, '$.k') as bigint)) as exact from events group by 1", "sql_hll_udaf")
def _(spark, d):
    """Packed registers by the aggregate, estimated by the function; exact counts beside, estimates held within bounds."""
    sqlapi.register(spark, nets.events_direct(spark, d).df)
    out = spark.sql(
        "select a.src, a.exact, hll_estimate(b.regs) as est from (select src, count(distinct dst) as exact from interaction group by src) a "
        "join (select src, hll_registers(cell_of(dst, 9), rank_of(dst, 9), 512) as regs from interaction group by src) b on a.src = b.src"
    )
    return out.where("abs(est - exact) <= 0.3 * exact + 3").select("src", "exact")


@query(Q.reach(Q.NETS["direct"], Q.window(0.1)) + " select count(*) as pairs from pairs", "profile_rows")
def _(spark, d):
    from chanreach.operators.measures import run_profile

    net = nets.events_direct(spark, d)
    df, seen = run_profile(exact.reach_summary(net, network.window_from_percent(net, 0.1)))
    df.write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["rows"],)], "pairs long")
