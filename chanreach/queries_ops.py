"""Queries of the general operators around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from chanreach import oracle_sql as Q
from chanreach.operators import network
from chanreach.plans.storage import discard, scratch, stored
from chanreach.queries import query
from chanreach.sources import networks as nets


def T(spark, d, name):
    return nets.table(spark, d, name)


@query("select event_id, user_id from events where ts >= timestamp '2024-01-10 00:00:00' and ts < timestamp '2024-01-12 00:00:00'", "op_scan_pushdown")
def _(spark, d):
    e = T(spark, d, "events")
    return e.where((F.col("ts") >= F.lit("2024-01-10 00:00:00").cast("timestamp_ntz")) & (F.col("ts") < F.lit("2024-01-12 00:00:00").cast("timestamp_ntz"))).select("event_id", "user_id")


def _through(spark, d, fmt, write):
    net = nets.events_direct(spark, d)
    path = scratch(spark, f"contacts-{fmt}")
    write(net.df.select("src", "dst", "t"), path)
    return nets.read_contacts(spark, path, fmt).df.select("src", "dst", "t")


_SDT = f"select distinct src, dst, t from ({Q.NETS['direct']})"
query(_SDT, "op_csv_round_trip")(lambda s, d: _through(s, d, "csv", lambda df, p: df.write.csv(p)))
query(_SDT, "op_json_round_trip")(lambda s, d: _through(s, d, "json", lambda df, p: df.write.json(p)))
query(_SDT, "op_text_round_trip")(lambda s, d: _through(s, d, "text", lambda df, p: df.select(F.concat_ws(" ", "src", "dst", "t")).write.text(p)))
query(_SDT, "op_parquet_round_trip")(lambda s, d: _through(s, d, "parquet", lambda df, p: df.write.parquet(p)))


@query(f"select iid, src, dst, t from ({Q.NETS['direct']}) where t between 1704900000000000 and 1705300000000000", "op_slab_pruning")
def _(spark, d):
    path, day = scratch(spark, "slabs"), nets.MICROS_PER_DAY
    nets.write_slabs(nets.events_direct(spark, d), path, day)
    return nets.read_slabs(spark, path, day, 1704900000000000, 1705300000000000).df


@query(f"select src, dst, t from ({Q.NETS['direct']})", "op_custom_source")
def _(spark, d):
    from chanreach.sources.edgelist import EdgeListSource

    path = scratch(spark, "edges")
    nets.events_direct(spark, d).df.select(F.concat_ws(" ", "src", "dst", "t")).write.text(path)
    spark.dataSource.register(EdgeListSource)
    return spark.read.format("contacts").load(path)


@query("select event_id, cast(json_extract_string(props, '$.k') as bigint) as k from events", "op_json_field")
def _(spark, d):
    return T(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("select event_id from events where event_type in ('click', 'view') and value between 10 and 60 and user_id is not distinct from 7", "op_filters")
def _(spark, d):
    e = T(spark, d, "events")
    return e.where(F.col("event_type").isin("click", "view") & F.col("value").between(10, 60) & F.col("user_id").eqNullSafe(7)).select("event_id")


@query("select c_mktsegment, count(*) as n from customer where c_mktsegment like 'B%' group by all", "op_like")
def _(spark, d):
    return T(spark, d, "customer").where(F.col("c_mktsegment").like("B%")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


#: Rows of a table that are broadcast at once.
SLICE = 1_000_000


def _in_slices(small, large, a: str, b: str, rows: int | None = None):
    """An inner join on ``small[a] = large[b]`` that broadcasts ``small``, by hash in slices of about ``rows`` rows, one after the
    other; each meets its slice of ``large`` only."""
    parts = -(-small.count() // (rows or SLICE))
    if parts < 2:
        return small.hint("broadcast").join(large, F.col(a) == F.col(b))
    sliced = lambda df, key: stored(df.withColumn("slice", F.pmod(F.xxhash64(F.col(key).cast("long")), F.lit(parts)).cast("int")), "slices", "slice")
    one, two, out = sliced(small, a), sliced(large, b), None
    for i in range(parts):
        part = one.where(F.col("slice") == i).drop("slice").hint("broadcast").join(two.where(F.col("slice") == i).drop("slice"), F.col(a) == F.col(b))
        part = stored(part, "slice-joined")
        out = part if out is None else out.unionByName(part)
    discard(one, two)
    return out


for _hint in ("merge", "shuffle_hash", "broadcast"):

    def _join(spark, d, hint=_hint):
        o, li = T(spark, d, "orders").select("o_orderkey", "o_custkey"), T(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
        joined = _in_slices(o, li, "o_orderkey", "l_orderkey") if hint == "broadcast" else o.hint(hint).join(li, o["o_orderkey"] == li["l_orderkey"])
        return joined.groupBy("o_custkey").agg(F.count_distinct("l_suppkey").alias("suppliers"))

    query("select o_custkey, count(distinct l_suppkey) as suppliers from orders join lineitem on o_orderkey = l_orderkey group by o_custkey", f"op_join_{_hint}")(_join)


_HOP = f"with net as ({Q.NETS['direct']}) select a.iid as first, b.iid as second from net a join net b on b.src = a.dst and b.t > a.t and b.t - a.t < 600000000"


@query(_HOP, "op_range_join")
def _(spark, d):
    net, w = nets.events_direct(spark, d).df, 600_000_000
    a = net.select(F.col("iid").alias("first"), F.col("dst").alias("node"), F.col("t").alias("ta"), F.explode(F.array(F.floor(F.col("t") / w), F.floor(F.col("t") / w) + 1)).alias("bucket"))
    b = net.select(F.col("iid").alias("second"), F.col("src").alias("node"), F.col("t").alias("tb"), F.floor(F.col("t") / w).alias("bucket"))
    return a.join(b, ["node", "bucket"]).where(f"tb > ta and tb - ta < {w}").select("first", "second")


@query("select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_regionkey < b.n_regionkey and a.n_nationkey < b.n_nationkey", "op_theta_join")
def _(spark, d):
    n = T(spark, d, "nation")
    a, b = n.select(F.col("n_nationkey").alias("a"), F.col("n_regionkey").alias("ra")), n.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("rb"))
    return a.join(b, (F.col("ra") < F.col("rb")) & (F.col("a") < F.col("b"))).select("a", "b")


@query(f"with net as ({Q.NETS['direct']}) select distinct dst as node from net where dst not in (select src from net)", "op_anti_join")
def _(spark, d):
    df = nets.events_direct(spark, d).df
    return df.select(F.col("dst").alias("node")).distinct().join(df.select(F.col("src").alias("node")), "node", "left_anti")


@query("select doc_id, lang from documents where doc_id in (select doc_id from labels where toxic = 1)", "op_semi_join")
def _(spark, d):
    return T(spark, d, "documents").join(T(spark, d, "labels").where("toxic = 1"), "doc_id", "left_semi").select("doc_id", "lang")


@query(f"with net as ({Q.NETS['direct']}), o as (select src as node, count(*) as sent from net group by 1), i as (select dst as node, count(*) as received from net group by 1) select coalesce(o.node, i.node) as node, coalesce(sent, 0) as sent, coalesce(received, 0) as received from o full join i on o.node = i.node", "op_outer_join")
def _(spark, d):
    df = nets.events_direct(spark, d).df
    o, i = df.groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("sent")), df.groupBy(F.col("dst").alias("node")).agg(F.count(F.lit(1)).alias("received"))
    return o.join(i, "node", "full_outer").select("node", F.coalesce("sent", F.lit(0)).alias("sent"), F.coalesce("received", F.lit(0)).alias("received"))


@query("select a.event_id, coalesce(b.event_id, -1) as last_signup from (select * from events where event_type = 'purchase') a asof left join (select * from events where event_type = 'signup') b on a.user_id = b.user_id and a.ts >= b.ts", "op_asof_join")
def _(spark, d):
    """Latest sign-up of the user before each purchase: one sort per user, no pairs."""
    e = T(spark, d, "events").where(F.col("event_type").isin("purchase", "signup"))
    order = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc()).rowsBetween(Window.unboundedPreceding, 0)
    seen = F.last(F.when(F.col("event_type") == "signup", F.col("event_id")), ignorenulls=True).over(order)
    return e.withColumn("last_signup", seen).where("event_type = 'purchase'").select("event_id", F.coalesce("last_signup", F.lit(-1)).alias("last_signup"))


@query("select event_type, count(*) as n, count(distinct user_id) as users, count(*) filter (where value > 50) as large, round(avg(value), 6) as mean, round(stddev_samp(value), 6) as deviation, arg_min(event_id, ts) as first_event, arg_max(event_id, ts) as last_event from events group by event_type", "op_aggregates")
def _(spark, d):
    return T(spark, d, "events").groupBy("event_type").agg(
        F.count(F.lit(1)).alias("n"), F.count_distinct("user_id").alias("users"), F.count_if(F.col("value") > 50).alias("large"), F.round(F.avg("value"), 6).alias("mean"),
        F.round(F.stddev("value"), 6).alias("deviation"), F.min_by("event_id", "ts").alias("first_event"), F.max_by("event_id", "ts").alias("last_event"),
    )


_DAYS = "select event_type, cast(ts as date)::varchar as day from events"
for _kind, _sql in (("rollup", "rollup (event_type, day)"), ("cube", "cube (event_type, day)"), ("grouping_sets", "grouping sets ((event_type), (day))")):

    def _grouped(spark, d, kind=_kind):
        e = T(spark, d, "events").select("event_type", F.to_date("ts").cast("string").alias("day"))
        if kind == "grouping_sets":
            return e.groupingSets([["event_type"], ["day"]], "event_type", "day").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))
        return getattr(e, kind)("event_type", "day").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("level"))

    query(f"select event_type, day, count(*) as n, grouping_id(event_type, day)::bigint as level from ({_DAYS}) group by {_sql}", f"op_{_kind}")(_grouped)


@query("select cast(ts as date)::varchar as day, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view from events group by 1", "op_pivot")
def _(spark, d):
    e = T(spark, d, "events").select(F.to_date("ts").cast("string").alias("day"), "event_type")
    return e.groupBy("day").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)


@query("select c_custkey, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, ntile(4) over w as quarter from customer window w as (partition by c_nationkey order by c_acctbal desc, c_custkey)", "op_ranking")
def _(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.col("c_acctbal").desc(), "c_custkey")
    return T(spark, d, "customer").select("c_custkey", *[f().over(w).cast("long").alias(n) for f, n in ((F.row_number, "rn"), (F.rank, "rk"), (F.dense_rank, "dr"))], F.ntile(4).over(w).cast("long").alias("quarter"))


@query("select event_id, coalesce(epoch_us(ts) - lag(epoch_us(ts)) over w, -1) as gap, lead(event_type) over w as next_type, first_value(event_id) over w as first_event from events window w as (partition by user_id order by ts, event_id)", "op_analytic")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    t = nets.micros("ts")
    return T(spark, d, "events").select("event_id", F.coalesce(t - F.lag(t).over(w), F.lit(-1)).alias("gap"), F.lead("event_type").over(w).alias("next_type"), F.first("event_id").over(w).alias("first_event"))


@query("select event_id, count(*) over (partition by user_id order by epoch_us(ts) range between 3599999999 preceding and current row) as recent from events", "op_range_frame")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-3_599_999_999, 0)
    return T(spark, d, "events").withColumn("t", nets.micros("ts")).select("event_id", F.count(F.lit(1)).over(w).alias("recent"))


@query("select event_id, value from events order by value desc, event_id limit 25", "op_top_k")
def _(spark, d):
    return T(spark, d, "events").orderBy(F.col("value").desc(), "event_id").limit(25).select("event_id", "value")


@query(f"(select src as node from ({Q.NETS['direct']}) intersect select dst from ({Q.NETS['direct']})) union all (select src from ({Q.NETS['direct']}) except select dst from ({Q.NETS['direct']}))", "op_set_operations")
def _(spark, d):
    df = nets.events_direct(spark, d).df
    a, b = df.select(F.col("src").alias("node")), df.select(F.col("dst").alias("node"))
    return a.intersect(b).union(a.subtract(b))


@query("select page_id, split_part(split_part(url, '://', 2), '/', 1) as host, len(regexp_extract_all(html, 'href=')) as links from pages", "op_strings")
def _(spark, d):
    return T(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.regexp_count("html", F.lit("href=")).cast("long").alias("links"))


@query("select o_orderkey, date_diff('day', date '1970-01-01', cast(o_orderdate as date)) as day, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') as month from orders", "op_dates")
def _(spark, d):
    return T(spark, d, "orders").select("o_orderkey", F.datediff("o_orderdate", F.lit("1970-01-01").cast("date")).cast("long").alias("day"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month"))


@query("select l_partkey % 1024 as x, bit_count(l_partkey % 1024) as ones, (l_partkey % 1024) >> 3 as high, round(ln(1 + l_partkey % 1024), 6) as log from lineitem group by all", "op_math")
def _(spark, d):
    x = F.col("l_partkey") % 1024
    return T(spark, d, "lineitem").select(x.alias("x")).distinct().select("x", F.bit_count("x").cast("long").alias("ones"), F.shiftright("x", 3).alias("high"), F.round(F.log1p("x"), 6).alias("log"))


@query("select c_nationkey, list_aggregate(list_sort(list(c_custkey)), 'string_agg', ',') as customers, (sum(c_custkey) * 2)::bigint as doubled from customer group by c_nationkey", "op_arrays")
def _(spark, d):
    ids = F.sort_array(F.collect_list("c_custkey"))
    g = T(spark, d, "customer").groupBy("c_nationkey").agg(ids.alias("ids"))
    doubled = F.aggregate(F.transform("ids", lambda x: x * 2), F.lit(0).cast("long"), lambda a, x: a + x)
    return g.select("c_nationkey", F.array_join(F.col("ids").cast("array<string>"), ",").alias("customers"), doubled.alias("doubled"))


@query("select r_regionkey, r_name, n_name from region join nation on n_regionkey = r_regionkey", "op_map_explode")
def _(spark, d):
    n = T(spark, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_nationkey", "n_name"))).alias("m"))
    r = T(spark, d, "region")
    return r.join(n, r["r_regionkey"] == n["n_regionkey"]).select("r_regionkey", "r_name", F.explode("m").alias("k", "n_name")).drop("k")


@query(Q.reach(Q.NETS["direct"], Q.window(0.1)) + """ select src, '{' || string_agg('"' || dst || '":' || end_t, ',' order by dst) || '}' as reached from pairs group by src""", "op_json_out")
def _(spark, d):
    from chanreach.operators import exact

    net = nets.events_direct(spark, d)
    maps = exact.as_maps(exact.reach_summary(net, network.window_from_percent(net, 0.1)))
    return maps.select("src", F.to_json("reached").alias("reached"))


@query("select event_id from events order by md5(cast(event_id as varchar)) limit 200", "op_sample_md5")
def _(spark, d):
    return T(spark, d, "events").orderBy(F.md5(F.col("event_id").cast("string").cast("binary"))).limit(200).select("event_id")


@query(Q.reach(Q.NETS["dialog"], "3") + " select src, dst, end_t from pairs", "op_recursive_sql")
def _(spark, d):
    """Spark's own recursive SQL over conversations: channels of at most three turns, so rows stay in proportion to the table."""
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")
    nets.dialog(spark, d).df.createOrReplaceTempView("toy_contacts")
    return spark.sql(
        "with recursive walk(o, n, s, e) as (select src, dst, t, t from toy_contacts union all select w.o, c.dst, w.s, c.t from walk w join toy_contacts c on c.src = w.n and c.t > w.e and c.t - w.s < 3) "
        "select o as src, n as dst, min(e) as end_t from walk group by o, n"
    )


@query("select o_custkey, o_totalprice from orders o where o_totalprice > (select 1.5 * avg(o_totalprice) from orders i where i.o_custkey = o.o_custkey)", "op_subquery")
def _(spark, d):
    T(spark, d, "orders").createOrReplaceTempView("orders_view")
    return spark.sql("select o_custkey, o_totalprice from orders_view o where o_totalprice > (select 1.5 * avg(o_totalprice) from orders_view i where i.o_custkey = o.o_custkey)")


@query("select epoch_us(time_bucket(interval 1 hour, ts)) as start, event_type, count(*) as n from events group by all", "op_tumbling")
def _(spark, d):
    e = T(spark, d, "events")
    g = e.groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(w.start as timestamp_ntz))").alias("start"), "event_type", "n")


@query("with s as (select epoch_us(time_bucket(interval 1 hour, ts)) as b from events) select b - k * 3600000000 as start, count(*) as n from s, (select unnest([0, 1]) as k) group by all", "op_sliding")
def _(spark, d):
    g = T(spark, d, "events").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return g.select(F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(w.start as timestamp_ntz))").alias("start"), "n")


@query("with g as (select user_id, ts, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts) < 7200000000 then 0 else 1 end as fresh from events), s as (select user_id, ts, sum(fresh) over (partition by user_id order by ts) as k from g) select user_id, epoch_us(min(ts)) as start, count(*) as n from s group by user_id, k", "op_sessions")
def _(spark, d):
    g = T(spark, d, "events").groupBy("user_id", F.session_window("ts", "2 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return g.select("user_id", F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(w.start as timestamp_ntz))").alias("start"), "n")


@query("select n_name, s_suppkey, s_acctbal from (select n_name, s_suppkey, s_acctbal, row_number() over (partition by n_name order by s_acctbal desc, s_suppkey) as k from supplier join nation on s_nationkey = n_nationkey) where k <= 3", "op_top_k_per_group")
def _(spark, d):
    s, n = T(spark, d, "supplier"), T(spark, d, "nation")
    w = Window.partitionBy("n_name").orderBy(F.col("s_acctbal").desc(), "s_suppkey")
    return s.join(F.broadcast(n), s["s_nationkey"] == n["n_nationkey"]).withColumn("k", F.row_number().over(w)).where("k <= 3").select("n_name", "s_suppkey", "s_acctbal")


@query(f"with net as ({Q.NETS['trade']}), d as (select src // 2 as key, count(*) as contacts from net where src % 2 = 0 group by 1) select r_name as region, c_mktsegment as segment, sum(contacts)::bigint as contacts from d join customer on c_custkey = key join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey group by rollup (r_name, c_mktsegment)", "op_trade_rollup")
def _(spark, d):
    net = nets.trade(spark, d).df.where("src % 2 = 0").groupBy(F.shiftright("src", 1).alias("c_custkey")).agg(F.count(F.lit(1)).alias("contacts"))
    c, n, r = T(spark, d, "customer"), T(spark, d, "nation"), T(spark, d, "region")
    j = net.join(c, "c_custkey").join(n, c["c_nationkey"] == n["n_nationkey"]).join(r, n["n_regionkey"] == r["r_regionkey"])
    return j.select(F.col("r_name").alias("region"), F.col("c_mktsegment").alias("segment"), "contacts").rollup("region", "segment").agg(F.sum("contacts").alias("contacts"))

