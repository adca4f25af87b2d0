"""Networks over the given tables, toys, and files of contacts (section 1.5 of the survey; O1-O5, O7, O17, O21)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from chanreach.operators.network import InteractionNetwork, build
from chanreach.session import ship

MICROS_PER_DAY = 86_400_000_000
CONTACT_SCHEMA = "src long, dst long, t long"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts: str) -> Column:
    """Microseconds since the epoch; the tables' timestamps have no zone and are taken as UTC."""
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({ts} as timestamp_ntz))")


def topic() -> Column:
    return F.get_json_object("props", "$.k").cast("long")


def events_direct(spark: SparkSession, sf_dir: str, event_type: str | None = None) -> InteractionNetwork:
    """user -> topic at the event's time."""
    e = table(spark, sf_dir, "events")
    e = e.where(F.col("event_type") == event_type) if event_type else e
    return build(e, F.col("user_id"), topic(), micros("ts"), F.col("event_id"), name=f"events_{event_type or 'direct'}")


def _followed(e: DataFrame, order: Window) -> tuple[DataFrame, Column]:
    return e.withColumn("previous", F.lag("user_id").over(order)), F.col("previous")


def events_thread(spark: SparkSession, sf_dir: str) -> InteractionNetwork:
    """Within a topic, the previous actor -> this actor."""
    e = table(spark, sf_dir, "events").withColumn("k", topic())
    e, previous = _followed(e, Window.partitionBy("k").orderBy("ts", "event_id"))
    return build(e, previous, F.col("user_id"), micros("ts"), F.col("event_id"), name="events_thread")


def events_succession(spark: SparkSession, sf_dir: str) -> InteractionNetwork:
    """Over the whole log, the previous actor -> this actor. Days are chained by the last actor of the day before, so no
    task sees the whole log."""
    e = table(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    last = e.groupBy("day").agg(F.max_by("user_id", F.struct("ts", "event_id")).alias("last_user"))
    # one row a day
    chain = last.withColumn("carried", F.lag("last_user").over(Window.orderBy("day"))).select("day", "carried")
    e, previous = _followed(e, Window.partitionBy("day").orderBy("ts", "event_id"))
    e = e.join(F.broadcast(chain), "day", "left")
    return build(e, F.coalesce(previous, "carried"), F.col("user_id"), micros("ts"), F.col("event_id"), name="events_succession")


def trade(spark: SparkSession, sf_dir: str, first_day: int | None = None, last_day: int | None = None) -> InteractionNetwork:
    """Customer 2c -> supplier 2s+1 at the order's day, supplier -> customer at the shipping day; repeats dropped."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate")
    joined = o.join(li, o["o_orderkey"] == li["l_orderkey"])
    day = lambda c: F.datediff(F.col(c), F.lit("1970-01-01").cast("date"))
    buyer, seller = F.col("o_custkey") * 2, F.col("l_suppkey") * 2 + 1
    both = joined.select(
        F.explode(F.array(F.struct(buyer.alias("a"), seller.alias("b"), day("o_orderdate").alias("d")), F.struct(seller.alias("a"), buyer.alias("b"), day("l_shipdate").alias("d")))).alias("x")
    ).select("x.*")
    if first_day is not None:
        both = both.where(F.col("d").between(first_day, last_day))
    return build(both, F.col("a"), F.col("b"), F.col("d"), name="trade")


def dialog(spark: SparkSession, sf_dir: str) -> InteractionNetwork:
    """Speaker of a turn -> speaker of the next, per conversation; a speaker is (conversation, role) as a number."""
    c = table(spark, sf_dir, "conversations")
    code = F.col("conv_id") * 8 + F.when(F.col("role") == "user", 0).when(F.col("role") == "assistant", 1).when(F.col("role") == "system", 2).otherwise(3)
    c = c.select(code.alias("speaker"), "conv_id", "turn").withColumn("before", F.lag("speaker").over(Window.partitionBy("conv_id").orderBy("turn")))
    return build(c, F.col("before"), F.col("speaker"), F.col("turn"), F.col("conv_id") * 10_000 + F.col("turn"), name="dialog")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Static: page -> each distinct link target (src, target)."""
    p = table(spark, sf_dir, "pages")
    return p.select(F.col("page_id").alias("src"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))).alias("target"))


def encode_nodes(df: DataFrame, *cols: str) -> DataFrame:
    """String ends as numbers: 63 bits of a hash, stable over runs and tables; no dictionary has to be joined."""
    return df.withColumns({c: F.xxhash64(c).bitwiseAND(F.lit(0x7FFFFFFFFFFFFFFF)) for c in cols})


#: Contacts (src, dst, t) of the two small examples and of the tie example; nodes a..f are 0..5.
TOY_ONE = [(0, 3, 1), (4, 5, 2), (3, 4, 3), (4, 1, 4), (0, 1, 5), (1, 4, 6), (4, 2, 7), (1, 2, 8)]
TOY_TWO = [(0, 1, 1), (0, 3, 2), (2, 4, 3), (3, 2, 4), (4, 5, 5), (3, 5, 6), (2, 5, 8)]
TOY_TIES = [(0, 1, 1), (1, 2, 1), (2, 3, 2)]


def toy(spark: SparkSession, contacts: list[tuple[int, int, int]], tie: str = "strict") -> InteractionNetwork:
    rows = [(i + 1, *c) for i, c in enumerate(contacts)]
    return InteractionNetwork(spark.createDataFrame(rows, "iid long, src long, dst long, t long"), tie, "toy")


def read_contacts(spark: SparkSession, path: str, fmt: str = "csv", sep: str = ",", tie: str = "strict") -> InteractionNetwork:
    """Contacts from CSV/TSV, JSON lines, blank-separated text or Parquet files with src, dst, t (O2)."""
    if fmt == "text":
        part = F.split(F.trim("value"), r"\s+")
        df = spark.read.text(path).select(*[part[i].cast("long").alias(c) for i, c in enumerate(("src", "dst", "t"))])
    elif fmt == "csv":
        df = spark.read.csv(path, schema=CONTACT_SCHEMA, sep=sep)
    elif fmt == "json":
        df = spark.read.schema(CONTACT_SCHEMA).json(path)
    else:
        df = spark.read.format(fmt).load(path)
    return build(df, F.col("src"), F.col("dst"), F.col("t"), tie=tie, name="file")


def write_slabs(net: InteractionNetwork, path: str, slab: int) -> None:
    """Contacts as Parquet in folders of ``slab`` time units, so that a time range prunes folders."""
    df = net.df.withColumn("slab", F.floor(F.col("t") / slab))
    df.repartition("slab").write.mode("overwrite").partitionBy("slab").parquet(path)


def read_slabs(spark: SparkSession, path: str, slab: int, first: int, last: int) -> InteractionNetwork:
    """Contacts of first <= t <= last: whole folders are skipped, row groups by their statistics."""
    df = spark.read.parquet(path).where(F.col("slab").between(first // slab, last // slab) & F.col("t").between(first, last))
    return InteractionNetwork(df.select("iid", "src", "dst", "t"), name="slabs")
