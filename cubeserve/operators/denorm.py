"""The flat schema: every join is made once, here."""

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..functions.expressions import cents, cut
from ..sources.tables import table

#: Kinds of event, and how an advertiser follows from a campaign.
IMPRESSION, CLICK, BEACON = "view", "click", "purchase"
KINDS = (IMPRESSION, CLICK, BEACON, "signup")
ADVERTISERS = 10
#: Tables whose size does not follow the facts are broadcast up to so many rows; larger ones are left to the planner.
BROADCAST_ROWS = 100_000


def typed_events(events: DataFrame, kinds=KINDS) -> DataFrame:
    """Events with parsed attributes; kinds that are not listed (errors) are cleaned out."""
    k = F.get_json_object("props", "$.k").cast("int")
    return events.where(F.col("event_type").isin(*kinds)).select("event_id", "ts", "user_id", "event_type", "value", k.alias("k"), k.alias("campaign_id"), (k % ADVERTISERS).alias("advertiser_id"), cut(F.col("ts"), "day").alias("day"))


def of_kind(typed: DataFrame, kind: str) -> DataFrame:
    return typed.where(F.col("event_type") == kind)


def _small(df: DataFrame) -> DataFrame:
    """Broadcast only behind a check of the size (one row too many is enough to know)."""
    return F.broadcast(df) if df.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else df


def sales_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each line: its dimensions from six tables, and measures that add up."""
    t = lambda name: table(spark, sf_dir, name)
    nation = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    place = lambda side: F.broadcast(nation.select(F.col("n_nationkey").alias(f"{side}_key"), F.col("n_name").alias(f"{side}_nation"), F.col("r_name").alias(f"{side}_region")))
    supplier = t("supplier").select("s_suppkey", "s_nationkey").join(place("s"), F.col("s_nationkey") == F.col("s_key"))
    customer = t("customer").select("c_custkey", "c_nationkey", "c_mktsegment").join(place("c"), F.col("c_nationkey") == F.col("c_key"))
    part = t("part").select("p_partkey", "p_brand", "p_type")
    orders = t("orders").select("o_orderkey", "o_custkey", "o_orderpriority").join(_small(customer), F.col("o_custkey") == F.col("c_custkey"))
    lines = t("lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(_small(part), F.col("l_partkey") == F.col("p_partkey")).join(_small(supplier), F.col("l_suppkey") == F.col("s_suppkey"))
    flag = lambda c, v: (F.col(c) == v).cast("long")
    return lines.select(
        F.col("l_shipdate").alias("ship_ts"), "l_suppkey", "s_nation", "s_region", "l_partkey", "p_brand", "p_type", "o_custkey", "c_nation", "c_region", "c_mktsegment", "o_orderpriority", "l_returnflag", "l_linestatus", "l_orderkey", "l_linenumber",
        F.col("l_quantity").cast("long").alias("qty"), cents(F.col("l_extendedprice")).alias("gross_cents"), F.lit(1).cast("long").alias("n_lines"), flag("l_returnflag", "R").alias("n_returned"), flag("l_linestatus", "F").alias("n_filled"),
    )


def ad_wide(clicks_kept: DataFrame, typed: DataFrame, actions: DataFrame) -> DataFrame:
    """One row for each contribution of an event to the counts of its day, advertiser and campaign."""
    zero = lambda **one: [one.get(c, F.lit(0).cast("long")).alias(c) for c in ("impressions", "clicks", "clicks_dedup", "actions", "value_cents")]
    one = F.lit(1).cast("long")
    base = typed.select("ts", "advertiser_id", "campaign_id", *zero(impressions=(F.col("event_type") == IMPRESSION).cast("long"), clicks=(F.col("event_type") == CLICK).cast("long"), value_cents=cents(F.col("value"))))
    kept = clicks_kept.select("ts", "advertiser_id", "campaign_id", *zero(clicks_dedup=one))
    done = actions.select(F.col("action_ts").alias("ts"), "advertiser_id", "campaign_id", *zero(actions=one))
    return base.unionByName(kept).unionByName(done).withColumn("day", cut(F.col("ts"), "day"))
