"""Where shards and replicas lie in a fleet of nodes (a simulation: Spark places its own tasks)."""

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

NODES, RF = 40, 2


def place(shards: DataFrame, n_nodes: int = NODES) -> DataFrame:
    """shard, rows, node: by falling load, back and forth over the nodes."""
    r = F.row_number().over(Window.orderBy(F.desc("rows"), "shard")) - 1
    lap, at = F.floor(r / n_nodes), r % n_nodes
    return shards.withColumn("node", F.when(lap % 2 == 0, at).otherwise(n_nodes - 1 - at).cast("int"))


def place_lpt(shards: list[tuple[str, int]], n_nodes: int = NODES) -> dict[str, int]:
    """Largest first onto the least loaded node; metadata-sized, on the driver."""
    import heapq

    heap, out = [(0, n) for n in range(n_nodes)], {}
    heapq.heapify(heap)
    for shard, rows in sorted(shards, key=lambda s: (-s[1], s[0])):
        load, node = heapq.heappop(heap)
        out[shard] = node
        heapq.heappush(heap, (load + rows, node))
    return out


def replicas(placed: DataFrame, rf: int = RF, n_nodes: int = NODES) -> DataFrame:
    """shard, rows, replica, node: copies on distinct nodes, half a round apart."""
    step = max(1, n_nodes // rf)
    return placed.select("shard", "rows", F.explode(F.sequence(F.lit(0), F.lit(rf - 1))).alias("replica"), F.col("node").alias("first")).select("shard", "rows", "replica", ((F.col("first") + F.col("replica") * step) % n_nodes).cast("int").alias("node"))


def imbalance(assigned: DataFrame) -> DataFrame:
    """most, mean and their ratio over nodes that hold anything."""
    load = assigned.groupBy("node").agg(F.sum("rows").alias("load"))
    return load.agg(F.max("load").alias("most"), F.round(F.avg("load"), 4).alias("mean"), F.round(F.max("load") / F.avg("load"), 6).alias("ratio"))


def failover(assigned: DataFrame, failed: int, n_nodes: int = NODES) -> DataFrame:
    """Copies of a failed node, each to the live node with least load that lacks the shard (spread by rank)."""
    spark = assigned.sparkSession
    load = assigned.groupBy("node").agg(F.sum("rows").alias("load"))
    live = spark.range(n_nodes).select(F.col("id").cast("int").alias("node")).where(F.col("node") != failed).join(load, "node", "left")
    live = live.select("node", (F.row_number().over(Window.orderBy(F.coalesce("load", F.lit(0)), "node")) - 1).alias("turn"))
    lost = assigned.where(F.col("node") == failed).select("shard", "rows", "replica", (F.row_number().over(Window.orderBy(F.desc("rows"), "shard")) - 1).alias("n"))
    options = lost.crossJoin(F.broadcast(live)).join(assigned.select("shard", F.col("node").alias("node")), ["shard", "node"], "left_anti")
    first = Window.partitionBy("shard", "replica").orderBy((F.col("turn") - F.col("n") + 1000 * (n_nodes - 1)) % (n_nodes - 1))
    return options.withColumn("r", F.row_number().over(first)).where("r = 1").select("shard", "replica", "rows", F.col("node").alias("new_node"))


def nodes_to_rebalance(beats: DataFrame, now: str, grace_hours: int) -> DataFrame:
    """Nodes silent for longer than the grace; a short absence moves nothing."""
    last = beats.groupBy("node").agg(F.max("ts").alias("last_seen"))
    return last.where(F.timestamp_diff("HOUR", F.col("last_seen"), F.lit(now).cast("timestamp_ntz")) >= grace_hours)


def catch_up(manifest: DataFrame, loaded: DataFrame) -> DataFrame:
    """What a returning node must load: newest versions that it lacks."""
    newest = manifest.groupBy("shard").agg(F.max("version").alias("version"))
    return newest.join(loaded, ["shard", "version"], "left_anti")


def metadata_lag(writes: DataFrame) -> DataFrame:
    """replica, version, behind: writes (replica, version) applied so far, against the single writer's newest."""
    at = writes.groupBy("replica").agg(F.max("version").alias("version"))
    return at.crossJoin(at.agg(F.max("version").alias("newest"))).select("replica", "version", (F.col("newest") - F.col("version")).alias("behind"))


def replace_replica(writes: DataFrame, dead: int) -> DataFrame:
    """replica, version, copied_from: a new replica takes a dead one's number and starts from the newest live one (ties: smallest number)."""
    live = writes.where(F.col("replica") != dead).groupBy("replica").agg(F.max("version").alias("version"))
    newest = live.agg(F.max("version").alias("version"), F.max_by("replica", F.struct("version", -F.col("replica"))).alias("copied_from"))
    return newest.where("version is not null").select(F.lit(dead).alias("replica"), "version", "copied_from")


def least_loaded(assigned: DataFrame) -> DataFrame:
    """shard, node: of each shard's copies the one on the node that holds the fewest rows (ties: smallest node)."""
    load = assigned.groupBy("node").agg(F.sum("rows").alias("load"))  # a row for each node
    return assigned.join(F.broadcast(load), "node").groupBy("shard").agg(F.min_by("node", F.struct("load", "node")).alias("node"))


def pick_up(held: dict, newest: dict) -> list[tuple[str, int]]:
    """(bucket, version) that a node must load to pass from the manifest it holds to the newest; metadata only."""
    return sorted((b, s.version) for b, s in newest.items() if b not in held or held[b].version != s.version)
