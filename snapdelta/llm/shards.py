"""Sharding on a consistent-hash ring with virtual nodes and bounded loads, with column expressions only.

Rows and the virtual nodes of the shards hash to points of a ring; a row's home is the shard of the next node
clockwise.  A shard takes ``(1 + slack)`` of an even share of the bytes at most: its own rows come first, large ones
before small ones, and those beyond its limit continue clockwise to nodes of shards with room left, of which every node
of a shard offers an equal part.  Rows that keep their home do not move when others overflow.

The sequential walk is computed in closed form.  Starting behind a point that no overflow crosses, the bytes that the
nodes have taken up to each one follow from running sums and a running minimum, and an overflowing row goes to
the node whose interval of taken bytes holds the row's own running sum.  The tables of the ring have a fixed number
of rows (cells, nodes, size classes); rows are only ever sorted within a cell of the ring, never within a whole shard.

Defined results: null text counts as empty, so its size is 8; null ids and repeated rows are placed like
any other (equal rows are interchangeable); an empty table gives an empty table; extra columns are ignored; a text of any length is
one row, so a shard may exceed its limit by the rows that cannot be cut.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.scratch import materialise

RING_BITS = 16
REPLICAS = 64
SLACK = 0.01


def cell_of(point: Column, bits: int) -> Column:
    return F.shiftrightunsigned(point, 64 - bits).cast("int")


def measured(docs: DataFrame, bits: int) -> DataFrame:
    """doc_id, size, checksum and place on the ring of each row, without its text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(
        "doc_id",
        (F.octet_length(text) + 8).cast("long").alias("size"),
        F.crc32(text.cast("binary")).cast("long").alias("text_crc32"),
        F.monotonically_increasing_id().alias("row"),
    )
    point = F.xxhash64(F.lit("row"), F.col("doc_id"), F.when(F.col("doc_id").isNull(), F.col("text_crc32")))
    return (
        rows.withColumn("point", point)
        .withColumn("cell", cell_of(F.col("point"), bits))
        .withColumn("rank", F.struct((-F.floor(F.log2("size") * 8)).alias("class"), F.col("point").bitwiseAND(63).alias("part")))
    )


def ring_nodes(spark: SparkSession, n_shards: int, replicas: int, bits: int) -> DataFrame:
    """Virtual nodes: shard, node and the last cell of the node's arc."""
    return spark.range(n_shards * replicas, numPartitions=1).select(
        (F.col("id") % n_shards).cast("int").alias("shard"),
        F.col("id").alias("node"),
        cell_of(F.xxhash64(F.lit("node"), F.col("id") % n_shards, F.floor(F.col("id") / n_shards)), bits).alias("cell"),
    )


def owners(nodes: DataFrame, bits: int) -> DataFrame:
    """Every cell of the ring and the shard of the next node clockwise: 2**bits rows."""
    one = F.lit(0)
    cells = nodes.sparkSession.range(1 << bits, numPartitions=1).select(
        F.col("id").cast("int").alias("cell"), F.lit(None).cast("int").alias("shard"), F.lit(-1).cast("long").alias("node")
    )
    clockwise = Window.partitionBy(one).orderBy("cell", "node")
    seen = clockwise.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    # Walked backwards, the last node seen is the next one clockwise.
    back = Window.partitionBy(one).orderBy(F.desc("cell"), F.desc("node")).rowsBetween(Window.unboundedPreceding, 0)
    first = F.first("shard", ignorenulls=True).over(seen)
    both = cells.unionByName(nodes.select("cell", "shard", "node"))
    return (
        both.withColumn("home", F.coalesce(F.last("shard", ignorenulls=True).over(back), first))
        .filter("node < 0")
        .select("cell", "home")
    )


def spans_of(overflow: DataFrame, nodes: DataFrame) -> DataFrame:
    """For each cell with overflow: its place on the walk and the nodes that take its bytes, as intervals.

    ``overflow`` holds (cell, mass), ``nodes`` holds (cell, node, shard, room); the room suffices for all.
    """
    every = Window.partitionBy(F.lit(0))
    start = Window.unboundedPreceding
    ring = overflow.select(
        "cell", "mass", F.lit(0).alias("kind"), F.lit(None).cast("int").alias("shard"), F.lit(-1).cast("long").alias("node"), F.lit(0).cast("long").alias("room")
    ).unionByName(nodes.select("cell", F.lit(0).cast("long").alias("mass"), F.lit(1).alias("kind"), "shard", "node", "room"))
    here = F.struct("cell", "kind", "node")
    ring = ring.withColumn("net", F.sum(F.col("mass") - F.col("room")).over(every.orderBy("cell", "kind", "node").rowsBetween(start, 0)))
    ring = ring.withColumn("start", F.min_by(here, F.struct("net", "cell", "kind", "node")).over(every))
    lap = every.orderBy((here <= F.col("start")).cast("int"), "cell", "kind", "node")
    upto = lap.rowsBetween(start, 0)
    ring = (
        ring.withColumn("place", F.row_number().over(lap))
        .withColumn("arrived", F.sum("mass").over(upto))
        .withColumn("balance", F.sum(F.col("mass") - F.col("room")).over(upto))
    )
    # What waits behind a point is the balance there above its lowest value so far.
    lowest = F.least(F.lit(0), F.min(F.when(F.col("kind") == 1, F.col("balance"))).over(every.orderBy("place").rowsBetween(start, 0)))
    ring = ring.withColumn("taken", F.col("arrived") - (F.col("balance") - lowest))
    ring = materialise(ring.select("place", "cell", "kind", "shard", "mass", "arrived", "taken"), "shards-walk")

    order = every.orderBy("place")
    takers = (
        ring.filter("kind = 1")
        .select("place", "shard", F.coalesce(F.lag("taken").over(order), F.lit(0)).alias("from"), F.col("taken").alias("to"))
        .filter(F.col("to") > F.col("from"))
        .select("shard", "from", "to", F.row_number().over(order).alias("index"))
    )
    takers = materialise(takers, "shards-takers")
    cells = ring.filter("kind = 0").select("cell", "place", (F.col("arrived") - F.col("mass")).alias("low"), F.col("arrived").alias("high"))
    mark = lambda df, at, side, cell, index: df.select(
        cell.cast("int").alias("cell"), at.alias("at"), F.lit(side).alias("side"), index.cast("int").alias("index")
    )
    none = F.lit(None)
    marks = (
        mark(cells, F.col("low"), 1, F.col("cell"), none)
        .unionByName(mark(cells, F.col("high") - 1, 2, F.col("cell"), none))
        .unionByName(mark(takers, F.col("to") - 1, 3, none, F.col("index")))
    )
    back = every.orderBy(F.desc("at"), F.desc("side"), F.desc("index")).rowsBetween(start, 0)
    reach = (
        marks.withColumn("taker", F.last("index", ignorenulls=True).over(back))
        .filter("side < 3")
        .groupBy("cell")
        .agg(F.min("taker").alias("first"), F.max("taker").alias("last"))
        .withColumn("index", F.explode(F.sequence("first", "last")))
    )
    return reach.join(takers, "index").join(cells, "cell").select("cell", "low", "shard", "from", "to")


def place(docs: DataFrame, n_shards: int = 24, replicas: int = REPLICAS, slack: float = SLACK, bits: int = RING_BITS) -> DataFrame:
    """doc_id, size, text_crc32, home, shard and slot of every row."""
    rows = materialise(measured(docs, bits), "shards-rows")
    nodes = ring_nodes(docs.sparkSession, n_shards, replicas, bits)
    owner = F.broadcast(materialise(owners(nodes, bits), "shards-owners"))  # 2**bits rows
    homes = rows.join(owner, "cell")

    # Per home: rows in order of size class until the limit; the first class part beyond it and all later ones overflow.
    parts = homes.groupBy("home", "rank").agg(F.sum("size").alias("mass"))
    total = F.sum("mass").over(Window.partitionBy(F.lit(0)))
    upto = F.sum("mass").over(Window.partitionBy("home").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0))
    parts = materialise(parts.withColumns({"upto": upto, "limit": F.ceil(total * (1 + slack) / n_shards)}), "shards-parts")
    fits = F.col("upto") <= F.col("limit")
    cut = parts.groupBy("home").agg(
        F.min(F.when(~fits, F.col("rank"))).alias("cut"), F.coalesce(F.max(F.when(fits, F.col("upto"))), F.lit(0)).alias("kept")
    )
    cut = materialise(cut, "shards-cut")
    limit = F.coalesce(F.max("limit"), F.lit(0)).alias("limit")
    room = (
        nodes.join(F.broadcast(cut.withColumnRenamed("home", "shard")), "shard", "left")  # one row per shard
        .crossJoin(F.broadcast(parts.agg(limit)))  # one row
        .withColumn("room", F.ceil((F.col("limit") - F.coalesce(F.col("kept"), F.lit(0))) / replicas))
    )
    stays = homes.join(F.broadcast(cut), "home").withColumn("stays", F.col("cut").isNull() | (F.col("rank") < F.col("cut")))
    movers = stays.filter("not stays")
    spans = materialise(
        spans_of(movers.groupBy("cell").agg(F.sum("size").alias("mass")), room.select("cell", "node", "shard", "room")), "shards-spans"
    )
    inside = Window.partitionBy("cell").orderBy("point", "doc_id", "text_crc32", "size", "row")
    before = F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    at = F.col("low") + F.col("before")
    moved = (
        movers.withColumn("before", before).join(spans, "cell").filter((at >= F.col("from")) & (at < F.col("to")))
    )
    columns = ["doc_id", "size", "text_crc32", "home", "shard", "cell", "point", "row"]
    placed = stays.filter("stays").withColumn("shard", F.col("home")).select(columns).unionByName(moved.select(columns))
    placed = materialise(placed, "shards-placed")

    counts = placed.groupBy("shard", "cell").agg(F.count("*").alias("n"))
    below = Window.partitionBy("shard").orderBy("cell").rowsBetween(Window.unboundedPreceding, 0)
    base = counts.select("shard", "cell", (F.sum("n").over(below) - F.col("n")).alias("base"))
    order = Window.partitionBy("shard", "cell").orderBy("point", "doc_id", "text_crc32", "size", "row")
    slot = (F.col("base") + F.row_number().over(order) - 1).cast("long")
    return placed.join(base, ["shard", "cell"]).select("doc_id", "size", "text_crc32", "home", "shard", slot.alias("slot"))
