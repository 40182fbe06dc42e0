"""Mixing sources to target weights by a low-discrepancy schedule of equal-token blocks.

Each source's documents are shuffled by a hash and laid end to end; the stream starts over at its end and is cut into blocks of
``BLOCK_WORDS`` words.  Slot i of the schedule takes the point frac(i * golden ratio) through the cumulative targets to a source, slots are
ranked within their source, and the k-th slot takes the k-th block of the source's stream.  Every prefix of the schedule is close to the
weights.  At last every source is settled against its target: the words by which its blocks differ from its share are added at the end
of its stream or taken back there, so a source takes its target within a word at any size, also one smaller than a block.

Sources by code point, null last, weigh 3, 1, 2, repeating, and share ``budget`` times all tokens; no source
goes beyond ``max_epochs`` times its own size, what is beyond is shared again by weight.

Defined results: null text has size 0 and takes 0, so do sources without tokens; repeated rows are separate documents
(ties in the shuffle order fall to size and id, equal rows are interchangeable); an empty table gives an empty table; extra columns are
ignored (``draw`` carries them, whatever their names); a very long text spans many blocks and is counted whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.llm.names import carried, named, restored
from snapdelta.llm.rules import SPACES
from snapdelta.scratch import materialise

WEIGHTS = (3, 1, 2)
BUDGET = 1.5
MAX_EPOCHS = 2
CELL_ROWS = 20_000
BLOCK_WORDS = 1024
#: steps of the unit interval, the step nearest to the golden ratio (odd, so that all are visited), cells that points and arcs meet in
POINTS = 1 << 31
GOLDEN = 1327217885
CELLS = 1 << 12


def n_words(text: Column) -> Column:
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(SPACES))
    return F.when(bare == "", F.lit(0)).otherwise(F.size(F.split(bare, r"[ \t-\r]+"))).cast("long")


def source_targets(sizes: DataFrame, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """source, source_size, target: one row per source, by filling from the source that is full first."""
    every = Window.partitionBy(F.lit(0))
    by_code = every.orderBy(F.col("source").isNull(), "source")
    weights = F.array(*map(F.lit, WEIGHTS))
    s = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    s = s.withColumn("index", F.row_number().over(by_code).cast("long")).withColumn(
        "weight", F.element_at(weights, ((F.col("index") - 1) % len(WEIGHTS) + 1).cast("int"))
    )
    s = s.withColumn("cap", max_epochs * F.col("source_size")).withColumn("total", budget * F.sum("source_size").over(every))
    by_full = every.orderBy(F.col("cap") / F.col("weight"), "index").rowsBetween(Window.unboundedPreceding, 0)
    s = s.withColumn("full", F.sum("cap").over(by_full) - F.col("cap"))
    s = s.withColumn("open", F.sum("weight").over(every) - F.sum("weight").over(by_full) + F.col("weight"))
    # Level per unit of weight if all sources that fill up before this one are full and the others are not.
    s = s.withColumn("level", (F.col("total") - F.col("full")) / F.col("open"))
    level = F.min(F.when(F.col("level") * F.col("weight") <= F.col("cap"), F.struct(F.col("cap") / F.col("weight"), F.col("index"), F.col("level")))).over(every)
    target = F.least(F.col("cap").cast("double"), F.coalesce(level["level"] * F.col("weight"), F.col("cap").cast("double")))
    return s.select("source", "index", "source_size", target.alias("target"))


def shares(targets: DataFrame, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """``targets`` with share: the whole words a source takes, rounded along the running sum so that the total is kept."""
    by_index = Window.partitionBy(F.lit(0)).orderBy("index")
    run = F.floor(F.sum("target").over(by_index.rowsBetween(Window.unboundedPreceding, 0)) + 0.5)
    s = targets.withColumn("run", run.cast("long"))
    share = F.col("run") - F.lag("run", 1, 0).over(by_index)
    return s.withColumn("share", F.least(share, max_epochs * F.col("source_size"))).drop("run")


def slots_of(targets: DataFrame, block: int = BLOCK_WORDS) -> DataFrame:
    """slot, index, rank: the schedule, one row for each block of ``block`` words that the targets add up to.

    Slot i lies at the fractional part of i times the golden ratio, in steps of 2**-31; the cumulative targets cut the unit interval into
    arcs, and a slot belongs to the source in whose arc it lies.  Slots are ranked within their source in two steps, so the schedule may be
    as long as the data ask for.
    """
    spark = targets.sparkSession
    every = Window.partitionBy(F.lit(0))  # one row per source
    run = F.sum("share").over(every.orderBy("index").rowsBetween(Window.unboundedPreceding, 0))
    total = F.sum("share").over(every)
    edge = lambda mass: F.floor(mass / F.col("total") * POINTS).cast("long")
    arcs = targets.filter("share > 0").withColumns({"run": run, "total": total})
    arcs = arcs.select("index", edge(F.col("run") - F.col("share")).alias("from"), F.when(F.col("run") == F.col("total"), F.lit(POINTS)).otherwise(edge(F.col("run"))).alias("to"))
    arcs = materialise(arcs, "mix-arcs")
    n = targets.agg(F.coalesce(F.sum("share"), F.lit(0))).first()[0]
    # Points meet arcs by cells of the interval: the points of a cell are alike in number, and a cell holds few arcs.
    cell = POINTS // CELLS
    cells = arcs.filter("from < to").withColumn("cell", F.explode(F.sequence(F.floor(F.col("from") / cell), F.floor((F.col("to") - 1) / cell))))
    slots = spark.range(-(-n // block)).select(F.col("id").alias("slot"), F.pmod(F.pmod("id", F.lit(POINTS)) * GOLDEN, F.lit(POINTS)).alias("at"))
    slots = slots.withColumn("cell", F.floor(F.col("at") / cell))
    found = slots.join(cells, "cell").filter((F.col("at") >= F.col("from")) & (F.col("at") < F.col("to"))).select("slot", "index")
    found = materialise(found.withColumn("part", F.shiftright("slot", 14)), "mix-slots")
    counts = found.groupBy("index", "part").agg(F.count("*").alias("n"))
    upto = Window.partitionBy("index").orderBy("part").rowsBetween(Window.unboundedPreceding, 0)  # one row for 2**14 slots
    base = counts.select("index", "part", (F.sum("n").over(upto) - F.col("n")).alias("base"))
    own = F.row_number().over(Window.partitionBy("index", "part").orderBy("slot"))
    return found.withColumn("own", own).join(base, ["index", "part"]).select("slot", "index", (F.col("base") + F.col("own") - 1).alias("rank"))


def taken_blocks(slots: DataFrame, targets: DataFrame, block: int = BLOCK_WORDS) -> DataFrame:
    """index, block, uses, first_slot: how often the schedule takes each block of each source's shuffled stream.

    The slot of rank k takes block k of the stream, starting over at its end; slots beyond the source's share are void.
    """
    per_lap = F.ceil(F.col("source_size") / block)
    ranked = slots.join(targets.select("index", "source_size", "share"), "index")
    lap, own = F.floor(F.col("rank") / per_lap), F.col("rank") % per_lap
    begins = lap * F.col("source_size") + own * block
    ranked = ranked.withColumns({"block": own, "begins": begins}).filter(F.col("begins") < F.col("share"))
    return ranked.groupBy("index", "block").agg(F.count("*").alias("uses"), F.min("slot").alias("first_slot"))


def mix(docs: DataFrame, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS, block: int = BLOCK_WORDS) -> DataFrame:
    """doc_id, print (hash of the text), source, size, source_size, target, taken and first_slot of every row.

    ``first_slot`` is the place in the schedule at which the mix first takes words of the row; null where it does not, or only in settling.
    """
    rows = docs.select("doc_id", "source", n_words(F.col("text")).alias("size"), F.xxhash64("text").alias("print"))
    rows = materialise(rows.withColumn("row", F.monotonically_increasing_id()), "mix-rows")
    targets = materialise(shares(source_targets(rows, budget, max_epochs), max_epochs), "mix-targets")
    parts = max(1, rows.count() // CELL_ROWS)

    keyed = rows.join(targets, rows["source"].eqNullSafe(targets["source"])).select(
        "doc_id", "print", rows["source"], "size", "row", "index", "source_size", "target", "share", F.xxhash64(F.lit("mix"), "doc_id", "print").alias("order")
    )
    # Shuffled order in two steps, so that a hot source is sorted in parts: parts of a source, then rows of a part.
    keyed = keyed.withColumn("part", F.pmod(F.shiftright("order", 20), F.lit(parts)))
    sums = keyed.groupBy("index", "part").agg(F.sum("size").alias("mass"))
    upto = Window.partitionBy("index").orderBy("part").rowsBetween(Window.unboundedPreceding, 0)
    sums = sums.select("index", "part", (F.sum("mass").over(upto) - F.col("mass")).alias("base"))
    inside = Window.partitionBy("index", "part").orderBy("order", "size", "doc_id", "row").rowsBetween(Window.unboundedPreceding, 0)
    laid = keyed.withColumn("end", F.sum("size").over(inside)).join(sums, ["index", "part"])
    laid = laid.withColumn("end", F.col("base") + F.col("end")).withColumn("begin", F.col("end") - F.col("size"))
    laid = materialise(laid.drop("part", "base", "order"), "mix-laid")

    # Blocks of equal words join the rows that lie in them; a block of the schedule may hold the end of one row and the start of another.
    slots = slots_of(targets, block)
    used = materialise(taken_blocks(slots, targets, block), "mix-blocks")
    lot = F.lit(block).cast("long")
    pieces = laid.filter("size > 0").select(
        "row", "index", "begin", "end", F.explode(F.sequence(F.floor(F.col("begin") / lot), F.floor((F.col("end") - 1) / lot))).alias("block")
    )
    length = F.least("end", (F.col("block") + 1) * lot) - F.greatest("begin", F.col("block") * lot)
    scheduled = pieces.join(used, ["index", "block"]).groupBy("row").agg(F.sum(length * F.col("uses")).alias("scheduled"), F.min("first_slot").alias("first_slot"))

    # Settling: what the blocks of a source hold differs from its share by the last block and by what the schedule's points miss.
    size = F.least("source_size", (F.col("block") + 1) * lot) - F.col("block") * lot
    given = used.join(targets.select("index", "source_size"), "index").groupBy("index").agg(F.sum(size * F.col("uses")).alias("given"))
    out = laid.join(F.broadcast(given), "index", "left").join(scheduled, "row", "left")  # one row per source

    def held(words: Column) -> Column:
        """Words of a row among the first ``words`` of its source's stream, repeated."""
        whole = F.greatest("source_size", F.lit(1))
        return F.col("size") * F.floor(words / whole) + F.greatest(F.lit(0), F.least("end", words % whole) - F.col("begin"))

    zero = F.lit(0).cast("long")
    settled = held(F.col("share")) - held(F.coalesce("given", zero))
    taken = F.coalesce("scheduled", zero) + settled
    return out.select("doc_id", "print", "source", "size", "source_size", "target", taken.cast("long").alias("taken"), "first_slot")


def draw(docs: DataFrame, budget: float = BUDGET, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """The rows of ``docs``, each as often as the mix takes its words, rounded to whole documents."""
    mixed = mix(docs, budget, max_epochs)
    copies = F.floor(F.col("taken") / F.col("size") + 0.5).cast("int")
    drawn = mixed.filter("size > 0").select(F.col("doc_id").alias("drawn_id"), F.col("print").alias("drawn_print"), copies.alias("copies"))
    # Rows that share id and text are interchangeable: their copies are dealt out in equal parts, the remainder by one row each.
    drawn = drawn.groupBy("drawn_id", "drawn_print").agg(F.sum("copies").alias("copies"), F.count("*").alias("rows")).filter("copies > 0")
    drawn = materialise(drawn, "mix-drawn")
    rows = carried(docs, named("doc_id").alias("id"), F.xxhash64(named("text")).alias("print"))
    joined = rows.join(drawn, F.col("id").eqNullSafe(F.col("drawn_id")) & (F.col("print") == F.col("drawn_print")))
    if drawn.filter("rows > 1").isEmpty():
        times = F.col("copies")
    else:
        nth = F.row_number().over(Window.partitionBy("drawn_id", "drawn_print").orderBy(F.lit(0)))
        times = F.floor(F.col("copies") / F.col("rows")) + F.when(nth <= F.col("copies") % F.col("rows"), 1).otherwise(0)
    joined = joined.withColumn("times", times.cast("int")).filter("times > 0")
    return restored(joined.withColumn("nth", F.explode(F.sequence(F.lit(1), F.col("times")))), docs)
