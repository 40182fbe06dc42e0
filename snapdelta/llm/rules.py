"""Quality rules whose limits come from mergeable quantile sketches, with column expressions only.

``text_features`` computes the base counts of a text.  ``sketch`` counts each ratio in logarithmic
buckets per (lang, source): counts add up, so sketches of parts, days or sources merge by a sum, and
every quantile keeps the relative error of the bucket width.  ``limits`` turns merged sketches
into upper limits (upper quartile plus a multiple of the spread), falling back to the sketch of the
language and then of everything where a cell is small.  ``judge`` joins the limits to the rows.

Defined results: null text has no words and fails the base rule; null lang and null source are cells of
their own; repeated rows are judged alike; an empty table gives an empty table; extra columns are ignored;
texts of any length are read whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from snapdelta.scratch import materialise

SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
#: metric -> least spread that the limit allows for (share of words or characters)
METRICS = {"symbol_ratio": 0.02, "dup_line_ratio": 0.1, "repeat_ratio": 0.1, "mean_word_chars": 2.0}
GAMMA = 1.02
SPREADS = 4.0
MIN_CELL = 200


def words_of(text: Column) -> Column:
    """Words split at the six ASCII spaces; none for an empty text."""
    bare = F.btrim(text, F.lit(SPACES))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, r"[ \t-\r]+"))


def windows_of(words: Column) -> Column:
    """Hash of every three-word window, in order; null where there is none."""
    pairs = F.zip_with(words, F.slice(words, 2, F.size(words)), lambda a, b: F.xxhash64(a, b))
    triples = F.zip_with(pairs, F.slice(words, 3, F.size(words)), lambda h, c: F.xxhash64(h, c))
    return F.when(F.size(words) > 2, F.slice(triples, 1, F.size(words) - 2))


def words_covered(ordered: Column) -> Column:
    """How many words the windows cover that occur twice or more; ``ordered`` holds (hash, place), sorted."""
    neighbours = F.zip_with(
        ordered,
        F.slice(ordered, 2, F.size(ordered)),
        lambda x, y: F.when(x["h"] == y["h"], F.array(x["i"], y["i"])),
    )
    places = F.array_sort(F.array_distinct(F.flatten(F.filter(neighbours, lambda p: p.isNotNull()))))
    zero = F.struct(F.lit(-3).alias("last"), F.lit(0).alias("n"))

    def step(acc: Column, place: Column) -> Column:
        return F.struct(place.alias("last"), (acc["n"] + F.least(F.lit(3), place - acc["last"])).alias("n"))

    return F.aggregate(places, zero, step, lambda acc: acc["n"])


def text_features(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source and the base counts of each whole text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.btrim(x, F.lit(SPACES)) != "")
    df = docs.select("doc_id", "lang", "source", text.alias("text"))
    df = df.select(
        "doc_id",
        "lang",
        "source",
        words_of(F.col("text")).alias("words"),
        F.length(F.translate("text", SPACES, "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        lines.alias("lines"),
    )
    df = df.select(
        "doc_id",
        "lang",
        "source",
        F.size("words").cast("long").alias("n_words"),
        "word_chars",
        "n_symbols",
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.size("lines").cast("long").alias("n_lines"),
        windows_of(F.col("words")).alias("windows"),
    )
    some = F.size("windows") > F.size(F.array_distinct("windows"))
    ordered = F.array_sort(F.transform("windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    df = df.withColumn("ordered", F.when(some, ordered)).drop("windows")
    repeats = F.when(F.col("ordered").isNull(), F.lit(0)).otherwise(words_covered(F.col("ordered")))
    return df.withColumn("n_repeat_words", repeats.cast("long")).drop("ordered")


def with_ratios(features: DataFrame) -> DataFrame:
    n = F.greatest(F.col("n_words"), F.lit(1))
    return features.withColumns(
        {
            "symbol_ratio": F.col("n_symbols") / F.greatest(F.col("word_chars"), F.lit(1)),
            "dup_line_ratio": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
            "repeat_ratio": F.col("n_repeat_words") / n,
            "mean_word_chars": F.col("word_chars") / n,
            "base_failed": (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")),
        }
    )


def bucket(value: Column) -> Column:
    """Logarithmic bucket of a ratio, in thousandths; 0 holds all that is below one thousandth."""
    scaled = F.floor(value * 1000).cast("long")
    return F.when(scaled < 1, F.lit(0)).otherwise(1 + F.floor(F.log(scaled.cast("double")) / F.log(F.lit(GAMMA)) + 1e-9)).cast("long")


def bucket_value(b: Column) -> Column:
    """Upper edge of a bucket."""
    return F.when(b == 0, F.lit(0.0)).otherwise(F.pow(F.lit(GAMMA), b.cast("double")) / 1000)


def sketch(rows: DataFrame) -> DataFrame:
    """(lang, source, metric, bucket) -> n; sketches merge by adding n."""
    stacked = rows.select(
        "lang",
        "source",
        F.explode(
            F.array(*[F.struct(F.lit(m).alias("metric"), bucket(F.col(m)).alias("bucket")) for m in METRICS])
        ).alias("x"),
    ).select("lang", "source", "x.metric", "x.bucket")
    return stacked.groupBy("lang", "source", "metric", "bucket").agg(F.count("*").alias("n"))


def quantiles(sketches: DataFrame, keys: list[str]) -> DataFrame:
    """Merge sketches over ``keys`` and read count, median, lower and upper quartile for each metric."""
    merged = sketches.groupBy(*keys, "metric", "bucket").agg(F.sum("n").alias("n"))
    part = Window.partitionBy(*keys, "metric")
    run = merged.withColumn("upto", F.sum("n").over(part.orderBy("bucket"))).withColumn("total", F.sum("n").over(part))
    at = lambda q: F.min(F.when(F.col("upto") >= F.col("total") * q, F.col("bucket")))
    return run.groupBy(*keys, "metric").agg(
        F.first("total").alias("total"),
        bucket_value(at(0.25)).alias("q25"),
        bucket_value(at(0.75)).alias("q75"),
    )


def limits(sketches: DataFrame) -> DataFrame:
    """One row per (lang, source): an upper limit for every metric."""
    spread = F.create_map(*[F.lit(x) for kv in METRICS.items() for x in kv])
    fence = F.col("q75") + SPREADS * F.greatest(F.col("q75") - F.col("q25"), spread[F.col("metric")])
    cell = quantiles(sketches, ["lang", "source"]).withColumn("hi", fence).withColumn("cell_n", F.col("total"))
    lang = quantiles(sketches, ["lang"]).select(
        F.col("lang").alias("l"), F.col("metric").alias("m"), fence.alias("lang_hi"), F.col("total").alias("lang_n")
    )
    every = quantiles(sketches, []).select(F.col("metric").alias("em"), fence.alias("all_hi"))
    chosen = (
        F.when(F.col("cell_n") >= MIN_CELL, F.col("hi"))
        .when(F.col("lang_n") >= MIN_CELL, F.col("lang_hi"))
        .otherwise(F.col("all_hi"))
    )
    return (
        cell.join(lang, F.col("lang").eqNullSafe(F.col("l")) & (F.col("metric") == F.col("m")))
        .join(every, F.col("metric") == F.col("em"))
        .groupBy("lang", "source")
        .agg(*[F.max(F.when(F.col("metric") == m, chosen)).alias(f"max_{m}") for m in METRICS])
    )


def judge(docs: DataFrame) -> DataFrame:
    """Features, limits of the row's own cell and the verdict ``kept`` for every row of ``docs``."""
    rows = with_ratios(materialise(text_features(docs), "rules-features"))
    cells = materialise(limits(sketch(rows)), "rules-limits").withColumnsRenamed({"lang": "cell_lang", "source": "cell_source"})
    joined = rows.join(
        cells, F.col("lang").eqNullSafe(F.col("cell_lang")) & F.col("source").eqNullSafe(F.col("cell_source")), "left"
    )
    within = F.lit(True)
    for m in METRICS:
        within = within & (F.col(m) <= F.col(f"max_{m}"))
    return joined.withColumn("kept", ~F.col("base_failed") & within).drop("cell_lang", "cell_source")
