"""Vertex orders that keep neighbours near each other, for buffers laid out by vertex."""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.operators.order import BLOCK_BITS, numbered
from snapdelta.scratch import materialise
from snapdelta.ship import ship

WINDOW = 5


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("vertex")).distinct()


def greedy_order(n: int, pairs: list[tuple[int, int]], window: int = WINDOW) -> list[int]:
    """An order of 0..n-1: next comes the vertex with most neighbours, and most neighbours in common, among the last ``window`` ones.

    Ties go to the lower number; the first vertex is the one with most neighbours.  Vertices with more than sqrt(n) neighbours do not make their
    neighbours common, or they would tie everything to everything.
    """
    near: list[list[int]] = [[] for _ in range(n)]
    for a, b in pairs:
        near[a].append(b)
        near[b].append(a)
    score, placed, order = [0] * n, [False] * n, []
    heap: list[tuple[int, int]] = []
    wide = max(4, int(n**0.5))

    def touch(v: int, by: int) -> None:
        told: dict[int, int] = {}
        for u in near[v]:
            told[u] = told.get(u, 0) + by
            if len(near[u]) <= wide:
                for x in near[u]:
                    told[x] = told.get(x, 0) + by
        for u, gain in told.items():
            score[u] += gain
            if not placed[u] and score[u] > 0:
                heapq.heappush(heap, (-score[u], u))

    rest = iter(sorted(range(n), key=lambda v: (-len(near[v]), v)))
    for _ in range(n):
        v = None
        while heap:
            s, u = heapq.heappop(heap)
            if not placed[u] and -s == score[u]:  # others are out of date
                v = u
                break
        if v is None:
            v = next(u for u in rest if not placed[u])
        placed[v] = True
        order.append(v)
        if len(order) > window:
            touch(order[-window - 1], -1)
        touch(v, 1)
    return order


def greedy(edges: DataFrame, window: int = WINDOW, bits: int = BLOCK_BITS) -> DataFrame:
    """vertex, label: the greedy order within blocks of 2**bits vertices in the order of their numbers, block after block.

    A block and the edges within it are the work of one task, so memory does not grow with the graph.
    """
    ship(edges.sparkSession)
    ranked = materialise(numbered(materialise(vertices(edges), "vertices"), "vertex", "rank"), "ranks").withColumn("block", F.shiftright("rank", bits))
    end = lambda c: ranked.select(F.col("vertex").alias(c), F.col("rank").alias(f"{c}_rank"), F.col("block").alias(f"{c}_block"))
    inner = edges.join(end("src"), "src").join(end("dst"), "dst").filter("src_block = dst_block")
    rows = ranked.select("block", F.col("rank").alias("a"), F.lit(None).cast("long").alias("b"), "vertex").unionByName(
        inner.select(F.col("src_block").alias("block"), F.col("src_rank").alias("a"), F.col("dst_rank").alias("b"), F.lit(None).cast("long").alias("vertex"))
    )

    def run(df: pd.DataFrame) -> pd.DataFrame:
        own = df[df["b"].isna()].sort_values("a")
        base = int(own["a"].iloc[0])
        links = df[df["b"].notna()].sort_values(["a", "b"])
        pairs = [(int(a) - base, int(b) - base) for a, b in zip(links["a"], links["b"], strict=True)]
        order = greedy_order(len(own), pairs, window)
        names = own["vertex"].astype("int64").tolist()
        return pd.DataFrame({"vertex": [names[v] for v in order], "label": [base + i for i in range(len(order))]})

    return rows.groupBy("block").applyInPandas(run, "vertex long, label long")


def renamed(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """The same graph over labels, src below dst."""
    end = lambda c: labels.select(F.col("vertex").alias(c), F.col("label").alias(f"{c}_label"))
    both = edges.join(end("src"), "src").join(end("dst"), "dst")
    return both.select(F.least("src_label", "dst_label").alias("src"), F.greatest("src_label", "dst_label").alias("dst"))


def relabelled(edges: DataFrame, how: str = "rank") -> DataFrame:
    """The graph over labels 0..V-1: vertices by ``rank`` of their numbers, ``degree``, ``bfs`` or ``greedy`` locality.

    Edges and labels are written once: each is read several times.
    """
    edges = materialise(edges, "edges-by-name")
    if how == "rank":
        labels = numbered(materialise(vertices(edges), "vertices"), "vertex", "label")
    elif how == "greedy":
        labels = greedy(edges)
    elif how in ("degree", "bfs"):
        from snapdelta.operators import graphs

        labels = graphs.degree_rank(edges) if how == "degree" else numbered(_by_component(graphs.breadth_first(edges)), "at", "label")
    else:
        raise ValueError(f"no order called {how!r}")
    return renamed(edges, materialise(labels, "order"))


def _by_component(levels: DataFrame) -> DataFrame:
    """vertex and ``at``, a number that sorts by component, then by the label within it."""
    sizes = levels.groupBy("root").agg(F.count("*").alias("n"))
    from snapdelta.operators.order import running

    starts = running(sizes, "root", F.col("n"), "start").select("root", "start")
    return levels.join(starts, "root").select("vertex", (F.col("start") + F.col("label")).alias("at"))


def edge_gap(edges: DataFrame) -> DataFrame:
    """n_edges, mean_gap: how far apart neighbours lie."""
    return edges.agg(F.count("*").alias("n_edges"), F.round(F.avg(F.col("dst") - F.col("src")), 6).alias("mean_gap"))
