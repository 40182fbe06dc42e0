"""Column functions: digests, tree arithmetic, entry sizes.  All but the ``murmur128`` digest stay in the JVM."""

from __future__ import annotations

import warnings

from pyspark.sql import Column
from pyspark.sql import functions as F

HEADER_BYTES, NODE_BYTES, SNAP_BYTES, DIGEST_BYTES = 32, 4, 4, 16


def digest(content: Column, algo: str = "md5") -> Column:
    """Digest of a chunk in hex: ``md5``, ``sha256``, ``xx128`` (two seeded 64-bit halves) or ``murmur128`` (in Arrow batches)."""
    if algo == "md5":
        return F.md5(content)
    if algo == "sha256":
        return F.sha2(content, 256)
    if algo == "xx128":
        halves = (F.xxhash64(content), F.xxhash64(F.lit("second half"), content))
        return F.concat(*(F.lpad(F.lower(F.hex(h)), 16, "0") for h in halves))
    if algo == "murmur128":
        from snapdelta.functions.murmur import murmur128_column

        return murmur128_column(content.cast("binary"))
    raise ValueError(f"no digest called {algo!r}")


def inner_digest(left: Column, right: Column, algo: str = "md5") -> Column:
    """Digest of a tree node over both child digests, kept apart from leaf digests by a prefix."""
    return digest(F.concat(F.lit("N"), left, right), algo)


def check_chunk_size(size: int, digest_bytes: int = DIGEST_BYTES) -> None:
    """A chunk must be longer than two digests, or inner nodes cost as much as leaves: a warning where it is as long."""
    if size <= 0:
        raise ValueError("a chunk needs at least one byte")
    if size < 2 * digest_bytes:
        raise ValueError(f"chunks of {size} bytes are shorter than two digests of {digest_bytes}")
    if size == 2 * digest_bytes:
        warnings.warn(f"chunks of {size} bytes are no longer than two digests: inner nodes cost as much as leaves", stacklevel=2)


def tree_height(n: Column) -> Column:
    """Levels above the leaves of a tree over n leaves."""
    return F.when(n <= 1, 0).otherwise(F.length(F.bin(n - 1))).cast("long")


def heap_leaf(pos: Column, n: Column) -> Column:
    """Array number of leaf ``pos`` of n: root 0, children 2i+1 and 2i+2, lowest level filled from the left."""
    full = F.pow(F.lit(2), tree_height(n)).cast("long")
    low = 2 * n - full  # leaves on the lowest level
    return F.when(pos < low, full - 1 + pos).otherwise(n - 1 + pos - low).cast("long")


def heap_node(level: Column, idx: Column, height: Column) -> Column:
    """Array number of the node (level, idx) of a tree of that height whose lowest level is full."""
    return (F.pow(F.lit(2), height - level).cast("long") - 1 + idx).cast("long")


def heap_parent(node: Column) -> Column:
    return F.when(node > 0, F.floor((node - 1) / 2)).cast("long")


def heap_sibling(node: Column) -> Column:
    return F.when(node > 0, F.when(node % 2 == 1, node + 1).otherwise(node - 1)).cast("long")


def entry_bytes(kind: Column) -> Column:
    """Stored bytes of a metadata entry: a node, and for moved data the source's node and snapshot."""
    return F.when(kind == "FIRST", NODE_BYTES).otherwise(2 * NODE_BYTES + SNAP_BYTES).cast("long")
