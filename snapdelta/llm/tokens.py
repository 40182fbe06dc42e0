"""Token counts by rank-synchronous merging over ragged arrays.

A batch of texts is normalised and split into pre-tokens as the tokenizer file declares.  All distinct
pre-tokens that are not known yet become one ragged array of symbols; in each round every sequence finds the
lowest rank among its adjacent pairs and merges all of that pair at once, until no sequence has a pair
left; the symbols that survive are counted.  Each token of the vocabulary comes from one merge alone, so a merge
never makes a pair of lower rank than its own and the rounds give what one merge at a time gives.

Defined results: null and empty texts have no tokens; special strings inside a text count as one token each, as
the library treats them by default; repeated rows count alike; an empty table gives an empty table; extra columns are ignored,
whatever their names; texts of any length are counted whole.
"""

from __future__ import annotations

import json
import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute
import regex
from pyspark.sql import DataFrame

from snapdelta.llm.textscan import slabs
from snapdelta.ship import arrow_map

#: pre-tokens remembered by a worker at a time
KNOWN = 1_000_000
# White space of Unicode, as the file's patterns mean it.
SPACE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = (b for b in range(256) if b not in set(plain))
    table = {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}
    return [table[b] for b in range(256)]


class Merger:
    """Vocabulary, merges and pre-tokenisation of one tokenizer file."""

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        ids = model["vocab"]
        suffix = model["end_of_word_suffix"]
        symbols = byte_symbols()
        self.inner = np.array([ids[c] for c in symbols], np.int64)
        self.last = np.array([ids[c + suffix] for c in symbols], np.int64)
        self.base = max(ids.values()) + 1
        left = np.array([ids[a] for a, _ in model["merges"]], np.int64)
        right = np.array([ids[b] for _, b in model["merges"]], np.int64)
        made = np.array([ids[a + b] for a, b in model["merges"]], np.int64)
        key = left * self.base + right
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks, self.made = np.append(key[order], np.iinfo(np.int64).max), np.append(order, 0), np.append(made[order], 0)
        pattern = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"].replace("\\s", SPACE)
        self.split = regex.compile(pattern)
        special = [t["content"] for t in spec["added_tokens"]]
        self.special = regex.compile("|".join(map(regex.escape, special)))
        self.spaced = regex.compile(f"[{SPACE}]+")
        self.separators = regex.compile("[\x1c-\x1f]")
        self.marks = {c[:2] for c in special}
        self.known: dict[str, int] = {}

    def pretokens(self, text: str) -> list[str]:
        """Normalised pre-tokens of text without special strings."""
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")
        return self.split.findall(text.lower())

    def survivors(self, pretokens: list[str]) -> np.ndarray:
        """Symbols left of each pre-token when no merge applies any more."""
        raw = [p.encode() for p in pretokens]
        size = np.fromiter(map(len, raw), np.int64, len(raw))
        count = size.copy()
        data = np.frombuffer(b"".join(raw), np.uint8)
        sym = self.inner[data]
        ends = np.cumsum(size)
        sym[ends - 1] = self.last[data[ends - 1]]
        seq = np.repeat(np.arange(len(raw)), size)
        while len(sym) > 1:
            same = seq[1:] == seq[:-1]
            pair = np.flatnonzero(same)
            if not len(pair):
                break
            key = sym[pair] * self.base + sym[pair + 1]
            at = np.searchsorted(self.keys, key)
            hit = self.keys[at] == key
            pair, at = pair[hit], at[hit]
            if not len(pair):
                break
            rank, own = self.ranks[at], seq[pair]
            head = np.flatnonzero(np.append(True, own[1:] != own[:-1]))
            best = np.repeat(np.minimum.reduceat(rank, head), np.diff(np.append(head, len(own))))
            low = rank == best
            pair, at = pair[low], at[low]
            # In a run of overlapping equal pairs every second one merges, from the left.
            fresh = np.append(True, np.diff(pair) != 1)
            begin = np.maximum.accumulate(np.where(fresh, np.arange(len(pair)), 0))
            take = (np.arange(len(pair)) - begin) % 2 == 0
            pair, at = pair[take], at[take]
            sym[pair] = self.made[at]
            keep = np.ones(len(sym), bool)
            keep[pair + 1] = False
            np.subtract.at(count, seq[pair], 1)
            # Sequences without a merge in this round have none left and are done.
            live = np.zeros(len(raw), bool)
            live[seq[pair]] = True
            keep &= live[seq]
            sym, seq = sym[keep], seq[keep]
        return count

    def learn(self, fresh: list[str]) -> None:
        """Remember the tokens of words between white space; no pre-token reaches across it."""
        own = [self.pretokens(w) for w in fresh]
        new = list(set().union(*own))
        if new:
            n = dict(zip(new, self.survivors(new).tolist(), strict=True))
            self.known.update((w, sum(map(n.__getitem__, p))) for w, p in zip(fresh, own, strict=True))
        else:
            self.known.update(dict.fromkeys(fresh, 0))

    def counts(self, texts: list[str]) -> list[int]:
        """Tokens of each text."""
        parts: list[list[str]] = []
        extra: list[int] = []
        for text in texts:
            n = 0
            if any(m in text for m in self.marks) and (n := len(self.special.findall(text))):
                text = " ".join(self.special.split(text))
            # str.split also parts at four control characters that the file does not hold for space.
            parts.append(self.spaced.split(text) if self.separators.search(text) else text.split())
            extra.append(n)
        fresh = set().union(*parts).difference(self.known) if parts else set()
        if len(self.known) + len(fresh) > KNOWN:
            self.known = {}
            fresh = set().union(*parts)
        if fresh:
            self.learn(list(fresh))
        get = self.known.__getitem__
        return [n + sum(map(get, p)) for n, p in zip(extra, parts, strict=True)]


@lru_cache(maxsize=2)
def merger(path: str) -> Merger:
    return Merger(path)


def count_tokens(docs: DataFrame, path: str, limit: int = 2048) -> DataFrame:
    """doc_id, n_bytes, n_tokens and over_limit of every row."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = merger(path)
        for batch in batches:
            n_bytes, n_tokens = [], []
            for _, _, data, offsets in slabs(batch.column("text")):
                raw = data.tobytes()
                cut = offsets.tolist()
                n_bytes += np.diff(offsets).tolist()
                n_tokens += own.counts([raw[a:z].decode() for a, z in zip(cut, cut[1:], strict=False)])
            tokens = pa.array(n_tokens, pa.int64())
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").cast(pa.int64()), pa.array(n_bytes, pa.int64()), tokens, pa.compute.greater(tokens, limit)],
                names=["doc_id", "n_bytes", "n_tokens", "over_limit"],
            )

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), "text").transform(
        arrow_map,
        count, "doc_id long, n_bytes long, n_tokens long, over_limit boolean"
    )
