"""Secret scans: keyword automaton, anchored patterns near its hits, checksums inside the matches.

One Aho-Corasick pass over the lower-cased bytes of a text finds the keywords; a kind's pattern is tried only
at a keyword, anchored there, and matches of a kind never overlap.  Since each match begins with its keyword, this
gives what a full scan with the pattern gives.  Runs of hexadecimal digits carry no keyword and are found by an
array operation over a whole slab.  Kinds with a checksum inside are kept only if it holds.

Spans count code points, end exclusive.  Defined results: null and empty texts hold no secrets; repeated rows
are scanned alike; an empty table gives an empty table; extra columns are ignored, whatever their names; texts of any length are scanned whole.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Callable, Iterator
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from snapdelta.llm.textscan import slabs
from snapdelta.ship import arrow_map

BASE_KINDS = ("assign", "access", "hex")
EXTRA_KINDS = ("hubtoken", "card", "iban")
KINDS = BASE_KINDS + EXTRA_KINDS

ASSIGN = re.compile(rb"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE)
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
HUB = re.compile(rb"gh[pousr]_([A-Za-z0-9]{30})([A-Za-z0-9]{6})(?![A-Za-z0-9])")
CARD = re.compile(rb"(?<![0-9])(?:card|pan|visa)[\x20:=#]{1,4}([0-9](?:[\x20-]?[0-9]){12,18})(?![0-9])", re.IGNORECASE)
IBAN = re.compile(rb"iban[\x20:=]{1,3}([A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30})(?![A-Za-z0-9])", re.IGNORECASE)

BASE62 = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"


def _hub_ok(m: re.Match) -> bool:
    """The last six characters are the CRC-32 of the first thirty in base 62."""
    value = 0
    for c in m[2].decode():
        value = value * 62 + BASE62.index(c)
    return value == zlib.crc32(m[1])


def luhn(digits: list[int]) -> bool:
    doubled = (2 * d - 9 * (2 * d > 9) for d in digits[-2::-2])
    return (sum(digits[-1::-2]) + sum(doubled)) % 10 == 0


def _card_ok(m: re.Match) -> bool:
    return luhn([c - 48 for c in m[1] if 48 <= c <= 57])


def _iban_ok(m: re.Match) -> bool:
    text = m[1].replace(b" ", b"").decode().upper()
    return int("".join(str(int(c, 36)) for c in text[4:] + text[:4])) % 97 == 1


# keyword (lower case) -> kind, pattern, test of the match
RULES: dict[str, tuple[str, re.Pattern, Callable[[re.Match], bool]]] = {
    **{k: ("assign", ASSIGN, lambda m: len(m[2]) >= 12) for k in ("password", "passwd", "secret", "token", "api_key", "apikey")},
    "akia": ("access", ACCESS, lambda m: len(m[0]) >= 18),
    **{k: ("hubtoken", HUB, _hub_ok) for k in ("ghp_", "gho_", "ghu_", "ghs_", "ghr_")},
    **{k: ("card", CARD, _card_ok) for k in ("card", "pan", "visa")},
    "iban": ("iban", IBAN, _iban_ok),
}


@lru_cache(maxsize=1)
def automaton() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for word in RULES:
        found.add_word(word, word)
    found.make_automaton()
    return found


HEX = np.zeros(256, bool)
HEX[48:58] = HEX[97:103] = True


def hex_runs(data: np.ndarray, offsets: np.ndarray, least: int = 16) -> list[list[tuple[int, int]]]:
    """Runs of at least ``least`` hexadecimal digits in each row, as byte intervals within the row."""
    inside = np.zeros(len(data) + 1, bool)
    inside[:-1] = HEX[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    begin = inside.copy()
    begin[1:] &= ~inside[:-1] | edge[1:]
    finish = np.zeros(len(data) + 1, bool)
    finish[1:] = inside[:-1] & (~inside[1:] | edge[1:])
    a, z = np.flatnonzero(begin), np.flatnonzero(finish)
    long = z - a >= least
    a, z = a[long], z[long]
    row = np.searchsorted(offsets, a, side="right") - 1
    out: list[list[tuple[int, int]]] = [[] for _ in range(len(offsets) - 1)]
    for r, x, y in zip(row.tolist(), (a - offsets[row]).tolist(), (z - offsets[row]).tolist(), strict=True):
        out[r].append((x, y))
    return out


def keyword_spans(raw: bytes) -> list[tuple[int, str, int]]:
    """(start, kind, end) in bytes of every match of the keyword kinds."""
    found = []
    done: dict[str, int] = {}
    hits = [(at - len(word) + 1, word) for at, word in automaton().iter(raw.lower().decode("latin-1"))]
    for start, word in sorted(hits):
        kind, pattern, test = RULES[word]
        if start >= done.get(kind, 0) and (m := pattern.match(raw, start)):
            if kind in BASE_KINDS:
                done[kind] = m.end()
            if test(m):
                done[kind] = m.end()
                found.append((start, kind, m.end()))
    return found


def scan(raw: bytes, runs: list[tuple[int, int]]) -> list[tuple[int, str, int]]:
    """All spans of one text in code points, by start and then kind."""
    spans = keyword_spans(raw) + [(a, "hex", z) for a, z in runs]
    if not spans:
        return []
    if not raw.isascii():
        data = np.frombuffer(raw, np.uint8)
        cuts = sorted({x for a, _, z in spans for x in (a, z)})
        points, last, n = {}, 0, 0
        for c in cuts:
            n += int(np.count_nonzero((data[last:c] & 0xC0) != 0x80))
            points[c], last = n, c
        spans = [(points[a], k, points[z]) for a, k, z in spans]
    return sorted(spans, key=lambda s: (s[0], KINDS.index(s[1]), s[2]))


def joined(spans: list[tuple[int, str, int]]) -> str:
    return ",".join(f"{k}:{a}:{z}" for a, k, z in spans)


def scan_secrets(docs: DataFrame) -> DataFrame:
    """doc_id, counts of the base kinds, digest of the base spans and all spans of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for _, _, data, offsets in slabs(batch.column("text")):
                whole, cut = data.tobytes(), offsets.tolist()
                for a, z, runs in zip(cut, cut[1:], hex_runs(data, offsets), strict=False):
                    rows.append(scan(whole[a:z], runs))
            count = lambda kind: pa.array([sum(s[1] == kind for s in r) for r in rows], pa.int64())  # noqa: B023, E731
            base = [joined([s for s in r if s[1] in BASE_KINDS]) for r in rows]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"),
                    *map(count, BASE_KINDS),
                    pa.array([hashlib.sha256(b.encode()).hexdigest() for b in base], pa.string()),
                    pa.array([joined(r) for r in rows], pa.string()),
                ],
                names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
            )

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), "text").transform(
        arrow_map,
        run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"
    )
