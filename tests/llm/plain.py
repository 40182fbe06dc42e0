"""Plain versions of the operators' contracts, one row at a time, for tests only."""

import hashlib
import re
import zlib

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def chat_digest(rows):
    """rows: (turn, role, text) of one conversation."""
    rows = sorted(((t is None, t or 0, r or "", x or "") for t, r, x in rows))
    said = "".join(f"{r}\n{x}\n" for _, _, r, x in rows)
    learnt = "".join(x for _, _, r, x in rows if r == "assistant")
    digest = lambda s: hashlib.sha256(s.encode()).hexdigest()
    return len(rows), digest(said), len(learnt), digest(learnt)


def rule_counts(text):
    text = text or ""
    words = WORD.findall(text)
    seen, hit = {}, set()
    for i in range(len(words) - 2):
        seen.setdefault(tuple(words[i : i + 3]), []).append(i)
    for places in seen.values():
        if len(places) > 1:
            hit |= {p + k for p in places for k in range(3)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    failed = len(words) < 50 or 100 * len(hit) > 50 * len(words)
    symbols = len(re.findall(r"[#*$%&|<>]", text))
    return len(words), sum(map(len, words)), symbols, len(lines) - len(set(lines)), len(hit), failed


def crc(text):
    return zlib.crc32((text or "").encode())


ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def lower(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


def contamination(text, items, size=13):
    """items: (id, text) pairs; n_words, n_hit, n_items, digest, contaminated."""
    words = ALNUM.findall(lower(text))
    hit, named = set(), set()
    for item, body in items:
        own = ALNUM.findall(lower(body))
        n = min(size, len(own))
        windows = {tuple(own[i : i + n]) for i in range(len(own) - n + 1)} if n else set()
        for i in range(len(words) - n + 1) if windows else ():
            if tuple(words[i : i + n]) in windows:
                hit |= set(range(i, i + n))
                named.add(str(item))
    digest = hashlib.sha256(",".join(sorted(named)).encode()).hexdigest()
    return len(words), len(hit), len(named), digest, len(hit) > 0 and 20 * len(hit) >= len(words)


KINDS = ("assign", "access", "hex")
SECRETS = {
    "assign": re.compile(r"""((?ai:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""),
    "access": re.compile(r"AKIA[A-Z0-9]+"),
    "hex": re.compile(r"[0-9a-f]+"),
}


def secret_spans(text):
    spans = []
    for kind, pattern in SECRETS.items():
        for m in pattern.finditer(text or ""):
            if {"assign": lambda m: len(m[2]) >= 12, "access": lambda m: len(m[0]) >= 18, "hex": lambda m: len(m[0]) >= 16}[kind](m):
                spans.append((m.start(), KINDS.index(kind), f"{kind}:{m.start()}:{m.end()}"))
    spans.sort()
    count = lambda k: sum(s[1] == k for s in spans)
    return count(0), count(1), count(2), hashlib.sha256(",".join(s[2] for s in spans).encode()).hexdigest()


def targets(sizes, budget=1.5):
    """sizes: source -> words; the iterative rule of shares, stops and resharing."""
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: (3, 1, 2)[i % 3] for i, s in enumerate(names)}
    share, full = dict.fromkeys(names, 0.0), set()
    left = budget * sum(sizes.values())
    while left > 1e-9 and len(full) < len(names):
        total = sum(weight[s] for s in names if s not in full)
        for s in names:
            if s not in full:
                share[s] += left * weight[s] / total
        left = 0.0
        for s in names:
            if s not in full and share[s] >= 2 * sizes[s]:
                left += share[s] - 2 * sizes[s]
                share[s] = 2.0 * sizes[s]
                full.add(s)
    return share


def shingle_set(text, size):
    words = WORD.findall(lower(text))
    if len(words) < size:
        return {tuple(words)} if words else set()
    return {tuple(words[i : i + size]) for i in range(len(words) - size + 1)}


def near_groups(docs, size=4, percent=80):
    """docs: (id, text); id -> (set size, least id reachable)."""
    sets = {k: shingle_set(t, size) for k, t in docs}
    parent = {k: k for k in sets}

    def root(k):
        while parent[k] != k:
            parent[k] = parent[parent[k]]
            k = parent[k]
        return k

    holders = {}
    for k, s in sets.items():
        for x in s:
            holders.setdefault(x, []).append(k)
    tried = set()
    for own in holders.values():
        for i, a in enumerate(own):
            for b in own[i + 1 :]:
                if (a, b) not in tried:
                    tried.add((a, b))
                    n = len(sets[a] & sets[b])
                    if 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
                        x, y = sorted((root(a), root(b)))
                        parent[y] = x
    return {k: (len(s), root(k)) for k, s in sets.items()}


def mix_taken(rows, shares, block, golden, points):
    """rows: (key, source, size) in shuffled order; shares: source -> words, in the order of arcs; key -> words taken, slot by slot."""
    streams = {s: [k for k, own, n in rows if own == s for _ in range(n)] for s in shares}
    total, run, arcs = sum(shares.values()), 0, []
    for s, n in shares.items():
        arcs.append((run * points // total, points if run + n == total else (run + n) * points // total, s))
        run += n
    taken, ranks, given = {k: 0 for k, _, _ in rows}, dict.fromkeys(shares, 0), dict.fromkeys(shares, 0)
    for slot in range(-(-total // block)):
        at = slot % points * golden % points
        own = next(s for a, z, s in arcs if a <= at < z)
        stream, laps = streams[own], -(-len(streams[own]) // block)
        lap, k = divmod(ranks[own], laps)
        ranks[own] += 1
        if lap * len(stream) + k * block < shares[own]:
            for key in stream[k * block : (k + 1) * block]:
                taken[key] += 1
                given[own] += 1
    for s, stream in streams.items():  # settle
        for word in range(min(given[s], shares[s]), max(given[s], shares[s])):
            taken[stream[word % len(stream)]] += 1 if given[s] < shares[s] else -1
    return taken


def ring_walk(overflow, nodes):
    """overflow: cell -> bytes; nodes: (cell, node, shard, room); cell -> [(shard, bytes)] of one lap that leaves nothing waiting."""
    ring = sorted([(c, 0, -1, m, None) for c, m in overflow.items()] + [(c, 1, n, room, shard) for c, n, shard, room in nodes])
    for turn in range(len(ring)):
        queue, out = [], {c: [] for c in overflow}
        for cell, kind, _, amount, shard in ring[turn:] + ring[:turn]:
            if kind == 0:
                queue.append([cell, amount])
                continue
            while queue and amount:
                got = min(amount, queue[0][1])
                out[queue[0][0]].append((shard, got))
                amount -= got
                queue[0][1] -= got
                if not queue[0][1]:
                    queue.pop(0)
        if not queue:
            return out
    raise AssertionError("no room")
