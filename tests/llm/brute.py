"""Plain single-machine versions of the operators' contracts."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def quality(text):
    w = WORD.findall(text)
    seen3 = Counter(tuple(w[k : k + 3]) for k in range(len(w) - 2))
    covered = {k + d for k in range(len(w) - 2) if seen3[tuple(w[k : k + 3])] > 1 for d in range(3)}
    lines, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in lines
            lines.add(line)
    failed = len(w) < 50 or 100 * len(covered) > 50 * len(w)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(covered), failed


def repeats(rows, length, keep_first=False):
    """``rows``: (doc_id, text) in order. Per row: bytes, removed, spans, digest."""
    data = [(t or "").encode() for _, t in rows]
    seen = defaultdict(list)
    for r, d in enumerate(data):
        for k in range(len(d) - length + 1):
            seen[d[k : k + length]].append((r, k))
    gone = [bytearray(len(d)) for d in data]
    for places in seen.values():
        for r, k in places[1:] if keep_first else places if len(places) > 1 else []:
            gone[r][k : k + length] = b"\1" * length
    out = []
    for (i, _), d, g in zip(rows, data, gone):
        left = bytes(b for b, x in zip(d, g) if not x)
        out.append((i, len(d), sum(g), len(re.findall(rb"\x01+", bytes(g))), hashlib.sha256(left).hexdigest()))
    return out


ASSIGN = re.compile(r"""((?:[pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY]))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def secrets(text):
    found = [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    found += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    found += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", text) if len(m[0]) >= 24]
    line = ",".join(f"{('assign', 'access', 'hex')[k]}:{a}:{b}" for a, k, b in sorted(found))
    return *(sum(k == x for _, k, _ in found) for x in range(3)), hashlib.sha256(line.encode()).hexdigest()


def shingle_set(text, size):
    w = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    if not w:
        return frozenset()
    return frozenset(tuple(w[k : k + size]) for k in range(max(1, len(w) - size + 1)))


def near(rows, size, percent):
    """``rows``: (doc_id, text). Per row: doc_id, shingles, component, kept."""
    sets = [shingle_set(t, size) for _, t in rows]
    holders = defaultdict(list)
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for r, s in enumerate(sets):
        common = Counter()
        for g in s:
            common.update(holders[g])
            holders[g].append(r)
        for o, c in common.items():
            if 100 * c >= percent * (len(s) + len(sets[o]) - c):
                parent[root(r)] = root(o)
    least = {}
    for r, (i, _) in enumerate(rows):
        least[root(r)] = min(i, least.get(root(r), i))
    return [(i, len(s), least[root(r)], least[root(r)] == i) for r, ((i, _), s) in enumerate(zip(rows, sets))]


def crc(text):
    return zlib.crc32((text or "").encode())
