"""Plain reference versions, for small tables only."""

import collections
import hashlib
import itertools
import re

EDGE = [
    (1, None, "en"),
    (2, "", "en"),
    (3, "One two three four five. Six seven eight nine ten. Eleven twelve thirteen fourteen fifteen.", None),
    (4, "One two three four five. Six seven eight nine ten. Eleven twelve thirteen fourteen fifteen.", "en"),
    (4, "One two three four five. Six seven eight nine ten. Eleven twelve thirteen fourteen fifteen.", "en"),
    (5, "a", "en"),
    (6, "A", "fr"),
    (None, "nobody's text", "en"),
    (7, "w " * 60000 + "end.", "de"),
    (8, "中文 \u0000 \t\n it's we'll  x", "zz"),
    (9, "   \n\t ", "en"),
]


def edge_docs(spark):
    """Odd rows with columns whose names operators use inside."""
    rows = [(*r, "s", 1, "x") for r in EDGE]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, kept string, component int, key string")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub(r"[A-Z]+", lambda m: m.group().lower(), text or ""))


def near(rows, size, num, den):
    sets = {}
    for d, t in rows:
        w = words(t)
        sets[d] = set(zip(*(w[i:] for i in range(size)))) if len(w) >= size else ({tuple(w)} if w else set())
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    holders = collections.defaultdict(list)
    for d, s in sets.items():
        for x in s:
            holders[x].append(d)
    both = collections.Counter(p for v in holders.values() for p in itertools.combinations(v, 2))
    for (a, b), n in both.items():
        if den * n >= num * (len(sets[a]) + len(sets[b]) - n):
            a, b = find(a), find(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
    return {d: (len(sets[d]), find(d)) for d in sets}


def contamination(docs, items, window=13, per=20):
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub(r"[A-Z]+", lambda m: m.group().lower(), t or ""))
    owners = collections.defaultdict(set)
    for i, t in items:
        w = split(t)
        for k in range(max(1, len(w) - window + 1) if w else 0):
            owners[tuple(w[k : k + window])].add(str(i))
    sizes = sorted({len(k) for k in owners})
    out = []
    for d, t in docs:
        w, hit, found = split(t), set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if (x := tuple(w[k : k + n])) in owners:
                    hit.update(range(k, k + n))
                    found |= owners[x]
        ids = ",".join(sorted(found))
        out.append((d, len(w), len(hit), len(found), hashlib.sha256(ids.encode()).hexdigest(), bool(hit) and per * len(hit) >= len(w)))
    return out


def sentences(text, part):
    out, start = [], 0
    w = [(m.start(), m.end()) for m in re.finditer(r"[^\x20\x09-\x0D]+", text or "")]
    for i, (a, b) in enumerate(w):
        last = i + 1 == len(w) or text[b - 1] in ".!?" or "\n" in text[b : w[i + 1][0]] or i + 1 - start == part
        if last:
            out.append([text[x:y] for x, y in w[start : i + 1]])
            start = i + 1
    return out


def repeats(rows, run=3, min_words=12, part=16):
    """Removed sentence numbers of each document."""
    first, split = {}, {d: sentences(t, part) for d, t in rows}
    out = {}
    for d in sorted(split):
        s, gone = split[d], set()
        for k in range(len(s) - run + 1):
            key = tuple(map(tuple, s[k : k + run]))
            if sum(map(len, key)) < min_words:
                continue
            if first.setdefault(key, (d, k)) != (d, k):
                gone |= set(range(k, k + run))
        out[d] = sorted(gone)
    return out
