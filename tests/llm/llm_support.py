"""The pipeline's stages but for language, by brute force on a few texts."""


def shingles(text):
    words = text.encode().lower().split()
    return set() if not words else {tuple(words)} if len(words) < 5 else {tuple(words[i : i + 5]) for i in range(len(words) - 4)}


def brute_pipeline(rows, items):
    rows = sorted((d, t) for d, t in rows if t and any(c.isalpha() for c in t))
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    holders = {}
    for d, t in rows:
        for k in {key(x) for x in t.split("\n")}:
            holders.setdefault(k, []).append(d)
    rows = [(d, "\n".join(x for x in t.split("\n") if len(key(x)) < 10 or holders[key(x)][0] == d)) for d, t in rows]
    sets = {d: shingles(t) for d, t in rows}
    low = {d: d for d, _ in rows}
    links = [(a, b) for a in sets for b in sets if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    for _ in rows:
        for a, b in links:
            low[a] = low[b] = min(low[a], low[b])
    tests = [s for t in items if (s := shingles(t or ""))]
    return {(d, t) for d, t in rows if low[d] == d and not any(100 * len(sets[d] & s) >= 80 * len(s) for s in tests)}
