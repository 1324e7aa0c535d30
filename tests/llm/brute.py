"""Plain Python versions of the operators, for small inputs."""

import re

WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def fold(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")


def shingle_set(text, n):
    w = WORDS.findall(fold(text))
    if not w:
        return frozenset()
    return frozenset(tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1)))


def least_reachable(ids, links):
    parent = {i: i for i in ids}

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for a, b in links:
        a, b = root(a), root(b)
        parent[max(a, b)] = min(a, b)
    return {i: root(i) for i in ids}


def jaccard_components(rows, n, num, den):
    sets = {i: shingle_set(t, n) for i, t in rows}
    by_token = {}
    for i, s in sets.items():
        for t in s:
            by_token.setdefault(t, []).append(i)
    pairs = {(a, b) for m in by_token.values() if len(m) < 400 for a in m for b in m if a < b}
    links = [(a, b) for a, b in pairs if den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b])]
    found = least_reachable(sets, links)
    return {i: (len(s), found[i]) for i, s in sets.items()}
