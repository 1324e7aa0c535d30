"""Brute force for approximate matching on small strings: definitions, nothing else."""


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j - 1] + (x != y), row[j] + 1, new[j - 1] + 1))
        row = new
    return row[-1]


def pairs(text, x, k):
    """All (start, end, distance), 1-based inclusive."""
    n, m = len(text), len(x)
    return {(i + 1, j, d) for i in range(n) for j in range(i + max(1, m - k), min(n, i + m + k) + 1) if (d := distance(x, text[i:j])) <= k}


def ends(text, x, k):
    best = {}
    for _, e, d in pairs(text, x, k):
        best[e] = min(d, best.get(e, d))
    return set(best.items())


def minimal(text, x, k):
    found = pairs(text, x, k)
    return {(s, e, d) for s, e, d in found if not any(s <= a and b <= e and (a, b) != (s, e) for a, b, _ in found)}
