"""Components of linked texts by comparing all pairs that share a shingle, written apart from the operator."""

import re
from collections import defaultdict


def shingle_set(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return frozenset()
    if len(words) < 5:
        return frozenset([tuple(words)])
    return frozenset(tuple(words[i : i + 5]) for i in range(len(words) - 4))


def brute_components(rows, percent=75):
    """{id: (set size, least id of its component)} of (id, text) rows with distinct ids."""
    sets = {i: shingle_set(t) for i, t in rows}
    classes = defaultdict(list)
    for i, s in sets.items():
        if s:
            classes[s].append(i)
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    def union(a, b):
        a, b = sorted((root(a), root(b)))
        parent[b] = a

    index = defaultdict(list)
    keys = list(classes)
    for k, s in enumerate(keys):
        first = min(classes[s])
        for i in classes[s]:
            union(first, i)
        shared = defaultdict(int)
        for x in s:
            for o in index[x]:
                shared[o] += 1
            index[x].append(k)
        for o, n in shared.items():
            if 100 * n >= percent * (len(s) + len(keys[o]) - n):
                union(first, min(classes[keys[o]]))
    return {i: (len(s), root(i)) for i, s in sets.items()}
