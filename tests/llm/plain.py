"""Plain one-process versions of what the operators do, for tests."""

import re

from audience.llm import pii


def group(kind):
    return "given" if kind.startswith("given") else "surname" if kind.startswith("surname") else kind


def redrawn(texts, own):
    """((kind, entity) -> (draw, kind that it is drawn as), all surrogates) of a corpus."""
    kinds = {}
    for t in texts:
        for _, _, kind, entity in pii.find(t):
            kinds.setdefault((group(kind), entity), set()).add(kind)
    now = {(pii.settled(v), e): 0 for (_, e), v in kinds.items()}
    real = {e for _, e in now}
    while True:
        drawn = {x: own.draw(*x, n) for x, n in now.items()}
        first = {}
        for (kind, e), n in now.items():
            first[drawn[kind, e]] = min(first.get(drawn[kind, e], (n, kind, e)), (n, kind, e))
        clash = [x for x, n in now.items() if drawn[x] in real or first[drawn[x]] != (n, *x)]
        if not clash:
            break
        for x in clash:
            now[x] += 1
    again = {(k, e): (now[pii.settled(v), e], pii.settled(v)) for (_, e), v in kinds.items() for k in v}
    return again, list(drawn.values())


def near_copies(rows, width=5, at=0.8):
    """The rows (id, text) of which no earlier one is linked by a chain of near copies, by comparing all pairs that share a shingle."""
    sets, owners = [], {}
    for k, (_, t) in enumerate(rows):
        w = re.findall("[^\x20\x09-\x0d]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets.append({tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set())
        for x in sets[-1] or [()]:
            owners.setdefault(x, []).append(k)
    root = list(range(len(rows)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for i, j in {(i, j) for o in owners.values() for i in o for j in o if i > j}:
        both = len(sets[i] & sets[j])
        if both >= at * (len(sets[i]) + len(sets[j]) - both):
            a, b = find(i), find(j)
            root[max(a, b)] = min(a, b)
    return [r for k, r in enumerate(rows) if find(k) == k]
