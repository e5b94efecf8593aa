"""Sequential and brute-force references, for tests only."""

from itertools import permutations


def neighbours(edges, vertices=()):
    out = {v: set() for v in vertices}
    for a, b in edges:
        out.setdefault(a, set()).add(b)
        out.setdefault(b, set()).add(a)
    return out


def automorphisms(edges, vertices):
    have = {frozenset(e) for e in edges}
    vs = sorted(vertices)
    for image in permutations(vs):
        f = dict(zip(vs, image))
        if {frozenset((f[a], f[b])) for a, b in edges} == have:
            yield f


def orbits(edges, vertices):
    out = {v: set() for v in vertices}
    for f in automorphisms(edges, vertices):
        for v, w in f.items():
            out[v].add(w)
    return {v: min(ws) for v, ws in out.items()}


def copied(edges, cell, k):
    """One copy of a cell after the other, as the method is defined; vertices are (id, copy)."""
    around = neighbours([((a, 0), (b, 0)) for a, b in edges], [(v, 0) for v in cell])
    members = {}
    for v, c in cell.items():
        members.setdefault(c, []).append(v)
    for c in sorted(members):
        m = max(1, -(-k // len(members[c])))
        for copy in range(1, m):
            for v in members[c]:
                around[v, copy] = set()
            for v in members[c]:
                for w in list(around[v, 0]):
                    if cell[w[0]] == c:
                        if w[1] == 0:
                            around[v, copy].add((w[0], copy))
                    else:
                        around[v, copy].add(w)
                        around[w].add((v, copy))
    return around


def refined(edges, vertices):
    around = neighbours(edges, vertices)
    colour = {v: 0 for v in around}
    while True:
        seen = {v: (colour[v], tuple(sorted(colour[w] for w in ws))) for v, ws in around.items()}
        names = {s: i for i, s in enumerate(sorted(set(seen.values())))}
        new = {v: names[s] for v, s in seen.items()}
        if len(set(new.values())) == len(set(colour.values())):
            first = {}
            for v in sorted(new):
                first.setdefault(new[v], v)
            return {v: first[c] for v, c in new.items()}
        colour = new
