"""The worked example's graph, and brute force."""

ARCS = [(1, 5), (1, 8), (2, 1), (2, 3), (2, 4), (2, 5), (3, 1), (3, 4), (3, 10), (4, 6), (4, 11), (5, 7), (6, 2), (7, 1), (8, 9)]
N = 11
IN = {1: {1}, 2: {2}, 3: {2}, 4: {2}, 5: {1}, 6: {2}, 7: {1}, 8: {1, 8}, 9: {1, 8, 9}, 10: {2, 10}, 11: {2, 11}}
OUT = {1: {1}, 2: {1, 2}, 3: {1, 2}, 4: {1, 2}, 5: {1}, 6: {1, 2}, 7: {1}, 8: {8}, 9: {9}, 10: {10}, 11: {11}}


def entries(ins=IN, outs=OUT):
    return {("I", v, h) for v, hs in ins.items() for h in hs} | {("O", v, h) for v, hs in outs.items() for h in hs}


def closure(n, arcs):
    reach = {v: {v} for v in range(1, n + 1)}
    grown = True
    while grown:
        grown = False
        for a, b in arcs:
            for held in reach.values():
                if a in held and b not in held:
                    held.add(b)
                    grown = True
    return reach


def labels(n, arcs, rank=None):
    """From the definition; ranks are the ids unless given."""
    rank, reach, out = rank or {v: v for v in range(1, n + 1)}, closure(n, arcs), set()
    for a in reach:
        for b in reach[a]:
            best = min((m for m in reach[a] if b in reach[m]), key=rank.get)
            out |= {("I", b, a)} if best == a else set()
            out |= {("O", a, b)} if best == b else set()
    return out
