"""Small graphs with known answers."""

from hopgraph.model import PropertyGraph

W10 = [(0, 1), (0, 2), (1, 3), (2, 3), (2, 6), (3, 5), (4, 3), (4, 7), (5, 8), (6, 8), (7, 6), (8, 9), (9, 0)]
W4 = [(0, 1), (0, 2), (1, 3), (2, 3), (3, 0)]
W_ASYNC = [(0, 5), (5, 3), (0, 1), (1, 2), (2, 3), (3, 4)]
CYCLE = [(0, 1), (1, 2), (2, 3), (3, 0)]


def graph(spark, edges):
    return PropertyGraph(spark.createDataFrame([(a, b, 1) for a, b in edges], "src long, dst long, w long"))


def queries(spark, sources):
    return spark.createDataFrame(list(enumerate(sources)), "tid long, v long")


def brute(edges, sources, k):
    near = {}
    for a, b in edges:
        near.setdefault(a, set()).add(b)
    out = set()
    for tid, s in enumerate(sources):
        seen, frontier = {s: 0}, {s}
        for depth in range(1, k + 1):
            frontier = {t for v in frontier for t in near.get(v, ())} - seen.keys()
            seen |= dict.fromkeys(frontier, depth)
        out |= {(tid, v, d) for v, d in seen.items()}
    return out


def rows(df, *columns):
    return {tuple(r) for r in df.select(*columns).collect()}
