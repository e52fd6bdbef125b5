"""Plain definitions, for tests."""

from itertools import product


def embeddings(labels, edges, q, induced=False):
    """labels: {vid: label}; edges: set of pairs."""
    pools = [[v for v, x in labels.items() if x == l] for l in q.labels]
    out = set()
    for image in product(*pools):
        if len(set(image)) == q.n and all((image[a], image[b]) in edges for a, b in q.edges):
            if not induced or all(((image[a], image[b]) in edges) == ((a, b) in q.edges) for a in range(q.n) for b in range(q.n) if a != b):
                out.add(image)
    return out


def relation(labels, edges, q, dual=True):
    rel = {(i, v) for i, l in enumerate(q.labels) for v, x in labels.items() if x == l}
    while True:
        keep = {
            (i, v) for i, v in rel
            if all(any((b, w) in rel and (v, w) in edges for w in labels) for a, b in q.edges if a == i)
            and (not dual or all(any((a, w) in rel and (w, v) in edges for w in labels) for a, b in q.edges if b == i))
        }
        if keep == rel:
            break
        rel = keep
    return rel if {i for i, _ in rel} == set(range(q.n)) else set()


def raw_relation(labels, edges, q):
    """Without the collapse of incomplete relations."""
    rel = {(i, v) for i, l in enumerate(q.labels) for v, x in labels.items() if x == l}
    while True:
        keep = {
            (i, v) for i, v in rel
            if all(any((b, w) in rel and (v, w) in edges for w in labels) for a, b in q.edges if a == i)
            and all(any((a, w) in rel and (w, v) in edges for w in labels) for a, b in q.edges if b == i)
        }
        if keep == rel:
            return rel
        rel = keep
