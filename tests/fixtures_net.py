"""Small literal instances."""

F1_EDGES = [(1, 14, 1), (1, 12, 4), (1, 15, 9), (2, 15, 1), (2, 16, 2), (3, 11, 1), (3, 12, 4), (4, 13, 1), (4, 12, 5), (4, 16, 6)]
F1_CUSTOMERS = [(1, 1), (2, 2), (3, 3), (4, 4)]
F1_FACILITIES = [(11, 11, 2), (12, 12, 2), (13, 13, 2), (14, 14, 2), (15, 15, 2), (16, 16, 2)]
F3_EDGES = [(1, 2, 1), (2, 3, 1), (3, 4, 1), (11, 12, 1), (12, 13, 1), (13, 14, 1), (14, 15, 1), (21, 22, 1), (22, 23, 1)]
F3_CUSTOMERS = [(1, 1), (2, 2), (3, 11), (4, 12), (5, 13), (6, 21)]
F3_FACILITIES = [(1, 3, 1), (2, 4, 2), (3, 14, 1), (4, 15, 3), (5, 22, 5), (6, 23, 2)]
F4_EDGES = [(0, 1, 2), (1, 2, 3), (2, 3, 4), (3, 4, 5), (4, 5, 6)]


def both(edges):
    return edges + [(b, a, w) for a, b, w in edges]


def problem(edges, customers, facilities, k, directed=False):
    from netfacility.operators.kernel import Problem

    arcs = edges if directed else both(edges)
    return Problem(*zip(*arcs, strict=True), *zip(*customers, strict=True), *zip(*facilities, strict=True), k)
