"""Hand-made graphs: (vertices, edges in list order, expected labels)."""


def star(hub: int, n: int):
    return [(hub, v) for v in range(n) if v != hub]


def brute(vertices, edges):
    """Smallest id of each vertex's set, by plain relabelling."""
    lab = {v: v for v in vertices}
    for a, b in edges:
        for v in (a, b):
            lab.setdefault(v, v)
    changed = True
    while changed:
        changed = False
        for a, b in edges:
            low = min(lab[a], lab[b])
            for v in (a, b):
                if lab[v] != low:
                    lab[v], changed = low, True
    return lab


TRIANGLES = [(0, 1), (1, 2), (0, 2), (3, 4), (4, 5), (3, 5)]
ZIGZAG = [(0, 99), (99, 1), (1, 98), (98, 2)]
GRAPHS = {
    "empty": ([], []),
    "lonely": ([0, 1, 2, 3], []),
    "loop_and_repeat": ([0, 1, 2], [(0, 0), (1, 2), (2, 1), (1, 2)]),
    "two_triangles": (range(6), TRIANGLES),
    "bridge": (range(6), [*TRIANGLES, (2, 5)]),
    "star_low": (range(101), star(0, 101)),
    "star_high": (range(101), star(100, 101)),
    "path_up": (range(200), [(i, i + 1) for i in range(199)]),
    "path_down": (range(200), [(i + 1, i) for i in reversed(range(199))]),
    "zigzag": (range(100), ZIGZAG),
    "clique": (range(40), [(i, j) for i in range(40) for j in range(i + 1, 40)]),
    "big_ids": ([-5, 7, 2**40, 2**62], [(-5, 2**40), (7, 2**62)]),
}
