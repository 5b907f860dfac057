"""Growth sequences of graphs: order of vertices, with and without a given prefix."""

from __future__ import annotations

from graphsieve.functions.kernel import Host, mappings


#: Stands for labels that are more frequent than all whose count is known.
FREQUENT = 1 << 62


class Rarity:
    """How many guests hold a label and a pair of labels of an edge; unknown ones are the most frequent."""

    def __init__(self, labels: dict | None = None, pairs: dict | None = None):
        self.labels, self.pairs = labels or {}, pairs or {}

    def label(self, a) -> int:
        return self.labels.get(a, FREQUENT)

    def pair(self, a, b) -> int:
        return self.pairs.get((a, b) if a <= b else (b, a), FREQUENT)


def entry_of(graph: Host, v: int, placed: list[int]) -> tuple:
    """The entry of ``v`` after the vertices ``placed``: its parent is the earliest placed neighbour."""
    row = graph.adjacent[v]
    links = [(p, row[u]) for p, u in enumerate(placed) if u in row]
    if not links:
        return (graph.labels[v], -1, 0, ())
    return (graph.labels[v], links[0][0], links[0][1], tuple(links[1:]))


def order(graph: Host, rarity: Rarity, how: str = "rare", placed: tuple = ()) -> list[int]:
    """Vertices in order, those ``placed`` first.  ``rare`` takes the rarest edge and then always the rarest edge
    that leaves the placed part, ``common`` the most frequent, ``bfs`` breadth first, ``id`` the smallest id."""
    out, n = list(placed), len(graph.labels)
    sign = -1 if how == "common" else 1
    label, labels, adj = rarity.label, graph.labels, graph.adjacent

    def weight(u: int, v: int) -> tuple:
        if how in ("rare", "common"):
            return (sign * rarity.pair(labels[u], labels[v]), sign * label(labels[v]), labels[v], -len(adj[v]), v)
        return (out.index(u) if how == "bfs" else 0, v)

    if not out and n:
        edges = [(u, v) for u in range(n) for v in adj[u]]
        if how in ("rare", "common") and edges:
            u, v = min(edges, key=lambda e: (sign * rarity.pair(labels[e[0]], labels[e[1]]), sign * label(labels[e[0]]), labels[e[0]], -len(adj[e[0]]), e))
            out.append(u)
        else:
            out.append(min(range(n), key=lambda v: (sign * label(labels[v]), labels[v], v)) if how != "id" else 0)
    seen = set(out)
    while len(out) < n:
        edge = [(u, v) for u in out for v in adj[u] if v not in seen]
        v = min(edge, key=lambda e: weight(*e))[1] if edge else min(set(range(n)) - seen)
        out.append(v)
        seen.add(v)
    return out


def encode(graph: Host, vertices: list[int]) -> tuple:
    return tuple(entry_of(graph, v, vertices[:i]) for i, v in enumerate(vertices))


def with_prefix(prefix: tuple, graph: Host, rarity: Rarity, how: str = "rare") -> tuple | None:
    """The graph's sequence that begins with ``prefix``, an induced part of it; the smallest image is taken."""
    image = min(mappings(prefix, graph, (), True), default=None)
    return None if image is None else encode(graph, order(graph, rarity, how, image))


def decode(sequence: tuple, directed: bool = False) -> Host:
    """The graph of a sequence, vertices by position."""
    nbrs: list[list] = [[] for _ in sequence]
    for i, (_, parent, code, back) in enumerate(sequence):
        for p, c in ([(parent, code)] if parent >= 0 else []) + list(back):
            nbrs[i].append((p, c))
            nbrs[p].append((i, c ^ 1 if directed else c))
    return Host([e[0] for e in sequence], nbrs, directed)


def as_text(sequence: tuple) -> str:
    """Stable text of a sequence."""
    return ";".join(f"{lab}/{p + 1}/{c}" + "".join(f"+{b + 1}/{k}" for b, k in back) for lab, p, c, back in sequence)
